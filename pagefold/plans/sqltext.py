"""SQL building blocks: pages of the workloads, the reduction tree, references, approaches - for an independent engine."""

from __future__ import annotations

BIG = 1 << 40


def pages_of(table: str, key: str, col: str, size: int = 256, name: str = "dp", n: int = 8, extra: str = "", where: str = "") -> str:
    cut = f"encode({col})[i * {size} + 1:(i + 1) * {size}]"
    return f"""{name} AS (SELECT {key} AS obj, CAST({key} % {n} AS INTEGER) AS rank, i AS page_no, sha1({cut}) AS h, CAST(octet_length({cut}) AS BIGINT) AS n_bytes{extra}
 FROM (SELECT *, unnest(range(0, (octet_length(encode({col})) + {size - 1}) // {size})) AS i FROM {table} {where}))"""


DP = pages_of("documents", "doc_id", "text")
LP = "lp AS (SELECT rank, sha1(content) AS h, CAST(octet_length(encode(content)) AS BIGINT) AS n_bytes FROM (SELECT CAST(l_suppkey % 8 AS INTEGER) AS rank, CAST(CAST(l_quantity AS BIGINT) AS VARCHAR) || '|' || l_returnflag || '|' || l_linestatus AS content FROM lineitem))"


def rows(name: str, table: str, key: str, content: str, n: int = 8) -> str:
    return f"{name} AS (SELECT CAST({key} % {n} AS INTEGER) AS rank, CAST({key} AS BIGINT) AS page_no, sha1({content}) AS h, CAST(octet_length(encode({content})) AS BIGINT) AS n_bytes FROM {table})"


def pp(n: int = 8) -> str:
    return rows("pp", "part", "p_partkey", "p_brand || '|' || p_type", n)


def cp(n: int = 8) -> str:
    return rows("cp", "customer", "c_custkey", "c_mktsegment || '|' || CAST(c_nationkey AS VARCHAR)", n)


def leaves(table: str, where: str = "") -> str:
    return f"e0 AS (SELECT DISTINCT rank AS node, h, CAST(1 AS BIGINT) AS c, rank AS o FROM {table} {where})"


def tree(n: int, threshold: int, ranks: int | None = None, shared_first: bool = False, host: int = 1) -> str:
    """CTEs from e0 (node, h, c, o) to top (node, h, c, owner); each level folds its shared entries recursively.

    ``host``: processes whose loads count together.
    """
    ranks = ranks or n
    parts, levels = [], (n - 1).bit_length() if ranks == n else (ranks - 1).bit_length()
    for k in range(1, levels + 1):
        e = f"e{k - 1}"
        loads = "0" if shared_first else f"(SELECT count(*) FROM m{k} s WHERE s.nd = d.nd AND coalesce(s.lo, s.ro) // {host} = r.r AND (s.lo IS NULL OR s.ro IS NULL))"
        parts.append(f"""m{k} AS (SELECT coalesce(l.nd, r.nd) AS nd, coalesce(l.h, r.h) AS h, l.o AS lo, r.o AS ro, coalesce(l.c, 0) + coalesce(r.c, 0) AS c
 FROM (SELECT node // 2 AS nd, h, c, o FROM {e} WHERE node % 2 = 0) l FULL JOIN (SELECT node // 2 AS nd, h, c, o FROM {e} WHERE node % 2 = 1) r ON l.nd = r.nd AND l.h = r.h),
s{k} AS (SELECT nd, h, lo, ro, c, row_number() OVER (PARTITION BY nd ORDER BY h) AS i FROM m{k} WHERE lo IS NOT NULL AND ro IS NOT NULL),
b{k} AS (SELECT nd, list(x ORDER BY r) AS load FROM (SELECT d.nd, r.r, CAST({loads} AS BIGINT) AS x FROM (SELECT DISTINCT nd FROM m{k}) d, (SELECT unnest(range(0, {-(-ranks // host)})) AS r) r) GROUP BY nd),
f{k} AS (SELECT nd, CAST(0 AS BIGINT) AS i, load, CAST(NULL AS VARCHAR) AS h, CAST(0 AS BIGINT) AS c, CAST(0 AS INTEGER) AS o FROM b{k}
 UNION ALL SELECT nd, i, list_transform(load, lambda x, j: CASE WHEN j = w // {host} + 1 THEN x + 1 ELSE x END), h, c, w FROM
 (SELECT s.nd, s.i, f.load, s.h, s.c, CASE WHEN f.load[s.lo // {host} + 1] < f.load[s.ro // {host} + 1] THEN s.lo ELSE s.ro END AS w FROM f{k} f JOIN s{k} s ON s.nd = f.nd AND s.i = f.i + 1)),
e{k} AS (SELECT node, h, c, o FROM (SELECT nd AS node, h, c, o, row_number() OVER (PARTITION BY nd ORDER BY c DESC, h) AS q FROM
 (SELECT nd, h, c, coalesce(lo, ro) AS o FROM m{k} WHERE lo IS NULL OR ro IS NULL UNION ALL SELECT nd, h, c, o FROM f{k} WHERE i > 0))
 WHERE q <= {threshold} OR (2 * node + 1) * {1 << (k - 1)} >= {n})""")
    parts.append(f"top AS (SELECT node, h, c, o AS owner FROM e{levels})")
    return ",\n".join(parts)


def counts(n: int, threshold: int, name: str = "topc") -> str:
    """The same without owners, from e0."""
    parts, levels = [], (n - 1).bit_length()
    for k in range(1, levels + 1):
        e = "e0" if k == 1 else f"x{k - 1}"
        parts.append(f"""x{k} AS (SELECT node, h, c, n_in FROM (SELECT *, row_number() OVER (PARTITION BY node ORDER BY c DESC, h) AS q, sum(k0) OVER (PARTITION BY node) AS n_in FROM
 (SELECT node // 2 AS node, h, CAST(sum(c) AS BIGINT) AS c, count(*) AS k0 FROM {e} GROUP BY node // 2, h)) WHERE q <= {threshold} OR (2 * node + 1) * {1 << (k - 1)} >= {n})""")
    parts.append(f"{name} AS (SELECT h, c FROM x{levels})")
    return ",\n".join(parts)


def greedy(table: str, n: int, order: str) -> str:
    """gr (rank): the owner of each digest when all holders are known and the least loaded takes the next in ``order``."""
    return f"""hs AS (SELECT h, list(DISTINCT rank ORDER BY rank) AS rs FROM {table} GROUP BY h),
g AS (SELECT h, rs, row_number() OVER (ORDER BY {order}) AS i FROM hs WHERE len(rs) > 1),
l0 AS (SELECT list(x ORDER BY r) AS load FROM (SELECT r, (SELECT count(*) FROM hs WHERE len(rs) = 1 AND rs[1] = r) AS x FROM (SELECT unnest(range(0, {n})) AS r))),
gf AS (SELECT CAST(0 AS BIGINT) AS i, load, CAST(0 AS BIGINT) AS o FROM l0 UNION ALL SELECT i, list_transform(load, lambda x, j: CASE WHEN j = o + 1 THEN x + 1 ELSE x END), o
 FROM (SELECT g.i AS i, gf.load AS load, CAST(list_min(list_transform(g.rs, lambda k: gf.load[k + 1] * {n} + k)) % {n} AS BIGINT) AS o FROM gf JOIN g ON g.i = gf.i + 1)),
gr AS (SELECT CAST(rs[1] AS BIGINT) AS rank FROM hs WHERE len(rs) = 1 UNION ALL SELECT o FROM gf WHERE i > 0)"""


def setting(name: str, table: str, cte: str, top: str, label: str = "setting") -> str:
    """A row (setting, total_pages, max_pages) of what the processes store under a popular set ``top``."""
    return f"""SELECT '{name}' AS {label}, CAST(coalesce(sum(k), 0) AS BIGINT) AS total_pages, CAST(coalesce(max(k), 0) AS BIGINT) AS max_pages FROM (WITH RECURSIVE {cte},
{leaves(table)},
{top},
SELECT l.node, count(*) AS k FROM e0 l LEFT JOIN top t ON t.h = l.h WHERE t.owner IS NULL OR t.owner = l.node GROUP BY l.node)""".replace("),\nSELECT l.node", ")\nSELECT l.node")


def settings(*parts: str) -> str:
    return "\nUNION ALL ".join(parts)


def refs(table: str) -> str:
    """rf (rank, page_no, h, n_bytes, ref_rank) from top."""
    return f"""rf AS (SELECT p.rank, p.page_no, p.h, p.n_bytes, CASE WHEN t.owner <> p.rank THEN t.owner WHEN p.page_no <> min(p.page_no) OVER (PARTITION BY p.rank, p.h) THEN p.rank END AS ref_rank
 FROM {table} p LEFT JOIN top t ON t.h = p.h)"""


PPREF = f"WITH RECURSIVE {pp()},\n{leaves('pp')},\n{tree(8, 1000)},\n{refs('pp')}"

SG = """kinds AS (SELECT event_type, row_number() OVER (ORDER BY event_type) - 1 AS k FROM (SELECT DISTINCT event_type FROM events)),
ep AS (SELECT * FROM (VALUES (0, TIMESTAMP '2024-01-01'), (1, TIMESTAMP '2024-01-04'), (2, TIMESTAMP '2024-01-07')) v(ckpt_id, fin)),
cells AS (SELECT user_id, event_type, k, ckpt_id, fin FROM (SELECT DISTINCT user_id FROM events), kinds, ep),
lev AS (SELECT c.ckpt_id, c.user_id, c.event_type, c.k, least(7, count(e.user_id) FILTER (WHERE e.value > 50 AND e.ts < c.fin)) AS lvl FROM cells c LEFT JOIN events e ON e.user_id = c.user_id AND e.event_type = c.event_type GROUP BY ALL),
sg AS (SELECT ckpt_id, CAST(user_id % 8 AS INTEGER) AS rank, CAST(user_id * 5 + k AS BIGINT) AS page_no, user_id, event_type, event_type || '|' || CAST(lvl AS VARCHAR) AS content, sha1(event_type || '|' || CAST(lvl AS VARCHAR)) AS h, CAST(length(event_type || '|' || CAST(lvl AS VARCHAR)) AS BIGINT) AS n_bytes FROM lev),
wr AS (SELECT DISTINCT CASE WHEN ts < TIMESTAMP '2024-01-04' THEN 1 ELSE 2 END AS ckpt_id, CAST(user_id % 8 AS INTEGER) AS rank, CAST(user_id * 5 + k AS BIGINT) AS page_no FROM events JOIN kinds USING (event_type) WHERE ts < TIMESTAMP '2024-01-07')"""


def approaches(threshold: int = 64) -> str:
    """st (approach, ckpt_id, rank, n_bytes): what each approach stores of the state grid."""
    return f"""{SG},
now AS (SELECT * FROM sg WHERE ckpt_id > 0),
e0 AS (SELECT DISTINCT ckpt_id * 8 + rank AS node, h, CAST(1 AS BIGINT) AS c, rank AS o FROM now),
{tree(24, threshold, 8)},
loc AS (SELECT DISTINCT ckpt_id, rank, h, n_bytes FROM now),
st AS (SELECT 'full' AS approach, ckpt_id, rank, n_bytes FROM now UNION ALL SELECT 'dirty', n.ckpt_id, n.rank, n.n_bytes FROM now n JOIN wr USING (ckpt_id, rank, page_no)
 UNION ALL SELECT 'local', ckpt_id, rank, n_bytes FROM loc UNION ALL SELECT 'collective', l.ckpt_id, l.rank, l.n_bytes FROM loc l LEFT JOIN top t ON t.node = l.ckpt_id AND t.h = l.h WHERE t.owner IS NULL OR t.owner = l.rank)"""


def summary(by: str = "rank", n: int = 8) -> str:
    """sm (approach, totals, maxima, averages) from st; units without pages count."""
    return f"""pr AS (SELECT a.approach, u.r, count(st.rank) AS pages, coalesce(sum(st.n_bytes), 0) AS bytes FROM (SELECT DISTINCT approach FROM st) a CROSS JOIN (SELECT unnest(range(0, {n})) AS r) u
 LEFT JOIN st ON st.approach = a.approach AND st.{by} = u.r GROUP BY a.approach, u.r),
sm AS (SELECT approach, CAST(sum(pages) AS BIGINT) AS total_pages, max(pages) AS max_pages, round(avg(pages), 6) AS avg_pages, CAST(sum(bytes) AS BIGINT) AS total_bytes, CAST(max(bytes) AS BIGINT) AS max_bytes, round(avg(bytes), 6) AS avg_bytes FROM pr GROUP BY approach)"""


def grid_of(n: int, sizes: int = 8) -> str:
    """The second epoch of the state grid with its share of the users for ``n`` processes."""
    per = f"((SELECT max(user_id) FROM events) + {sizes}) // {sizes}"
    cells = SG.replace("sg AS (", "s8 AS (").partition(",\nwr AS")[0]
    return f"{cells},\nsg AS (SELECT CAST(user_id % {n} AS INTEGER) AS rank, h FROM s8 WHERE ckpt_id = 2 AND user_id < {n} * ({per}))"


GRID = f"WITH RECURSIVE {approaches()},\n{summary()}"
