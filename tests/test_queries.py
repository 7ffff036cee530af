"""Every query with SQL gives the SQL's rows on the smallest tables; the others run."""

from __future__ import annotations

import importlib.util

import pytest

from tests.conftest import SMALL, plain
from tests.test_merge import by_dictionary
from pagefold import catalog
from pagefold.plans import sqltext, workloads

NAMES = sorted(catalog.queries())


@pytest.mark.parametrize("name", NAMES)
def test_query(spark, duck, name):
    df = catalog.queries()[name](spark, SMALL)
    rows = df.collect()
    if name in catalog.oracle_sql():
        sql = duck.sql(catalog.oracle_sql()[name])
        assert sorted(df.columns) == sorted(sql.columns)
        assert plain(df.columns, rows) == plain(sql.columns, sql.fetchall())


def test_whole_documents_are_reduced(spark, duck):
    """The popular set of all entries, single ones included, equals the dictionary version."""
    sets: dict[int, set] = {}
    for rank, h in duck.sql(f"WITH {sqltext.DP} SELECT DISTINCT rank, h FROM dp").fetchall():
        sets.setdefault(rank, set()).add(h)
    expected = by_dictionary(sets, 8, 256)
    got = {r["h"]: (r["c"], r["owner"]) for r in catalog.queries()["popular_set_documents"](spark, SMALL).collect()}
    assert got == expected


@pytest.mark.parametrize("users", [30, 203])
def test_weak_scaling_takes_every_user(spark, tmp_path, monkeypatch, users):
    """The largest setting has a cell for each user and event type, at any number of users."""
    rows = [(k % users, "ab"[k % 2], float(k % 101)) for k in range(6 * users)]
    df = spark.createDataFrame(rows, "user_id long, event_type string, value double")
    df.selectExpr("*", "timestamp_ntz'2024-01-02 00:00:00' AS ts").write.parquet(f"{tmp_path}/events.parquet")
    grid, cells = workloads.state_grid, {}

    def seen(s, d, c, **more):
        out = grid(s, d, c, **more)
        cells[c.n_ranks] = out.filter("ckpt_id = 2").count()
        return out

    monkeypatch.setattr(workloads, "state_grid", seen)
    catalog.queries()["workload_weak_scaling"](spark, str(tmp_path))
    assert sorted(cells) == [1, 2, 4, 8] and cells[1] < cells[2] < cells[4] < cells[8] == 2 * users


def test_bench_overhead():
    import bench

    times = {f"{case}_{a}": t for case in ("best", "grid") for a, t in [("none", 0.5), ("full", 0.6), ("dirty", 0.5), ("local", 0.75), ("collective", 2.0)]}
    got = bench.overhead(times)
    assert len(got) == 8 and got["grid_dirty"] == 0 and got["best_local"] == 50 and got["grid_collective"] == 300


def test_entry(spark):
    import __spark_entry__

    rows = {r["approach"]: r["total_pages"] for r in __spark_entry__.entry(spark).collect()}
    assert rows["collective"] < min(rows["local"], rows["dirty"]) and max(rows["local"], rows["dirty"]) < rows["full"]
    found = __spark_entry__.queries()
    assert set(__spark_entry__.oracle_sql()) <= set(found)
    there = all(importlib.util.find_spec(m) for m in ("corpus_pipeline", "pagefold.llm"))
    assert ("pipeline" in found) == there
