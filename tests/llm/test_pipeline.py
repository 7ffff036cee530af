"""The pipeline's stages one by one, and its result against plain loops over all documents."""

from __future__ import annotations

import base64
import hashlib
import math
import re

import corpus_pipeline
from pagefold.llm import bpe, common, pii, toxicity
from tests.conftest import SMALL
from tests.llm.test_operators import brute_pii


def brute_features(text, lex):
    words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", text.lower())
    n = len(words) or 1
    listed = [w for w in words if w in lex]
    stems = [w[:5] for w in words if len(w) > 5 and w[:5] + "*" in lex]
    near = sum(1 for k, w in enumerate(words) if w in lex and any(v in toxicity.SECOND_PERSON for v in words[max(0, k - 5) : k + 6]))
    odd = [m.group() for m in toxicity._OBFUSCATED.finditer(text)]
    plain = [w.lower().translate(str.maketrans("013457@$!", "oleastasi")).strip("*") for w in odd]
    letters = sum(len(w) for w in words) or 1
    marks = sum(c in "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~" for c in text)
    return [
        100 * len(listed) / n, len(listed), len(set(listed)), max([lex[w] for w in listed] or [0.0]), 100 * len(stems) / n, len(set(stems)), near,
        100 * sum(w in toxicity.SECOND_PERSON for w in words) / n, 100 * len(odd) / n, sum(w in lex for w in plain), sum("A" <= c <= "Z" for c in text) / letters,
        100 * text.count("!") / n, marks / letters, math.log(1 + len(words)),
    ]


def brute_score(text, model):
    """Down each tree node by node, then between the knots of the calibration."""
    if not model.trees:
        return 0.0
    x, margin = brute_features(text or "", model.lexicon), model.start
    for t in model.trees:
        k = 0
        while k < len(t.feature):
            k = 2 * k + (2 if x[t.feature[k]] > t.threshold[k] else 1)
        margin += t.value[k - len(t.feature)]
    xs, ys = model.knots_x.tolist(), model.knots_y.tolist()
    if margin <= xs[0]:
        return ys[0]
    for a, b, u, v in zip(xs, xs[1:], ys, ys[1:]):
        if margin <= b:
            return u + (v - u) * (margin - a) / (b - a) if b > a else v
    return ys[-1]


def shingles(text):
    lowered = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")
    w = re.findall(r"[^\x20\x09-\x0D]+", lowered)
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def brute_kept(docs):
    """The documents that are the smallest id of all that links reach."""
    sets = {k: shingles(t) for k, t in docs.items()}
    root = {k: k for k in docs}

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    ids = sorted(docs)
    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= 75 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return {k: t for k, t in docs.items() if find(k) == k}


def brute_clean(docs, items):
    words = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
    windows = {tuple(w[i : i + 10]) for w in map(words, items) if w for i in range(max(1, len(w) - 9))}
    sizes = {len(x) for x in windows}
    return {k: t for k, t in docs.items() if not any(tuple(w[i : i + n]) in windows for w in [words(t)] for n in sizes for i in range(len(w) - n + 1))}


def brute_redacted(text):
    base = brute_pii(text)
    spans = base + pii.extra_spans(text, base)
    covered = {}
    for kind, a, b in sorted(spans, key=lambda s: (s[1], -s[2])):
        for p in range(a, b):
            covered.setdefault(p, (kind, a))
    out, last = [], None
    for p, c in enumerate(text):
        mark = covered.get(p)
        if mark is None:
            out.append(c)
        elif last is None:
            out.append(f"[{mark[0].upper()}]")
        elif mark != last and p == mark[1] and not any(a < p < b for _, a, b in spans):
            out.append(f"[{mark[0].upper()}]")
        last = mark
    return "".join(out)


def library():
    from pagefold import _tokenizer_assets
    import tiktoken

    with open(bpe.rank_path(), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_stages(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    names, seen = docs.columns, []
    for name, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, SMALL)
        seen.append(name)
        if name != "byte_bpe":
            assert docs.columns == names
    assert seen == ["toxicity", "near_duplicates", "decontamination", "personal_data", "byte_bpe"]
    assert {"doc_id", "n_tokens", "ids_sha256", "decoded_sha256"} <= set(docs.columns)


def test_run_against_brute_force(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    model = toxicity.fit(docs, spark.read.parquet(f"{SMALL}/labels.parquet"))
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    kept = {k: t for k, t in texts.items() if brute_score(t, model) < 0.5}
    kept = brute_clean(brute_kept(kept), [r["text"] for r in common.table(spark, SMALL, "benchmark").collect()])
    encoder, expected = library(), {}
    for k, t in kept.items():
        text = brute_redacted(t or "")
        ids = encoder.encode_ordinary(text)
        expected[k] = (len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(text.encode()).hexdigest())
    got = {r["doc_id"]: (r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) for r in corpus_pipeline.run(spark, SMALL).collect()}
    assert got == expected and 50 < len(got) < len(texts)


def test_toxicity_against_brute_force(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    model = toxicity.fit(docs, spark.read.parquet(f"{SMALL}/labels.parquet"))
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    rows = toxicity.op7_toxicity(spark, SMALL).collect()
    assert len(rows) == len(texts) and model.trees
    for r in rows:
        assert abs(r["score"] - brute_score(texts[r["doc_id"]], model)) < 1e-9 and r["predicted"] == (r["score"] >= 0.5)


def test_pipeline_odd(spark, tmp_path):
    """Nulls in every column, empty texts, repeated ids and rows, an extra column: defined rows and no crash; no rows give none."""
    schema = "doc_id long, text string, lang string, source string, n_chars long, key string"
    rows = [(None, None, None, None, None, None), (1, "one two three", "en", "s", 13, "k"), (1, "one two three", "en", "s", 13, "k"), (1, "another text of row one", None, None, None, None), (2, "", "en", "s", 0, "k"), (3, "one two three", "en", "s", 13, "k"), (None, "no id here", None, None, None, None)]
    spark.createDataFrame(rows, schema).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(None, None, None), (1, 1, 1)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([(None, None), (1, "not in any text")], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    got = sorted((str(r["doc_id"]), r["n_tokens"]) for r in corpus_pipeline.run(spark, str(tmp_path)).collect())
    # Document 3 is a copy of 1; all rows of id 1, and rows without an id, stay.
    assert [k for k, _ in got] == ["1", "1", "1", "2", "None", "None"] and sum(n == 0 for _, n in got) == 2
    empty = spark.createDataFrame([], schema)
    for name, stage in corpus_pipeline.STAGES:
        empty = stage(spark, empty, str(tmp_path))
        assert empty.collect() == []
