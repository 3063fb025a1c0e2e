"""The pipeline against plain versions of its stages, and the registered queries against the driver's contract."""

import random

import numpy as np
import pytest

import corpus_pipeline
from patternengine.llm import byte_bpe, quality, registry
from tests.llm.conftest import text
from tests.llm.test_operators import jaccard_components, plain_hits, plain_quality


@pytest.fixture(scope="module")
def tables(spark, tmp_path_factory):
    rng = random.Random(8)
    base, passage, leak = text(rng, 200), text(rng, 60), text(rng, 25)
    near = base.split()
    near[100] = "edited"
    rows = [
        (1, base + "."), (2, base + "."), (3, " ".join(near) + "."), (4, text(rng, 150) + ". " + passage), (5, passage + " " + text(rng, 150) + "."), (6, text(rng, 90) + " " + leak + " " + text(rng, 30)),
        (7, None), (8, "too short"), (9, "again and again and " * 40), (10, text(rng, 120) + " é漢😀."), (11, text(rng, 300)), (12, "% ".join(text(rng, 50).split())), (13, passage),
    ]
    d = str(tmp_path_factory.mktemp("tables"))
    spark.createDataFrame([(i, t, "en", "s", None if t is None else len(t)) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(d + "/documents.parquet")
    spark.createDataFrame([(1, leak), (2, "something else that is nowhere in these documents at all, really")], "item_id long, text string").write.parquet(d + "/benchmark.parquet")
    return d, rows


def test_pipeline(spark, tables):
    d, rows = tables
    kept = []
    for i, t in rows:
        n, chars, symbols, dup, rep = plain_quality(t)
        capitals = sum(c.isupper() for c in t or "")
        if n >= 10 and 100 * rep <= 20 * n and 10 * symbols <= 3 * n and 2 * n <= chars <= 20 * n and 2 * capitals <= chars:
            kept.append((i, t))
    root = jaccard_components([t for _, t in kept])
    alive = [row for k, row in enumerate(kept) if root[k] == k]
    assert {i for i, _ in kept} - {i for i, _ in alive} == {2, 3}
    seen, out = set(), []
    for i, t in alive:
        b, gone, own = t.encode(), bytearray(len(t.encode())), set()
        for s in range(len(b) - 49):
            if b[s : s + 50] in seen:
                gone[s : s + 50] = b"\1" * 50
            own.add(b[s : s + 50])
        seen |= own
        left = bytes(c for c, g in zip(b, gone, strict=True) if not g).decode(errors="ignore")
        if left.strip():
            out.append((i, left))
    assert dict(out)[5] != dict(alive)[5] and 13 not in dict(out)
    items = [(r["item_id"], r["text"]) for r in spark.read.parquet(d + "/benchmark.parquet").collect()]
    want = {i: t for (i, t), hit in zip(out, plain_hits(out, items), strict=True) if not hit[2]}
    assert 6 not in want and {1, 4, 10, 11} <= set(want)
    got = corpus_pipeline.run(spark, d).collect()
    assert {r["doc_id"]: r["text"] for r in got} == want
    tokens = byte_bpe.load_ranks(byte_bpe.default_path()).tokens
    for r in got:
        ids = np.frombuffer(bytes(r["token_ids"]), "<u4")
        assert b"".join(tokens[i] for i in ids).decode() == r["text"] and r["n_tokens"] == len(ids) and r["round_trip"] and r["n_chars"] == len(r["text"])


def test_stages_keep_columns(spark, tables):
    d, _ = tables
    docs = spark.read.parquet(d + "/documents.parquet")
    assert 4 <= len(corpus_pipeline.STAGES) <= 5
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, d)
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]


def test_stages_with_odd_rows_and_clashing_columns(spark, tables):
    """Null ids, one id over several texts, and column names that stages use inside."""
    rng = random.Random(12)
    a, b, c, e = (text(rng, 80) + "." for _ in range(4))
    names = ["_id", "_i", "i", "t", "row", "times", "n_words", "failed", "n_hit", "items", "hit_mask", "key", "spans", "kept", "token_ids", "decoded", "n_tokens", "round_trip", "_text", "_changed"]
    rows = [(k, x, n, *[n * 100 + j for j in range(len(names))]) for n, (k, x) in enumerate([(None, a), (None, b), (None, a), (5, c), (5, e), (6, None), (None, None), (7, "")])]
    docs = spark.createDataFrame(rows, "doc_id long, text string, n long, " + ", ".join(f"`{n}` long" for n in names))
    before = {r["n"]: r for r in docs.collect()}
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        docs = stage(spark, docs, tables[0])
        last = k == len(corpus_pipeline.STAGES) - 1
        own = {"token_ids", "n_tokens", "round_trip"} if last else set()
        assert len(set(docs.columns)) == len(docs.columns) and set(docs.columns) == set(next(iter(before.values())).asDict())
        got = {r["n"]: r for r in docs.collect()}
        assert all(r[c] == before[n][c] for n, r in got.items() for c in docs.columns if c not in own)
        assert {before[n]["text"] for n in got} == {a, b, c, e} and len(got) == (5 if k == 0 else 4)


def test_pipeline_of_empty_tables(spark, tables, tmp_path):
    for n in ("documents", "benchmark"):
        spark.read.parquet(f"{tables[0]}/{n}.parquet").limit(0).write.parquet(f"{tmp_path}/{n}.parquet")
    out = corpus_pipeline.run(spark, str(tmp_path))
    assert out.count() == 0 and {"doc_id", "text", "token_ids", "n_tokens", "round_trip"} <= set(out.columns)


def test_native_operators_run_no_python(spark):
    for n in ("op4_licence_classifier", "op7_label_propagation", "op10_quality_ledger"):
        plan = registry.QUERIES[n](spark, "/root/testdata/sf0.001")._jdf.queryExecution().executedPlan().toString()
        assert "Python" not in plan and "Arrow" not in plan and "Pandas" not in plan


def test_one_query_for_each_operator():
    numbers = sorted(int(n[2:].split("_")[0]) for n in registry.QUERIES if n.startswith("op"))
    assert numbers == list(range(1, 11))
    assert quality.DEFAULT.mask & quality.BASE.mask == quality.BASE.mask
