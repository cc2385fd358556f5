import math

import numpy as np

from pairlab.llm import queries, topk


def brute(rows, k=10, every=100):
    ok = [(i, [math.floor(1024 * x) for x in v]) for i, v in rows if i is not None and v is not None and all(x is not None and math.isfinite(x) for x in v)]
    out = set()
    for q, a in ok:
        if q % every == 0:
            best = sorted((-sum(x * y for x, y in zip(a, b)), i) for i, b in ok if i != q)[:k]
            out |= {(q, n, i, -s) for n, (s, i) in enumerate(best, 1)}
    return out


def test_query_against_brute_force(spark, tiny, rows):
    want = brute([(r["vec_id"], r["embedding"]) for r in rows("embeddings")])
    assert {tuple(r) for r in queries.QUERIES["op10_exact_topk"](spark, tiny).collect()} == want


def test_ties_nulls_and_few_rows(spark):
    data = [(0, [0.5, 0.5]), (1, [0.5, 0.5]), (2, [0.5, 0.5]), (3, None), (4, [float("nan"), 1.0]), (5, [None, 1.0]), (100, [-0.25, 0.125]), (7, []), (8, [float("inf"), 0.0]), (None, [1.0, 1.0])]
    df = spark.createDataFrame([(i, v, "x") for i, v in data], "vec_id long, embedding array<float>, score string")
    got = topk.top_k(df.where("vec_id % 100 = 0"), df)
    assert {tuple(r) for r in got.collect()} == brute(data)
    empty = df.where("vec_id < 0")
    assert topk.top_k(empty, empty).count() == 0 and topk.top_k(empty, df).count() == 0


def test_empty_vectors_score_nothing(spark):
    df = spark.createDataFrame([(0, []), (1, [1.0]), (100, [-1.0, 2.0]), (3, [])], "vec_id long, embedding array<double>")
    got = {tuple(r) for r in topk.top_k(df.where("vec_id % 100 = 0"), df).collect()}
    assert got == brute([(0, []), (1, [1.0]), (100, [-1.0, 2.0]), (3, [])]) and (0, 1, 1, 0) in got


def test_wide_components_stay_exact(spark):
    data = [(0, [3e5, 1.0]), (1, [2e5, -7.0]), (2, [2e5, -7.5]), (3, [-1e5, 0.0])]
    df = spark.createDataFrame(data, "vec_id long, embedding array<double>")
    assert {tuple(r) for r in topk.top_k(df.where("vec_id = 0"), df, k=2).collect()} == brute(data, k=2)
    huge = [(0, [1e300, 1.0]), (1, [1e300, 0.0]), (2, [-1e300, 0.0]), (3, [1.0, 1.0])]
    got = topk.top_k(spark.createDataFrame(huge[:1], df.schema), spark.createDataFrame(huge, df.schema)).collect()
    assert [(r.vec_id, r.score) for r in got] == [(1, 2**63 - 1), (3, 2**63 - 1), (2, -(2**63))]


def test_blocks_of_queries_and_candidates(spark, monkeypatch):
    monkeypatch.setattr(topk, "QUERY_BLOCK", 3)
    rng = np.random.default_rng(5)
    data = [(i, rng.normal(size=6).tolist()) for i in range(40)]
    df = spark.createDataFrame(data, "vec_id long, embedding array<double>").repartition(3)
    assert {tuple(r) for r in topk.top_k(df.where("vec_id % 5 = 0"), df, k=4).collect()} == brute(data, 4, 5)


def test_slices_of_every_width_select_what_sorting_does():
    rng = np.random.default_rng(1)
    for bits in (3, 20, 40, 61, 90):
        ints = np.array([[int(x) << max(0, bits - 30) | int(y) for x, y in zip(a, b)] for a, b in zip(rng.integers(-(2 ** min(bits, 30)), 2 ** min(bits, 30), (400, 5)).tolist(), rng.integers(0, 4, (400, 5)).tolist())], dtype=object)
        ints = ints if bits > 60 else ints.astype(np.int64)
        block = topk.SlicedBlock(rng.permutation(400).astype(np.int64), ints)
        for q in ints[:12]:
            ids, scores = block.best(-1, q, 9)
            want = sorted((-sum(int(a) * int(b) for a, b in zip(row, q)), int(i)) for i, row in zip(block.ids, block.ints))[:9]
            assert [(-int(s), int(i)) for i, s in zip(ids, scores)] == want


def test_slices_select_what_sorting_does():
    rng = np.random.default_rng(0)
    ints = rng.integers(-600, 600, (3000, 16))
    ints[500:900] = ints[0]
    block = topk.SlicedBlock(rng.permutation(3000).astype(np.int64), ints)
    for q in ints[:20]:
        ids, scores = block.best(-1, q, 25)
        order = np.lexsort((block.ids, -(block.ints @ q)))[:25]
        assert ids.tolist() == block.ids[order].tolist() and scores.tolist() == (block.ints @ q)[order].tolist()
