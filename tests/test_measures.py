"""Readability, samples, alignment and retrieval on known answers."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from pairlab.operators import alignment as AL
from pairlab.operators import readability as R
from pairlab.operators import retrieval as RT
from pairlab.operators import sampling as SA
from pairlab.plans import evaluation as E


def value(spark, column, **cols):
    return spark.createDataFrame([tuple(cols.values())], list(cols)).select(column.alias("v")).first().v


def test_formulas(spark):
    base = dict(n_words=100, n_sent=5, n_syll=150, n_mono=70)
    assert value(spark, R.fk_grade(), **base) == pytest.approx(9.91)
    assert value(spark, R.reading_ease(), **base) == pytest.approx(59.635)
    assert value(spark, R.simplified_ease(), **base) == pytest.approx(60.113)
    assert value(spark, R.dale_chall(), n_words=100, n_sent=5, n_unfamiliar=10) == pytest.approx(6.2075)
    assert value(spark, R.dale_chall(), n_words=100, n_sent=5, n_unfamiliar=5) == pytest.approx(1.7815)


def test_syllables(spark):
    words = {"cat": 1, "table": 2, "make": 1, "queue": 1, "idea": 2, "xyz": 1, "photograph": 3, "b": 1}
    df = spark.createDataFrame([(w,) for w in words], "w string")
    got = {r.w: r.n for r in df.select("w", R.syllables(F.col("w")).alias("n")).collect()}
    assert got["cat"] == 1 and got["make"] == 1 and got["photograph"] == 3 and got["table"] == 2 and min(got.values()) == 1
    from pairlab.functions.udfs import syllables_arrow
    import pyarrow as pa

    assert dict(zip(words, syllables_arrow(pa.array(list(words))).to_pylist())) == got


def test_char_budget_paths_agree(spark):
    df = spark.createDataFrame([(i, "c" if i % 3 else "f", "x" * (1 + i % 97)) for i in range(3000)], "row_id long, corpus string, caption string")
    a, b = (sorted(map(tuple, SA.char_budget(df, 20_000, two_level=t).select("corpus", "row_id").collect())) for t in (True, False))
    assert a == b and {c for c, _ in a} == {"c", "f"}
    even = spark.createDataFrame([(i, "c", "y" * 1000) for i in range(2000)], "row_id long, corpus string, caption string")
    sample = SA.char_budget(even, 1_000_000)
    assert sample.count() == 1000 and SA.within_tolerance(sample).first().within
    assert SA.char_budget(even, 10**9).count() == 2000


def test_char_budget_is_filled_within_tolerance(spark):
    rows = [(i, c, "x" * n) for c, k in (("W", 3000), ("C", 90), ("F", 900)) for i, n in enumerate((37 * j * j + 11 * j) % 400 + 1 for j in range(k))]
    df = spark.createDataFrame(rows, "row_id long, corpus string, caption string")
    budget = SA.equal_budget(df)
    assert budget == min(sum(len(t) for _, c, t in rows if c == k) for k in "WCF")
    for t in (True, False):
        sample = SA.char_budget(df, budget, two_level=t)
        assert sample.columns == df.columns and sample.distinct().count() == sample.count()
        assert [r.within for r in SA.within_tolerance(sample, budget).collect()] == [True] * 3
    assert SA.equal_budget(df.where("row_id < 0")) == 1_000_000 and SA.char_budget(df.where("row_id < 0")).count() == 0


def test_familiar_words_are_joined(spark):
    df = spark.createDataFrame([(1, "C", "the cat", ["the", "cat", "."], 1), (2, "C", "The dog", ["The", "dog"], 1), (3, "W", "a quay", ["a", "quay"], 1)], "row_id long, corpus string, caption string, toks array<string>, n_sent int")
    words = R.familiar_words(df.where("corpus = 'C'"), 2)
    assert [r.word for r in words.collect()] == ["the", "cat"]
    got = {r.corpus: r.n_unfamiliar for r in R.pooled(df, familiar=words).collect()}
    assert got == {"C": 1, "W": 2}


def test_cosines(spark):
    for a, b, want in (([1.0, 2.0], [2.0, 1.0], 0.8), ([1.0, 0.0], [0.0, 1.0], 0.0), ([3.0, 4.0], [3.0, 4.0], 1.0)):
        assert value(spark, AL.cosine("a", "b"), a=a, b=b) == pytest.approx(want)


def ranks(spark, values):
    return spark.createDataFrame(list(enumerate(values)), "query_id long, rank long")


def test_recall(spark):
    got = {r.k: r.recall for r in RT.recall(ranks(spark, [1, 3, 6, 11])).collect()}
    assert got == {1: 25.0, 5: 50.0, 10: 75.0}


def test_ties_and_relevance(spark):
    q = spark.createDataFrame([(0, [1.0, 0.0], 7)], "query_id long, vec array<double>, true_id long")
    g = spark.createDataFrame([(5, [1.0, 0.0]), (7, [1.0, 0.5]), (9, [1.0, 0.9]), (2, [0.0, 1.0])], "image_id long, vec array<double>")
    rank = lambda **k: RT.true_rank(q, g, **k).first()["rank"]
    assert (rank(), rank(ties="pessimistic"), rank(ties="by_id")) == (1, 3, 2)
    better = spark.createDataFrame([(5, [2.0, 0.0]), (7, [1.0, 0.0])], "image_id long, vec array<double>")
    assert RT.true_rank(q, better).first()["rank"] == 2
    rel = spark.createDataFrame([(0, 5), (0, 7)], "query_id long, image_id long")
    assert RT.true_rank(q, better, qrels=rel).first()["rank"] == 1


def test_blocked_path_equals_all_pairs(spark, monkeypatch):
    rng = np.random.default_rng(3)
    v = spark.createDataFrame([(i, [float(x) for x in r]) for i, r in enumerate(rng.normal(size=(60, 6)))], "vec_id long, embedding array<double>")
    q, g = E.sides(AL.pairs(v, 0.3))
    monkeypatch.setattr(RT, "QUERY_BLOCK", 17)
    got = sorted((r.query_id, r["rank"], r.image_id) for r in RT.topk(q, g, 5).collect())
    scores = RT.score(q, g).toPandas()
    want = []
    for i, own in scores.groupby("query_id"):
        best = own.sort_values(["score", "image_id"], ascending=[False, True]).head(5)
        want += [(i, n, m) for n, m in enumerate(best.image_id, 1)]
    assert got == sorted(want)
    true = {r.query_id: r["rank"] for r in RT.true_rank(q, g).collect()}
    for i, own in scores.groupby("query_id"):
        s0 = own[own.image_id == i].score.iloc[0]
        assert true[i] == 1 + int((own[own.image_id != i].score > s0).sum())


def test_null_vectors_take_no_part(spark):
    q = spark.createDataFrame([(0, [1.0, 0.0], 1), (1, None, 1), (2, [None, 1.0], 1)], "query_id long, vec array<double>, true_id long")
    g = spark.createDataFrame([(1, [1.0, 0.0]), (2, None), (3, [None, 2.0]), (4, [2.0, 0.0])], "image_id long, vec array<double>")
    assert [(r.query_id, r["rank"], r.image_id) for r in RT.topk(q, g, 5).orderBy("rank").collect()] == [(0, 1, 4), (0, 2, 1)]
    assert [tuple(r) for r in RT.true_rank(q, g).collect()] == [(0, 2)] and RT.score(q, g).count() == 2
    assert RT.topk(q.where("query_id > 0"), g).count() == 0
    with pytest.raises(Exception, match="one length|mismatch"):
        RT.topk(q, g.unionAll(spark.createDataFrame([(5, [1.0])], g.schema))).collect()


def test_best_of_a_kind_is_the_best_of_its_qrels(spark, monkeypatch):
    rng = np.random.default_rng(8)
    rows = [(i, [float(x) for x in r], i % 4) for i, r in enumerate(rng.normal(size=(50, 5)))]
    q, g = spark.createDataFrame(rows, "query_id long, vec array<double>, kind int"), spark.createDataFrame(rows, "image_id long, vec array<double>, kind int")
    rel = q.select("query_id", "kind").join(g.select("image_id", "kind"), "kind").where("query_id <> image_id").select("query_id", "image_id")
    monkeypatch.setattr(RT, "QUERY_BLOCK", 13)
    assert sorted(map(tuple, RT.true_rank(q, g, same="kind").collect())) == sorted(map(tuple, RT.true_rank(q, g, qrels=rel).collect()))


def test_work_is_counted_where_it_is_done(spark):
    v = spark.createDataFrame([(i, [float(i), 1.0]) for i in range(30)], "vec_id long, embedding array<double>").repartition(3)
    done = RT.work(*E.sides(AL.pairs(v, 0.3)), 2).first()
    assert (done.pairs_scored, done.multiply_adds, done.rows_ranked) == (900, 1800, 30) and 30 <= done.rows_emitted <= 900


def test_strength_moves_recall(spark, small):
    at = {}
    for alpha in (0.0, 0.1, 0.2, 0.35, 1.0):
        at[alpha] = {r.k: r.recall for r in RT.recall(RT.true_rank(*E.sides(E.pairs(spark, small, alpha)))).collect()}
    first = [at[a][1] for a in sorted(at)]
    assert first == sorted(first) and at[1.0][1] == 100 and at[0.0][1] < 2
    assert all(r[1] <= r[5] <= r[10] for r in at.values())


def test_grid_has_the_reported_shape(spark, small):
    grid = {(r.model, r.train_corpus, r.eval_corpus, r.k): r.recall for r in E.recall_grid(spark, small).collect()}
    for k in RT.KS:
        assert grid["DE16", "-", "W", k] > grid["AL", "W", "W", k] > grid["AL", "C", "W", k]
        assert grid["FU", "-", "W", k] > grid["AL", "C", "W", k] >= grid["AL", "F", "W", k]
        assert all(grid[m, "-", "W", k] < grid[m, "-", c, k] for m in ("DE16", "FU") for c in "CF")


def test_gaps_of_the_published_grid(spark):
    rows = [("DE16", "-", "W", 47.9), ("DE16", "-", "C", 58.4), ("DE16", "-", "F", 68.7), ("FU", "-", "W", 8.76), ("FU", "-", "C", 50.33), ("FU", "-", "F", 72.52), ("AL", "W", "W", 15.3), ("AL", "C", "C", 42.6), ("AL", "F", "F", 59.4), ("AL", "C", "W", 1.1), ("AL", "F", "W", 0.9)]
    grid = spark.createDataFrame([(*r[:3], 1, r[3]) for r in rows], "model string, train_corpus string, eval_corpus string, k int, recall double")
    got = {(r.model, r.eval_corpus, r.kind): round(r.points, 2) for r in RT.gaps(grid).collect()}
    assert got == {
        ("DE16", "C", "zero_shot"): -10.5, ("DE16", "F", "zero_shot"): -20.8, ("FU", "C", "zero_shot"): -41.57, ("FU", "F", "zero_shot"): -63.76,
        ("AL", "C", "in_domain"): -27.3, ("AL", "F", "in_domain"): -44.1, ("AL", "C", "transferred"): -41.5, ("AL", "F", "transferred"): -58.5,
    }


def test_approximate_search_finds_most(spark, small):
    got = {r.kind: r.recall_vs_exact for r in E.recall_ann(spark, small).collect()}
    assert got["lsh"] > 0.3 and got["ivf"] > 0.3


def test_all_pairs_are_scored_in_order_by_blocks(spark, monkeypatch):
    rng = np.random.default_rng(5)
    q = [(i, [float(x) for x in r]) for i, r in enumerate(rng.normal(size=(70, 7)))]
    g = [(i, [float(x) for x in r]) for i, r in enumerate(rng.normal(size=(23, 7)))]
    monkeypatch.setattr(RT, "QUERY_BLOCK", 40)
    df = RT.score(spark.createDataFrame(q, "query_id long, vec array<double>"), spark.createDataFrame(g, "image_id long, vec array<double>").repartition(3))
    assert "CartesianProduct" not in (plan := df._jdf.queryExecution().toString()) and "NestedLoop" not in plan  # no expression tree is walked for a pair
    got = {(r.query_id, r.image_id): r.score for r in df.collect()}
    want = {}
    for i, a in q:
        for j, b in g:
            s = a[0] * b[0]
            for x, y in zip(a[1:], b[1:]):
                s += x * y
            want[i, j] = s
    assert got == want  # to the last bit


def test_scores_round_halves_of_the_scaled_value_away():
    x = np.array([0.0000005, -0.0000005, 0.1234565, 2.5e-7, -2.0, 1.0000015])
    got = RT._rounded(x, 6)
    assert np.abs(got * 1e6 - np.rint(got * 1e6)).max() < 1e-6 and got[:2].tolist() == [1e-6, -1e-6] and got[4] == -2.0 and got[3] == 0.0


def test_rounded_scores_of_all_pairs_take_little_room(spark, tmp_path):
    rng = np.random.default_rng(3)
    vecs = [x / np.linalg.norm(x, axis=1)[:, None] / 3 for x in rng.normal(size=(2, 2048, 64))]
    q, g = (spark.createDataFrame([(3 * i, [float(v) for v in r]) for i, r in enumerate(x)], f"{name}_id long, vec array<double>") for x, name in zip(vecs, ("query", "image")))
    RT.score(q, g.coalesce(1), 6).write.parquet(path := f"{tmp_path}/scores")
    assert sum(f.stat().st_size for f in tmp_path.rglob("*.parquet")) < 5 * 2048**2  # 8.3 bytes a row in the order of the ids
    got = spark.read.parquet(path).toPandas()
    found = np.full((2048, 2048), np.nan)
    found[got.query_id.to_numpy() // 3, got.image_id.to_numpy() // 3] = got.score
    assert len(got) == 2048**2 and (found.view(np.int64) == RT._rounded(RT._in_order(vecs[0], np.ascontiguousarray(vecs[1].T)), 6).view(np.int64)).all()


@pytest.mark.parametrize("odd", [0.0, 5e-7, 0.5, 1e160, float("inf"), float("nan")])
def test_rounded_scores_are_those_of_the_sums_in_order(spark, monkeypatch, odd):
    monkeypatch.setattr(RT, "SORTED_ROWS", 40)
    monkeypatch.setattr(RT, "REPEATS", 2)
    rng = np.random.default_rng(4)
    q, g = rng.normal(size=(70, 5)) / 40, np.repeat(rng.normal(size=(13, 5)) / 40, 7, axis=0)
    q[3], q[5], q[6], g[8], g[9] = 0, [odd, 0, 0, 0, 0], [1e-3, -1e-3, 1e-3, -1e-3, 0], [1, 0, 0, 0, 0], [5e-4, 5e-4, -5e-4, -5e-4, 0]
    sides = (spark.createDataFrame([(i, [float(v) for v in r]) for i, r in enumerate(x)], f"{name}_id long, vec array<double>") for x, name in ((q, "query"), (g, "image")))
    got = {(r.query_id, r.image_id): r.score for r in RT.score(*sides, 3).collect()}
    want = RT._rounded(RT._in_order(q, np.ascontiguousarray(g.T)), 3)
    assert len(got) == want.size and {k: repr(v) for k, v in got.items()} == {(i, j): repr(float(want[i, j])) for i, j in np.ndindex(want.shape)}


def test_products_near_a_half_are_summed_in_order():
    rng = np.random.default_rng(6)
    q, m = rng.integers(-3, 4, (64, 9)) / 2.0, rng.integers(-3, 4, (9, 500)) / 1000.0
    m[:, 7:] = rng.normal(size=(9, 493))
    want = RT._whole(RT._in_order(q, m), 3)
    assert (RT._whole_products(q, m, 3).view(np.int64) == want.view(np.int64)).all() and (np.abs(RT._in_order(q, m) * 1e3 % 1 - 0.5) < 1e-9).any()
