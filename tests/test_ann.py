import numpy as np

from pairlab.operators import retrieval as RT
from pairlab.plans import evaluation as E


def test_approximate_search_reaches_nine_tenths(spark, small):
    got = {r.kind: r.recall_vs_exact for r in E.recall_ann(spark, small).collect()}
    print(got)
    assert got["lsh"] >= 0.9 and got["ivf"] >= 0.9


def test_probes_are_the_nearest_buckets():
    m = np.array([[[0.5, -0.1, 2.0]]])
    assert RT._probed(m, 3, 1).tolist() == [[[0b101]]]
    assert RT._probed(m, 3, 3).tolist() == [[[0b101, 0b111, 0b100]]]
    assert sorted(RT._probed(m, 3, 8)[0, 0]) == list(range(8))


def test_searches_of_all_buckets_are_exact_and_copies_stay_in_order(spark):
    rng = np.random.default_rng(2)
    v = rng.normal(size=(300, 8))
    v /= np.linalg.norm(v, axis=1)[:, None]
    v[100:] = v[7]  # a large group of copies is one bucket, and ties go to the smaller id
    g = spark.createDataFrame([(i, [float(x) for x in r]) for i, r in enumerate(v)], "image_id long, vec array<double>").repartition(3)
    q = g.where("image_id % 10 = 0").withColumnRenamed("image_id", "query_id")
    rows = lambda df: sorted(map(tuple, df.collect()))
    want = rows(RT.topk(q, g, 10, in_order=True))
    assert [r[2] for r in want if r[0] == 100] == [7, *range(100, 109)]
    found = RT.lsh_topk(q, g, 10, tables=2, bits=3, probes=8)
    assert rows(found) == want and rows(RT.ivf_topk(q, g, 10, clusters=4, nprobe=4)) == want
    assert "Join" not in found._jdf.queryExecution().toString()  # candidates aren't rows of a shuffle
    some = rows(RT.lsh_topk(q, g, 10, tables=2, bits=3, probes=2))
    score = {(r[0], r[2]): r[3] for r in rows(RT.topk(q, g, 300, in_order=True))}
    assert some and all(score[r[0], r[2]] == r[3] for r in some)


def test_every_hundredth_row_is_a_query_against_all(spark, tiny):
    n = spark.read.parquet(f"{tiny}/embeddings.parquet").where("vec_id % 100 = 0").count()
    assert {r.exact_rows for r in E.recall_ann(spark, tiny).collect()} == {10 * n}
