import zlib

import numpy as np

from pairlab.llm import quality, queries


def test_query_on_held_out_rows(spark, small):
    got = {r.doc_id: r for r in queries.QUERIES["op1_quality"](spark, small).collect()}
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{small}/labels.parquet").collect()}
    assert len(got) == 1000
    held = [(got[i], y) for i, y in labels.items() if got[i].held_out]
    assert all(r.held_out == (zlib.crc32(str(i).encode()) % 5 == 0) and 0 <= r.score <= 1 and r.predicted == int(r.score >= 0.3) for i, r in got.items())
    good, bad = [r.score for r, y in held if y == 1], [r.score for r, y in held if y == 0]
    assert np.mean([[g > b for b in bad] for g in good]) > 0.95


def test_held_out_labels_are_never_learned(spark, small):
    docs, labels = spark.read.parquet(f"{small}/documents.parquet"), spark.read.parquet(f"{small}/labels.parquet")
    flipped = labels.selectExpr("doc_id", "CASE WHEN crc32(cast(cast(doc_id AS string) AS binary)) % 5 = 0 THEN 1 - quality ELSE quality END AS quality")
    a = {r.doc_id: r.score for r in quality.classify(docs, labels).collect()}
    assert a == {r.doc_id: r.score for r in quality.classify(docs, flipped).collect()}


def test_odd_rows(spark, odd_docs, no_docs):
    labels = spark.createDataFrame([(1, 1, "z"), (2, 0, "z"), (3, None, "z"), (None, 1, "z"), (6, 1, "z"), (8, 0, "z"), (8, 7, "z")], "doc_id long, quality int, text string")
    got = quality.classify(odd_docs, labels).collect()
    assert len(got) == 10 and all(0 <= r.score <= 1 for r in got)
    assert quality.classify(no_docs, labels).count() == 0
    assert {r.predicted for r in quality.classify(odd_docs, labels.where("doc_id < 0")).collect()} == {1}


def test_temperature_does_not_change_the_order():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(600, 5))
    y = (x[:, 0] + rng.normal(size=600) > 0).astype(int)
    net = quality.train(x, y, np.arange(600) % 4 == 0)
    s = net.score(x)
    assert np.mean(s[y == 1]) > np.mean(s[y == 0]) and 0.25 <= net.temperature <= 8


def test_brute_force_of_the_whole_method(spark, tiny, rows):
    """Scores of the query against the same method in one process: counts by loops, pooling by plain means."""
    docs, labels = rows("documents"), rows("labels")
    index, total = quality.index_vectors(), np.zeros((quality.BUCKETS, quality.DIMENSIONS))
    code = {}

    def codes(text):
        out = [code.get(c) or code.setdefault(c, divmod(quality._code(c), quality.SHAPES)) for c in (text or "").split()]
        return [w for w, _ in out], [s for _, s in out]

    for d in docs:
        w, s = codes(d["text"])
        pairs = [*zip(w, w[1:]), *zip(w, w[2:]), *zip(w, s), *zip(s, s[1:])]
        for a, b in pairs:
            total[a] += index[b]
            total[b] += index[a]
    norm = np.linalg.norm(total, axis=1, keepdims=True)
    vectors = (total / np.where(norm > 0, norm, 1)).astype(np.float32)

    def features(text):
        w, s = codes(text)
        if not w:
            return [0.0] * (4 * quality.DIMENSIONS) + [0.0, 1.0]
        a, b = vectors[w].astype(np.float64), vectors[s].astype(np.float64)
        means = [a.sum(0), b.sum(0), (a[:-1] * a[1:]).sum(0), (b[:-1] * b[1:]).sum(0)]
        return [*np.concatenate(means) / len(w), np.log1p(len(w)) / 10, 1.0]

    x = {d["doc_id"]: features(d["text"]) for d in docs}
    fold = lambda i: zlib.crc32(str(i).encode()) % quality.FOLDS
    learned = sorted((r["doc_id"], r["quality"]) for r in labels if fold(r["doc_id"]) and r["doc_id"] in x)
    net = quality.train(np.array([x[i] for i, _ in learned], dtype=np.float32), np.array([y for _, y in learned]), np.array([fold(i) == 1 for i, _ in learned]))
    got = {r.doc_id: r for r in queries.QUERIES["op1_quality"](spark, tiny).collect()}
    want = dict(zip(x, net.score(np.array(list(x.values()), dtype=np.float32))))
    assert set(got) == set(want)
    assert all(abs(got[i].score - s) < 1e-3 and (got[i].predicted == int(s >= 0.3) or abs(s - 0.3) < 1e-3) for i, s in want.items())


def test_repeated_documents_do_not_widen_the_sample(spark):
    docs = spark.createDataFrame([(1, "good plain words here", "x")] * 50 + [(2, "BAD BAD BAD!!!", "x"), (1, "another text of one", "x")], "doc_id long, text string, times string")
    labels = spark.createDataFrame([(1, 1), (2, 0), (2, 0)], "doc_id long, quality int")
    assert quality.classify(docs, labels).count() == 52
