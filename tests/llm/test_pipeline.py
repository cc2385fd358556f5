import zlib

import corpus_pipeline
from pairlab.llm import line_dedup, quality, simhash
from pairlab.llm.common import durable


def test_stages_in_turn(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    frames = [docs]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        frames.append(durable(stage(spark, frames[-1], tiny), "stage"))
        assert frames[-1].columns == docs.columns
    good, lines, unique = frames[1:]
    scores = {r.doc_id: r.predicted for r in quality.classify(docs, spark.read.parquet(f"{tiny}/labels.parquet")).collect()}
    assert {r.doc_id for r in good.collect()} == {i for i, p in scores.items() if p == 1}
    texts = {r.doc_id: r.text for r in good.collect()}
    gone = {r.owner: set(r.gone) for r in line_dedup.removals(good).collect()}
    left = {i: "\n".join(x for k, x in enumerate(t.split("\n")) if k not in gone.get(i, ())) for i, t in texts.items()}
    assert {r.doc_id: r.text for r in lines.collect()} == {i: t for i, t in left.items() if t.strip() or i not in gone}
    assert all(r.n_chars == len(r.text) for r in lines.collect())
    groups = {r.doc_id: r.component_id for r in simhash.near_duplicates(lines).collect()}
    assert {r.doc_id for r in unique.collect()} == set(groups.values())
    pieces = corpus_pipeline.STAGES[-1][1](spark, unique, tiny).collect()
    assert {p.doc_id for p in pieces} == set(groups.values())
    again = corpus_pipeline.run(spark, tiny).collect()
    assert sorted(map(tuple, again)) == sorted(map(tuple, pieces)) and zlib.crc32(b"") == 0


def test_stages_on_odd_tables(spark, odd_docs, no_docs, tmp_path):
    spark.createDataFrame([(1, 1, 0), (2, 0, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    for docs in (odd_docs, no_docs):
        for _, stage in corpus_pipeline.STAGES:
            docs = durable(stage(spark, docs, str(tmp_path)), "stage")
        assert docs.columns[0] == "doc_id"
