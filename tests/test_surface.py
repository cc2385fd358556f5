"""Readers, sinks, streams, and plans of the scale paths."""

import pytest
from pyspark.sql import functions as F

from pairlab import session
from pairlab.operators import dedup as D
from pairlab.plans import corpus, surface
from pairlab.sources import captions as C
from pairlab.sources import sinks
from pairlab.streaming import captions as ST


def test_reading_captions_in_every_format(spark, tmp_path):
    df = spark.createDataFrame([(1, "m1", 'a "quoted", caption'), (2, "m2", "two\nlines")], C.SOURCE_SCHEMA)
    for fmt in ("csv", "json", "parquet", "orc"):
        path = f"{tmp_path}/{fmt}"
        writer = df.write.options(header=True, escape='"') if fmt == "csv" else df.write
        getattr(writer, fmt)(path)
        assert sorted(map(tuple, C.read_captions(spark, path, fmt).collect())) == sorted(map(tuple, df.collect()))
    (tmp_path / "t").mkdir()
    (tmp_path / "t/x.html").write_text("<html><title> A title </title><p>b</p></html>")
    assert [r.caption for r in C.read_captions(spark, f"{tmp_path}/t", "html").collect()] == ["A title"]


def test_release_and_bucketed_join(spark, tmp_path):
    df = spark.createDataFrame([(1, [1, 2], "train"), (2, [3], "test")], "row_id long, a array<int>, split string")
    sinks.write_release(df, f"{tmp_path}/r")
    sinks.write_release(df, f"{tmp_path}/c", "csv")
    back = spark.read.parquet(f"{tmp_path}/r")
    assert back.where("split = 'test'").count() == 1 and back.select("license").distinct().count() == 1
    assert (tmp_path / "c/split=train").exists()


def test_cap_over_a_stream_equals_batch(spark, tiny):
    df = surface.arrivals(spark, tiny)
    got = ST.drain(ST.capped(df)).groupBy("row_id").count()
    rows = got.collect()
    assert all(r["count"] == 1 for r in rows)
    lines = corpus.lines(spark, tiny)
    arrived = lines.join(ST.drain(df).select("row_id").distinct(), "row_id", "left_semi")
    assert len(rows) == D.cap_images(arrived).count()


def test_cap_keeps_state_by_bucket_over_triggers(spark, tmp_path):
    import datetime as dt

    t0 = dt.datetime(2024, 1, 1)
    made = [(e, t0 + dt.timedelta(seconds=e), 1000 * (e % 7) + e % 11, e % 11, None if e % 7 == 6 else f"caption {e % 7}") for e in range(200)]
    for part in (made[:20], made[20:25], made[25:]):
        spark.createDataFrame(part, ST.ARRIVAL).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    got = [(r.row_id // 1000, r.media_id) for r in ST.drain(ST.capped(ST.read(spark, f"{tmp_path}/in"), k=3, buckets=2)).collect()]
    want = {}
    for _, _, row, image, _ in made:  # in order of arrival, over all triggers
        own = want.setdefault(row // 1000, [])
        if len(own) < 3 and image not in own:
            own.append(image)
    assert sorted(got) == sorted((c, i) for c, own in want.items() for i in own) and len(want) == 7


def test_scan_is_pruned_and_rules_stay_in_the_jvm(spark, tiny):
    from pairlab.plans import relational

    plan = relational.scan_pruned(spark, tiny)._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(lang), EqualTo(lang,en)]" in plan and "ReadSchema: struct<doc_id:bigint,lang:string,n_chars:bigint>" in plan
    text = corpus.corpus_lines(spark, tiny)._jdf.queryExecution().executedPlan().toString()
    assert not any(w in text for w in ("Python", "Arrow", "Pandas")) and "WindowGroupLimit" in text


def test_the_sessions_own_shared_folder_wins(spark):
    path = session.fresh_path(spark, "x")
    own = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    assert path.startswith(own or "file://") and session.fresh_path(spark, "x") != path


def test_no_local_folder_on_a_cluster(spark, monkeypatch):
    if not spark.sparkContext.getConf().get("spark.checkpoint.dir"):
        monkeypatch.setattr(spark.sparkContext, "master", "yarn")
        with pytest.raises(RuntimeError):
            session.shared_root(spark)


def test_row_ids_do_not_collide(spark):
    df = spark.createDataFrame([(1, 3), (2, 1 << 24)], "k long, n long")
    assert df.where("k = 1").select(C.row_id("k", "n")).first().row_id == (1 << 24) + 3
    with pytest.raises(Exception, match="more than"):
        df.select(C.row_id("k", "n")).collect()


def test_near_duplicates_verify(spark):
    base = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon phi chi psi omega"
    rows = [(1, base), (2, base + " end"), (3, base[::-1]), (4, "short one"), (5, base)]
    df = spark.createDataFrame(rows, "row_id long, caption string")
    assert {(r.row_id, r.class_id) for r in D.near(df, 0.8).collect()} == {(1, 1), (2, 1), (3, 3), (4, 4), (5, 1)}


def test_multiplicity_counts(spark):
    df = spark.createDataFrame([("a", 1), ("a", 2), ("b", 1), ("a", 1)], "caption string, media_id long")
    assert {(r.multiplicity, r.groups) for r in D.multiplicity(df).collect()} == {(2, 1), (1, 1)}
    assert df.select(F.count("*")).first()[0] == 4
