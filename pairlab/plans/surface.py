"""Queries of sources, sinks, Python functions and streams."""

from __future__ import annotations

from pyspark.sql import functions as F

from pairlab.functions import lexicon as lex
from pairlab.functions import udfs as U
from pairlab.operators import annotate as A
from pairlab.operators import features as FE
from pairlab.operators import images as I
from pairlab.operators import retrieval as R
from pairlab.operators import split as S
from pairlab.plans.corpus import CORPUS, DRAW, LINES, N_TEST, STRUCTURED, corpus_lines, lines
from pairlab.plans.evaluation import PAIRS, pairs, ranks_sql, sides
from pairlab.plans.registry import query
from pairlab.session import durable, fresh_path, ship_package
from pairlab.sources.archive import SCHEMA as ARCHIVE_SCHEMA
from pairlab.sources.archive import FeatureArchive
from pairlab.sources.captions import spread, table
from pairlab.sources.sinks import write_archives, write_release
from pairlab.streaming import captions as ST

# files there and back

_STRUCT = f"{STRUCTURED} SELECT row_id, caption, toks, CAST(n_tok AS INTEGER) AS n_tok FROM structured"


def _structured(spark, sf_dir):
    return A.structure(lines(spark, sf_dir)).select("row_id", "caption", "toks", "n_tok")


@query("roundtrip_csv", _STRUCT)
def roundtrip_csv(spark, sf_dir):
    path = fresh_path(spark, "csv")
    _structured(spark, sf_dir).withColumn("toks", F.to_json("toks")).write.options(header=True, escape='"').csv(path)
    back = spark.read.schema("row_id long, caption string, toks string, n_tok int").options(header=True, escape='"', multiLine=True).csv(path)
    return back.withColumn("toks", F.from_json("toks", "array<string>"))


@query("roundtrip_json", _STRUCT)
def roundtrip_json(spark, sf_dir):
    path = fresh_path(spark, "json")
    df = _structured(spark, sf_dir)
    df.write.json(path)
    return spark.read.schema(df.schema).json(path)


@query("roundtrip_orc", _STRUCT)
def roundtrip_orc(spark, sf_dir):
    path = fresh_path(spark, "orc")
    df = _structured(spark, sf_dir)
    df.write.orc(path)
    return spark.read.schema(df.schema).orc(path)


@query("roundtrip_partitioned", f"{CORPUS}, s AS (SELECT *, row_number() OVER (ORDER BY {DRAW}, row_id) <= {N_TEST} AS test FROM corpus) SELECT row_id, caption FROM s WHERE test")
def roundtrip_partitioned(spark, sf_dir):
    """The release by split; reading the test split opens only its folder."""
    path = fresh_path(spark, "release")
    write_release(S.train_test(corpus_lines(spark, sf_dir).select("row_id", "caption"), N_TEST), path)
    return spark.read.parquet(path).where("split = 'test'").select("row_id", "caption")


_SIDES = "SELECT vec_id, CASE WHEN vec_id % 11 = 0 THEN 1 ELSE 8 * (1 + vec_id % 90) END AS width, CASE WHEN vec_id % 11 = 0 THEN 1 ELSE 8 * (1 + vec_id % 5) END AS height FROM embeddings"


@query("source_binary", f"SELECT CAST(vec_id AS VARCHAR) AS media_id, CAST(width AS BIGINT) AS width, CAST(height AS BIGINT) AS height, CASE WHEN least(width, height) < 2 THEN 'too_small' END AS reason FROM ({_SIDES})")
def source_binary(spark, sf_dir):
    """PNG rows read back from a Parquet image table, and their headers judged."""
    df = I.rasters(table(spark, sf_dir, "embeddings"))
    stored = I.write(df, fresh_path(spark, "images"))
    return I.validate(stored, 2).select("media_id", "width", "height", "reason")


@query(
    "source_archive",
    """WITH b AS (SELECT vec_id AS image_id, CAST(embedding AS DOUBLE[]) AS e, unnest(range(0, 36)) AS i FROM embeddings)
    SELECT image_id, CAST(count(*) AS INTEGER) AS boxes, round(sum(list_sum(e[i % 57 + 1 : i % 57 + 8])), 5) AS feat_sum FROM b GROUP BY image_id""",
)
def source_archive(spark, sf_dir):
    ship_package(spark)
    path = fresh_path(spark, "archives")
    write_archives(FE.regions(table(spark, sf_dir, "embeddings")), path)
    spark.dataSource.register(FeatureArchive)
    back = spark.read.format("feature_archive").schema(ARCHIVE_SCHEMA).load(path)
    return back.select("image_id", F.size("boxes").alias("boxes"), F.round(F.aggregate(F.flatten("feats"), F.lit(0.0), lambda s, x: s + x), 5).alias("feat_sum"))


@query("join_cross_scored", f"{PAIRS} SELECT q.id AS query_id, g.id AS image_id, round(list_reduce(list_transform(list_zip(q.txt, g.img), lambda p: p[1] * p[2]), lambda s, x: s + x), 6) AS score FROM pairs q CROSS JOIN pairs g")
def join_cross_scored(spark, sf_dir):
    q, g = sides(durable(pairs(spark, sf_dir), "pairs"))
    return R.score(q, spread(g), 6)


# Python functions

_LETTERS = "[aeiouyáéíóúàèìòùâêîôûäëïöüœæ]+"


@query("udf_arrow", f"{STRUCTURED}, w AS (SELECT DISTINCT lower(unnest(toks)) AS word FROM structured) SELECT word, CAST(greatest(len(regexp_extract_all(word, '{_LETTERS}')) - CAST(regexp_matches(word, '[^aeiouyl]e$') AS INTEGER), 1) AS INTEGER) AS syllables FROM w WHERE regexp_matches(word, '^\\p{{L}}')")
def udf_arrow(spark, sf_dir):
    ship_package(spark)
    w = A.structure(lines(spark, sf_dir)).select(F.explode("toks").alias("t")).select(F.lower("t").alias("word")).distinct().where(F.col("word").rlike(r"^\p{L}"))
    return w.select("word", U.syllables_udf()("word").alias("syllables"))


@query("udf_pandas", "SELECT event_id, round(CASE WHEN x <= 1 THEN 1.5 * x * x * x - 2.5 * x * x + 1 WHEN x < 2 THEN -0.5 * x * x * x + 2.5 * x * x - 4 * x + 2 ELSE 0 END, 6) AS weight FROM (SELECT event_id, abs(CAST(event_id % 500 AS DOUBLE) / 113 - 2.2) AS x FROM events)")
def udf_pandas(spark, sf_dir):
    ship_package(spark)
    x = (F.col("event_id") % 500).cast("double") / 113 - 2.2
    return table(spark, sf_dir, "events").select("event_id", F.round(U.weights_udf()(x), 6).alias("weight"))


@query("udaf_recall", f"{PAIRS}, {ranks_sql('pairs')} SELECT query_id % 5 AS fold, round(100 * avg(CASE WHEN rank <= 5 THEN 1.0::DOUBLE ELSE 0 END), 6) AS r5 FROM ranks GROUP BY 1")
def udaf_recall(spark, sf_dir):
    ranks = R.true_rank(*sides(pairs(spark, sf_dir))).withColumn("fold", F.col("query_id") % 5).withColumn("five", F.lit(5))
    return ranks.groupBy("fold").agg(F.round(U.recall_udaf()("rank", "five"), 6).alias("r5"))


@query("udtf_sentences")
def udtf_sentences(spark, sf_dir):
    ship_package(spark)
    U.register(spark)
    return spark.sql("SELECT item_id, s.sent_no, s.n_tok, s.sentence FROM {benchmark} b, LATERAL caption_sentences(b.text) s", benchmark=table(spark, sf_dir, "benchmark"))


@query("udtf_funnel", f"{STRUCTURED} SELECT 0 AS stage, count(*) AS kept FROM structured UNION ALL SELECT 1, count(*) FILTER (WHERE n_tok BETWEEN 10 AND 300) FROM structured UNION ALL SELECT 2, count(*) FILTER (WHERE n_tok BETWEEN 10 AND 300 AND n_sent BETWEEN 1 AND 7) FROM structured")
def udtf_funnel(spark, sf_dir):
    """Counts of every partition, summed: the table function never gathers the table."""
    ship_package(spark)
    U.register(spark)
    df = A.structure(lines(spark, sf_dir)).select("row_id", "n_tok", "n_sent")
    counts = spark.sql("SELECT stage, kept FROM funnel_counts(TABLE(SELECT n_tok, n_sent, pmod(row_id, 64) AS part FROM {c}) PARTITION BY part)", c=df)
    return counts.groupBy("stage").agg(F.sum("kept").alias("kept"))


@query("sql_function", "SELECT doc_id, round(n_chars / 1000.0, 6) AS kchars FROM documents")
def sql_function(spark, sf_dir):
    ship_package(spark)
    U.register(spark)
    return spark.sql("SELECT doc_id, round(share_of(CAST(n_chars AS DOUBLE), 1000.0D), 6) AS kchars FROM {d}", d=table(spark, sf_dir, "documents"))


# streams

ARRIVALS = f"""WITH lines AS ({LINES}), n AS (SELECT count(*) AS n FROM lines), numbered AS (SELECT row_id, media_id, caption, row_number() OVER (ORDER BY row_id) - 1 AS i FROM lines),
arrivals AS (SELECT event_id, ts, row_id, media_id, caption FROM events JOIN numbered ON i = event_id % (SELECT n FROM n))"""


def arrivals(spark, sf_dir, files: int = 4):
    """A folder of caption arrivals in order of time, one file for each span of it, read as a stream."""
    df = lines(spark, sf_dir)
    from pyspark.sql import Window

    per_doc = df.groupBy("media_id").agg(F.count(F.lit(1)).alias("c"))
    before = F.coalesce(F.sum("c").over(Window.orderBy("media_id").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = per_doc.withColumn("base", before)  # fixture: a row for each document
    numbered = df.join(offsets, "media_id").withColumn("i", F.col("base") + F.row_number().over(Window.partitionBy("media_id").orderBy("row_id")) - 1)
    n = F.broadcast(df.agg(F.count(F.lit(1)).alias("n")))  # one row
    ev = table(spark, sf_dir, "events").select("event_id", utc("ts").alias("ts")).crossJoin(n).withColumn("i", F.col("event_id") % F.col("n"))
    path = fresh_path(spark, "arrivals")
    out = durable(ev.join(numbered, "i").select("event_id", "ts", "row_id", "media_id", "caption"), "arrived")
    lo, hi = out.agg(F.min(F.unix_micros("ts")), F.max(F.unix_micros("ts"))).first()
    for k in range(files if lo is not None else 0):  # one after the other: streams take files by age
        at = (F.unix_micros("ts") - lo) * files / (hi - lo + 1)
        out.where((at >= k) & (at < k + 1)).coalesce(1).write.mode("append").parquet(path)
    return ST.read(spark, path)


def utc(c):
    """The instant of a zoneless timestamp in UTC, whatever the session's zone."""
    return F.convert_timezone(F.lit("UTC"), F.current_timezone(), F.col(c).cast("timestamp_ntz")).cast("timestamp")


def _windowed(df):
    return df.select(F.unix_seconds("window.start").alias("w_start"), *[c for c in df.columns if c != "window"])


_ARRIVED = A.structure_sql("SELECT * FROM arrivals")


@query("stream_filter", f"{ARRIVALS}, {_ARRIVED} SELECT event_id FROM structured WHERE n_tok BETWEEN 10 AND 300 AND n_sent BETWEEN 1 AND 7 AND sent_len_min >= 5")
def stream_filter(spark, sf_dir):
    from pairlab.operators import filters as FL

    df = FL.apply(A.structure(arrivals(spark, sf_dir)), [FL.token_bounds(), FL.sentence_bounds(), FL.min_sentence_len()])
    return ST.drain(df.select("event_id"))


@query("stream_tumbling", f"{ARRIVALS} SELECT CAST(epoch(time_bucket(INTERVAL 1 HOUR, ts)) AS BIGINT) AS w_start, count(*) AS captions, CAST(sum(len(caption)) AS BIGINT) AS chars FROM arrivals GROUP BY 1")
def stream_tumbling(spark, sf_dir):
    return _windowed(ST.drain(ST.tumbling(arrivals(spark, sf_dir)), "complete"))


@query("stream_sliding", f"{ARRIVALS}, b AS (SELECT time_bucket(INTERVAL 30 MINUTE, ts) AS t FROM arrivals), w AS (SELECT t AS w FROM b UNION ALL SELECT t - INTERVAL 30 MINUTE FROM b) SELECT CAST(epoch(w) AS BIGINT) AS w_start, count(*) AS captions FROM w GROUP BY 1")
def stream_sliding(spark, sf_dir):
    return _windowed(ST.drain(ST.sliding(arrivals(spark, sf_dir)), "complete"))


@query(
    "stream_session",
    f"""{ARRIVALS}, s AS (SELECT media_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY media_id ORDER BY ts) <= INTERVAL 20 MINUTE THEN 0 ELSE 1 END AS new FROM arrivals),
    g AS (SELECT media_id, ts, sum(new) OVER (PARTITION BY media_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM s) SELECT media_id, epoch_us(min(ts)) AS w_start, count(*) AS captions FROM g GROUP BY media_id, g""",
)
def stream_session(spark, sf_dir):
    df = ST.drain(ST.sessions(arrivals(spark, sf_dir)), "complete")
    return df.select("media_id", F.unix_micros("session_window.start").alias("w_start"), "captions")


@query("stream_dedup", f"{ARRIVALS} SELECT count(DISTINCT row_id) AS row_count FROM arrivals")
def stream_dedup(spark, sf_dir):
    df = ST.drain(ST.deduplicated(arrivals(spark, sf_dir), "400 days"))
    return df.agg(F.count(F.lit(1)).alias("row_count"))


@query("stream_cap", f"{ARRIVALS} SELECT md5(caption) AS caption_md5, least(5, count(DISTINCT media_id)) AS images FROM arrivals GROUP BY caption")
def stream_cap(spark, sf_dir):
    """Images kept for each caption; which five depends on the order of arrival."""
    kept = ST.drain(ST.capped(arrivals(spark, sf_dir)))
    return kept.join(lines(spark, sf_dir).select("row_id", "caption"), "row_id").groupBy(F.md5("caption").alias("caption_md5")).agg(F.count(F.lit(1)).alias("images"))


@query("stream_late")
def stream_late(spark, sf_dir):
    """Windows that the watermark has closed, as appended; later rows for them are dropped."""
    return _windowed(ST.drain(ST.tumbling(arrivals(spark, sf_dir), late="10 minutes"), "append"))


@query("stream_join", f"{ARRIVALS}, w AS (SELECT DISTINCT event_id, lower(unnest(regexp_extract_all(caption, '[\\p{{L}}\\p{{N}}]+|[^\\s\\p{{L}}\\p{{N}}]'))) AS word FROM arrivals) SELECT event_id, word FROM w WHERE word IN ({', '.join(repr(x) for x in lex.BLOCKLIST)})")
def stream_join(spark, sf_dir):
    words = spark.createDataFrame([(w,) for w in lex.BLOCKLIST], "word string")
    return ST.drain(ST.joined(arrivals(spark, sf_dir), words)).select("event_id", "word")
