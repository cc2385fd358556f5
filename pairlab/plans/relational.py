"""Generic operators around the corpus methods: scans, joins, aggregates, windows, sets, functions.

``shared`` registers one SQL text that Spark and DuckDB both run; the others are DataFrame code with its SQL."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pairlab.operators import annotate as A
from pairlab.operators import split as S
from pairlab.plans.corpus import CORPUS, LINES, N_TEST, STRUCTURED, corpus_lines, lines
from pairlab.plans.registry import query
from pairlab.session import durable
from pairlab.sources.captions import captions, table


def shared(name: str, sql: str) -> None:
    names = set(re.findall(r"\{(\w+)\}", sql))

    def run(spark, sf_dir) -> DataFrame:
        return spark.sql(sql, **{n: table(spark, sf_dir, n) for n in names})

    query(name, re.sub(r"\{(\w+)\}", r"\1", sql))(run)


# scans, projections, predicates


@query("scan_parquet", "SELECT doc_id, lang, source, n_chars FROM documents")
def scan_parquet(spark, sf_dir):
    return table(spark, sf_dir, "documents").select("doc_id", "lang", "source", "n_chars")


@query("scan_pruned", "SELECT doc_id, n_chars FROM documents WHERE lang = 'en'")
def scan_pruned(spark, sf_dir):
    return table(spark, sf_dir, "documents").where("lang = 'en'").select("doc_id", "n_chars")


@query("project_case", "SELECT doc_id, CASE WHEN n_chars < 500 THEN 'short' WHEN n_chars BETWEEN 500 AND 2000 THEN 'medium' ELSE 'long' END AS size_class FROM documents")
def project_case(spark, sf_dir):
    n = F.col("n_chars")
    return table(spark, sf_dir, "documents").select("doc_id", F.when(n < 500, "short").when(n.between(500, 2000), "medium").otherwise("long").alias("size_class"))


shared("filter_compound", "SELECT doc_id FROM {documents} WHERE lang IN ('en', 'de') AND n_chars BETWEEN 300 AND 3000 AND NOT (source = 'src1' OR source = 'src2')")
shared("filter_like", "SELECT doc_id FROM {documents} WHERE text LIKE '%license%' OR text LIKE 'The %'")
shared("filter_null", "SELECT d.doc_id, l.quality IS NULL AS unlabelled FROM {documents} d LEFT JOIN {labels} l ON d.doc_id = l.doc_id WHERE l.toxic IS NOT DISTINCT FROM NULL OR l.toxic = 1")

# joins

shared("join_inner", "SELECT d.doc_id, d.lang, l.quality FROM {documents} d JOIN {labels} l ON d.doc_id = l.doc_id")
shared("join_left", "SELECT d.doc_id, l.quality FROM {documents} d LEFT JOIN {labels} l ON d.doc_id = l.doc_id")
shared("join_full", "SELECT coalesce(c.c_custkey, o.o_custkey) AS custkey, count(o.o_orderkey) AS n_orders FROM {customer} c FULL OUTER JOIN {orders} o ON c.c_custkey = o.o_custkey GROUP BY coalesce(c.c_custkey, o.o_custkey)")


@query("join_broadcast", "SELECT s_suppkey, n_name, r_name FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def join_broadcast(spark, sf_dir):
    nation, region = (F.broadcast(table(spark, sf_dir, t)) for t in ("nation", "region"))  # 25 and 5 rows
    df = table(spark, sf_dir, "supplier").join(nation, F.col("s_nationkey") == F.col("n_nationkey")).join(region, F.col("n_regionkey") == F.col("r_regionkey"))
    return df.select("s_suppkey", "n_name", "r_name")


@query("join_semi", "SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)")
def join_semi(spark, sf_dir):
    return table(spark, sf_dir, "documents").select("doc_id").join(table(spark, sf_dir, "labels").where("quality = 1").select("doc_id"), "doc_id", "left_semi")


@query("join_anti", "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def join_anti(spark, sf_dir):
    return table(spark, sf_dir, "documents").select("doc_id").join(table(spark, sf_dir, "labels").select("doc_id"), "doc_id", "left_anti")


BANDS = [(0, 60), (60, 150), (150, 400), (400, 1_000_000)]
_BANDS_SQL = ", ".join(f"({i}, {a}, {b})" for i, (a, b) in enumerate(BANDS))


@query("join_theta", f"SELECT band, count(*) AS captions FROM ({LINES}) c JOIN (VALUES {_BANDS_SQL}) b(band, lo, hi) ON len(caption) >= lo AND len(caption) < hi GROUP BY band")
def join_theta(spark, sf_dir):
    bands = F.broadcast(spark.createDataFrame([(i, a, b) for i, (a, b) in enumerate(BANDS)], "band int, lo int, hi int"))  # four rows
    n = F.length("caption")
    return lines(spark, sf_dir).join(bands, (n >= F.col("lo")) & (n < F.col("hi"))).groupBy("band").agg(F.count(F.lit(1)).alias("captions"))


def range_join(left: DataFrame, right: DataFrame, keys: list[str], ts: str, other: str, seconds: int) -> DataFrame:
    """Pairs with ``other`` in (ts, ts + seconds]: an equi join on keys and time bins, a bound as the residual predicate."""
    micros = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    bin_of = lambda c: F.floor(micros(c) / (seconds * 1_000_000))
    a = left.withColumn("_bin", F.explode(F.array(bin_of(ts), bin_of(ts) + 1)))
    b = right.withColumn("_bin", bin_of(other))
    return a.join(b, [*keys, "_bin"]).where((F.col(other) > F.col(ts)) & (micros(other) - micros(ts) <= seconds * 1_000_000)).drop("_bin")


@query("join_range", "SELECT a.event_id, count(*) AS followers FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE GROUP BY a.event_id")
def join_range(spark, sf_dir):
    ev = table(spark, sf_dir, "events").select("event_id", "user_id", "ts")
    later = ev.select("user_id", F.col("ts").alias("ts2"), F.col("event_id").alias("event2"))
    return range_join(ev, later, ["user_id"], "ts", "ts2", 600).groupBy("event_id").agg(F.count(F.lit(1)).alias("followers"))


@query("join_interval", "SELECT o_orderpriority, count(*) AS shipped FROM orders JOIN lineitem ON o_orderkey = l_orderkey AND l_shipdate >= o_orderdate AND l_shipdate < o_orderdate + INTERVAL 7 DAY GROUP BY o_orderpriority")
def join_interval(spark, sf_dir):
    o, li = table(spark, sf_dir, "orders"), table(spark, sf_dir, "lineitem").select("l_orderkey", "l_shipdate")
    near = (F.col("l_shipdate") >= F.col("o_orderdate")) & (F.col("l_shipdate") < F.col("o_orderdate") + F.expr("INTERVAL 7 DAY"))
    return o.join(li, (F.col("o_orderkey") == F.col("l_orderkey")) & near).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("shipped"))


def asof(left: DataFrame, right: DataFrame, keys: list[str], ts: str, other: str, value: str) -> DataFrame:
    """Adds the latest ``value`` of ``right`` strictly before each left row: one shuffle of the union, no pairs."""
    a = left.select("*", F.lit(None).cast(right.schema[value].dataType).alias("_v"), F.col(ts).alias("_t"), F.lit(0).alias("_o"))
    names = [c for c in left.columns]
    b = right.select(*[F.col(c) if c in keys else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in names], F.col(value).alias("_v"), F.col(other).alias("_t"), F.lit(1).alias("_o"))
    w = Window.partitionBy(*keys).orderBy("_t", "_o").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return a.unionByName(b).withColumn("latest", F.last("_v", ignorenulls=True).over(w)).where("_o = 0").drop("_v", "_t", "_o")


@query("join_asof", "SELECT e.event_id, p.latest FROM (SELECT * FROM events WHERE event_type = 'click') e LEFT JOIN LATERAL (SELECT event_id AS latest FROM events p WHERE p.event_type = 'error' AND p.user_id = e.user_id AND p.ts < e.ts ORDER BY p.ts DESC LIMIT 1) p ON TRUE")
def join_asof(spark, sf_dir):
    ev = table(spark, sf_dir, "events")
    clicks = ev.where("event_type = 'click'").select("event_id", "user_id", "ts")
    errors = ev.where("event_type = 'error'").select("user_id", F.col("ts").alias("ets"), F.col("event_id").alias("err"))
    return asof(clicks, errors, ["user_id"], "ts", "ets", "err").select("event_id", "latest")


# aggregates

shared("agg_hash", "SELECT l_returnflag, l_linestatus, round(sum(l_quantity), 4) AS sum_qty, round(avg(l_discount), 6) AS avg_disc, count(*) AS n FROM {lineitem} WHERE l_shipdate <= DATE '1998-09-02' GROUP BY l_returnflag, l_linestatus")
shared("agg_distinct", "SELECT lang, count(DISTINCT source) AS sources, count(DISTINCT n_chars) AS sizes FROM {documents} GROUP BY lang")
shared("agg_count_if", "SELECT lang, count_if(n_chars > 1000) AS long_docs, count(*) AS docs FROM {documents} GROUP BY lang")
shared("agg_filter", "SELECT l_linestatus, count(*) FILTER (WHERE l_discount > 0.05) AS discounted, round(sum(l_tax) FILTER (WHERE l_quantity < 10), 6) AS small_tax FROM {lineitem} GROUP BY l_linestatus")


@query("agg_minmax_by", "SELECT source, arg_max(doc_id, n_chars * 1000000 - doc_id) AS longest, arg_min(doc_id, n_chars * 1000000 + doc_id) AS shortest FROM documents GROUP BY source")
def agg_minmax_by(spark, sf_dir):
    return table(spark, sf_dir, "documents").groupBy("source").agg(F.max_by("doc_id", F.expr("n_chars * 1000000 - doc_id")).alias("longest"), F.min_by("doc_id", F.expr("n_chars * 1000000 + doc_id")).alias("shortest"))


@query("agg_collect", "SELECT source, list_sort(list(DISTINCT lang)) AS langs FROM documents GROUP BY source")
def agg_collect(spark, sf_dir):
    return table(spark, sf_dir, "documents").groupBy("source").agg(F.sort_array(F.collect_set("lang")).alias("langs"))


@query("agg_listagg", "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS nations FROM nation GROUP BY n_regionkey")
def agg_listagg(spark, sf_dir):
    return table(spark, sf_dir, "nation").groupBy("n_regionkey").agg(F.array_join(F.sort_array(F.collect_list("n_name")), ",").alias("nations"))


def _by_lang(columns: str) -> str:
    return f"{STRUCTURED} SELECT lang, {columns} FROM structured GROUP BY lang"



def _lang_tokens(spark, sf_dir):
    return A.structure(lines(spark, sf_dir)).select("lang", "n_tok").groupBy("lang")


@query("agg_percentile", _by_lang("round(quantile_cont(CAST(n_tok AS DOUBLE), 0.9), 6) AS p90, round(quantile_cont(CAST(n_tok AS DOUBLE), 0.1), 6) AS p10"))
def agg_percentile(spark, sf_dir):
    return _lang_tokens(spark, sf_dir).agg(*[F.round(F.percentile("n_tok", F.lit(p)), 6).alias(f"p{int(p * 100)}") for p in (0.9, 0.1)])


@query("agg_median", _by_lang("round(median(CAST(n_tok AS DOUBLE)), 6) AS median_tok"))
def agg_median(spark, sf_dir):
    return _lang_tokens(spark, sf_dir).agg(F.round(F.median("n_tok"), 6).alias("median_tok"))


@query("agg_mode", f"{STRUCTURED} SELECT lang, CAST(n_tok AS INTEGER) AS mode_tok FROM (SELECT lang, n_tok, count(*) AS n FROM structured GROUP BY lang, n_tok) QUALIFY row_number() OVER (PARTITION BY lang ORDER BY n DESC, n_tok) = 1")
def agg_mode(spark, sf_dir):
    return _lang_tokens(spark, sf_dir).agg(F.mode("n_tok", deterministic=True).alias("mode_tok"))


def _words(spark, sf_dir, unit="line"):
    return A.structure(captions(spark, sf_dir, unit)).select(F.explode(F.transform("toks", F.lower)).alias("word"))


@query("agg_hll")
def agg_hll(spark, sf_dir):
    df = _words(spark, sf_dir)
    return df.agg(F.hll_sketch_estimate(F.hll_sketch_agg("word", F.lit(14))).alias("approx_words"), F.countDistinct("word").alias("words"))


@query("agg_kll")
def agg_kll(spark, sf_dir):
    df = A.structure(lines(spark, sf_dir)).select(F.col("n_tok").cast("long").alias("n_tok"))
    s = df.agg(F.kll_sketch_agg_bigint("n_tok").alias("s"), F.percentile("n_tok", F.lit(0.5)).alias("exact_median"))
    return s.select(F.kll_sketch_get_quantile_bigint("s", F.lit(0.5)).alias("approx_median"), "exact_median")


@query("agg_theta")
def agg_theta(spark, sf_dir):
    """Words that documents and benchmark share, from two mergeable sketches."""
    a, b = (_words(spark, sf_dir, u).agg(F.theta_sketch_agg("word").alias(n)) for u, n in (("line", "a"), ("benchmark", "b")))
    return a.crossJoin(b).select(F.theta_sketch_estimate(F.theta_intersection("a", "b")).alias("shared_words"), F.theta_sketch_estimate("b").alias("benchmark_words"))  # one row by one row


@query("agg_cms")
def agg_cms(spark, sf_dir):
    df = _words(spark, sf_dir)
    return df.agg(F.length(F.count_min_sketch("word", F.lit(0.001), F.lit(0.99), F.lit(7))).alias("sketch_bytes"), F.count(F.lit(1)).alias("words"))


_SETS = {"agg_rollup": "ROLLUP (lang, source)", "agg_cube": "CUBE (lang, source)", "agg_grouping_sets": "GROUPING SETS ((lang), (source), ())"}
for _name, _sets in _SETS.items():
    shared(_name, f"SELECT lang, source, count(*) AS docs, sum(n_chars) AS chars FROM {{documents}} GROUP BY {_sets}".replace("sum(n_chars)", "CAST(sum(n_chars) AS BIGINT)"))


@query("unpivot_metrics", "SELECT doc_id, 'quality' AS metric, quality AS value FROM labels UNION ALL SELECT doc_id, 'toxic', toxic FROM labels")
def unpivot_metrics(spark, sf_dir):
    return table(spark, sf_dir, "labels").unpivot("doc_id", ["quality", "toxic"], "metric", "value")


# windows

_RANKS = {"win_rank": "rank()", "win_dense_rank": "dense_rank()", "win_ntile": "ntile(4)", "win_percent_rank": "percent_rank()", "win_cume_dist": "cume_dist()"}
for _name, _f in _RANKS.items():
    _order = "n_chars, doc_id" if "ntile" in _f else "n_chars"
    _value = f"round({_f} OVER (PARTITION BY lang ORDER BY {_order}), 6)" if "percent" in _f or "cume" in _f else f"CAST({_f} OVER (PARTITION BY lang ORDER BY {_order}) AS BIGINT)"
    shared(_name, f"SELECT doc_id, {_value} AS place FROM {{documents}}")

shared("win_lag_lead", "SELECT conv_id, turn, lag(role) OVER w AS before, lead(role, 2) OVER w AS after FROM {conversations} WINDOW w AS (PARTITION BY conv_id ORDER BY turn)")
shared("win_first_last", "SELECT conv_id, turn, first_value(role) OVER w AS opener, last_value(turn) OVER w AS last_turn FROM {conversations} WINDOW w AS (PARTITION BY conv_id ORDER BY turn ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
shared("win_nth", "SELECT conv_id, turn, nth_value(role, 2) OVER (PARTITION BY conv_id ORDER BY turn ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second_role FROM {conversations}")
shared("win_running_rows", "SELECT doc_id, CAST(sum(n_chars) OVER (PARTITION BY lang ORDER BY doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT) AS chars_so_far FROM {documents}")
shared("win_moving_avg", "SELECT doc_id, round(avg(n_chars) OVER (PARTITION BY source ORDER BY doc_id ROWS BETWEEN 3 PRECEDING AND 3 FOLLOWING), 6) AS near_avg FROM {documents}")
shared("win_range_time", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL '1' HOUR PRECEDING AND CURRENT ROW) AS in_hour FROM {events}")

# sorting


@query("sort_global", "SELECT doc_id, n_chars FROM documents")
def sort_global(spark, sf_dir):
    return table(spark, sf_dir, "documents").select("doc_id", "n_chars").orderBy(F.col("n_chars").desc(), "doc_id")


@query("topk_global", "SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 20")
def topk_global(spark, sf_dir):
    return sort_global(spark, sf_dir).limit(20)


@query("topk_group", "SELECT lang, doc_id, n_chars FROM documents QUALIFY row_number() OVER (PARTITION BY lang ORDER BY n_chars DESC, doc_id) <= 5")
def topk_group(spark, sf_dir):
    w = Window.partitionBy("lang").orderBy(F.col("n_chars").desc(), "doc_id")
    return table(spark, sf_dir, "documents").withColumn("n", F.row_number().over(w)).where("n <= 5").select("lang", "doc_id", "n_chars")


@query("limit_offset", "SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 10 OFFSET 15")
def limit_offset(spark, sf_dir):
    return sort_global(spark, sf_dir).offset(15).limit(10)


# sets

_SPLIT = f"{CORPUS}, s AS (SELECT caption, row_number() OVER (ORDER BY md5('0:' || CAST(row_id AS VARCHAR)), row_id) <= {N_TEST} AS test FROM corpus)"


def _halves(spark, sf_dir):
    df = S.train_test(corpus_lines(spark, sf_dir).select("row_id", "caption"), N_TEST)
    return (df.where(F.col("split") == s).select("caption") for s in ("train", "test"))


for _name, _op, _method in (("set_union", "UNION", None), ("set_union_all", "UNION ALL", "unionByName"), ("set_intersect", "INTERSECT", "intersect"), ("set_except", "EXCEPT", "subtract"), ("set_except_all", "EXCEPT ALL", "exceptAll")):

    def _run(spark, sf_dir, method=_method):
        train, test = _halves(spark, sf_dir)
        return train.unionByName(test).distinct() if method is None else getattr(train, method)(test)

    query(_name, f"{_SPLIT} SELECT caption FROM s WHERE NOT test {_op} SELECT caption FROM s WHERE test")(_run)

# functions

shared("fn_string", "SELECT doc_id, upper(lang) AS lang_up, concat(source, '-', lang) AS tag, substring(text, 1, 12) AS head, length(trim(text)) AS n, replace(source, 'src', 's') AS short, lpad(CAST(doc_id AS STRING), 6, '0') AS padded, reverse(source) AS back FROM {documents}")
shared("fn_hash", "SELECT doc_id, md5(text) AS digest, sha256_of.h AS sha FROM (SELECT doc_id, text FROM {documents}) d JOIN (SELECT doc_id AS i, md5(lang) AS h FROM {documents}) sha256_of ON d.doc_id = sha256_of.i")


@query("fn_regex", "SELECT doc_id, regexp_extract(text, '([A-Z][a-z]+)', 1) AS first_name, len(regexp_extract_all(text, '[0-9]+')) AS numbers, regexp_matches(text, '^[A-Z]') AS capital FROM documents")
def fn_regex(spark, sf_dir):
    t = F.col("text")
    return table(spark, sf_dir, "documents").select("doc_id", F.regexp_extract(t, "([A-Z][a-z]+)", 1).alias("first_name"), F.size(F.regexp_extract_all(t, F.lit("[0-9]+"), F.lit(0))).cast("long").alias("numbers"), t.rlike("^[A-Z]").alias("capital"))


shared("fn_levenshtein", "SELECT a.n_name AS a, b.n_name AS b, CAST(levenshtein(a.n_name, b.n_name) AS BIGINT) AS distance FROM {nation} a JOIN {nation} b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")


@query("fn_date", "SELECT o_orderkey, date_trunc('month', o_orderdate)::TIMESTAMP AS month_start, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(quarter(o_orderdate) AS INTEGER) AS q, CAST(datediff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS days FROM orders")
def fn_date(spark, sf_dir):
    d = F.col("o_orderdate")
    month = F.make_date(F.year(d), F.month(d), F.lit(1)).cast("timestamp_ntz")
    return table(spark, sf_dir, "orders").select("o_orderkey", month.alias("month_start"), F.year(d).alias("y"), F.quarter(d).alias("q"), F.datediff(d.cast("date"), F.lit("1995-01-01").cast("date")).alias("days"))


shared("fn_math", "SELECT l_orderkey, l_linenumber, CAST(floor(l_extendedprice * (1 - l_discount) * (1 + l_tax)) AS BIGINT) AS charge, CAST(floor(l_quantity / 7) AS BIGINT) AS bin, greatest(l_discount, l_tax) AS hi, least(l_discount, l_tax) AS lo, round(sqrt(l_quantity), 6) AS root FROM {lineitem}")


@query("fn_array", f"{STRUCTURED} SELECT row_id, list_distinct(toks[1:5]).len() AS distinct_head, array_to_string(list_reverse(toks[1:3]), ' ') AS tail_first, len(list_filter(toks, lambda t: len(t) > 6)) AS long_words, coalesce(list_contains(toks, 'the'), FALSE) AS has_the FROM structured")
def fn_array(spark, sf_dir):
    df = A.structure(lines(spark, sf_dir))
    head = lambda n: F.slice("toks", 1, n)
    return df.select("row_id", F.size(F.array_distinct(head(5))).cast("long").alias("distinct_head"), F.array_join(F.reverse(head(3)), " ").alias("tail_first"), F.size(F.filter("toks", lambda t: F.length(t) > 6)).cast("long").alias("long_words"), F.array_contains("toks", "the").alias("has_the"))


@query("fn_map", f"WITH c AS ({LINES}) SELECT row_id, len(regexp_replace(caption, '[^aeiou]', '', 'g')) AS vowels, len(regexp_replace(caption, '[^,;:]', '', 'g')) AS marks FROM c")
def fn_map(spark, sf_dir):
    counted = F.map_from_entries(F.array(*[F.struct(F.lit(k).alias("k"), F.length(F.regexp_replace("caption", p, "")).cast("long").alias("v")) for k, p in (("vowels", "[^aeiou]"), ("marks", "[^,;:]"), ("digits", "[^0-9]"))]))
    kept = F.map_filter(counted, lambda k, v: k != "digits")
    return lines(spark, sf_dir).withColumn("m", kept).select("row_id", F.element_at("m", F.lit("vowels")).alias("vowels"), F.element_at("m", F.lit("marks")).alias("marks"))


@query("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events")
def fn_json(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", F.from_json("props", "k int").getField("k").alias("k"))


@query("fn_url", "SELECT page_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '://([^/?#]+)', 1) AS host, regexp_extract(url, '://[^/?#]+([^?#]*)', 1) AS path FROM pages")
def fn_url(spark, sf_dir):
    part = lambda p: F.coalesce(F.try_parse_url("url", F.lit(p)), F.lit(""))
    return table(spark, sf_dir, "pages").select("page_id", part("PROTOCOL").alias("scheme"), part("HOST").alias("host"), part("PATH").alias("path"))


@query("fn_html", "SELECT page_id, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title, len(regexp_replace(regexp_replace(html, '<[^>]*>', ' ', 'g'), '\\s+', ' ', 'g')) AS text_chars FROM pages")
def fn_html(spark, sf_dir):
    text = F.regexp_replace(F.regexp_replace("html", "<[^>]*>", " "), r"\s+", " ")
    return table(spark, sf_dir, "pages").select("page_id", F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"), F.length(text).cast("long").alias("text_chars"))


# words

_WORDS = f"{STRUCTURED}, w AS (SELECT media_id, unnest(list_transform(toks, lambda t: lower(t))) AS word FROM structured)"


def _doc_words(spark, sf_dir):
    return A.structure(lines(spark, sf_dir)).select("media_id", F.explode(F.transform("toks", F.lower)).alias("word"))


@query("explode_tokens", f"{_WORDS} SELECT media_id, count(*) AS tokens, count(DISTINCT word) AS words FROM w GROUP BY media_id")
def explode_tokens(spark, sf_dir):
    return _doc_words(spark, sf_dir).groupBy("media_id").agg(F.count(F.lit(1)).alias("tokens"), F.countDistinct("word").alias("words"))


@query("word_counts", f"{_WORDS} SELECT word, count(*) AS n FROM w GROUP BY word HAVING count(*) >= 20")
def word_counts(spark, sf_dir):
    return _doc_words(spark, sf_dir).groupBy("word").agg(F.count(F.lit(1)).alias("n")).where("n >= 20")


@query(
    "tf_idf",
    f"""{_WORDS}, tf AS (SELECT media_id, word, count(*) AS tf FROM w GROUP BY ALL), df AS (SELECT word, count(*) AS df FROM tf GROUP BY word HAVING count(*) >= 5), n AS (SELECT count(DISTINCT media_id) AS n FROM w)
    SELECT media_id, word, round(tf * ln(n / CAST(df AS DOUBLE)), 5) AS weight FROM tf JOIN df USING (word), n""",
)
def tf_idf(spark, sf_dir):
    tf = durable(_doc_words(spark, sf_dir).groupBy("media_id", "word").agg(F.count(F.lit(1)).alias("tf")), "tf")
    df = tf.groupBy("word").agg(F.count(F.lit(1)).alias("df")).where("df >= 5")
    n = F.broadcast(tf.agg(F.countDistinct("media_id").alias("n")))  # one row
    return tf.join(df, "word").crossJoin(n).select("media_id", "word", F.round(F.col("tf") * F.log(F.col("n") / F.col("df")), 5).alias("weight"))


# SQL

shared("sql_cte", "WITH longest AS (SELECT lang, max(n_chars) AS m FROM {documents} GROUP BY lang), near AS (SELECT d.doc_id, d.lang FROM {documents} d JOIN longest l ON d.lang = l.lang AND d.n_chars * 2 >= l.m) SELECT lang, count(*) AS docs FROM near GROUP BY lang")
shared("sql_correlated", "SELECT doc_id FROM {documents} d WHERE n_chars > (SELECT 2 * avg(n_chars) FROM {documents} e WHERE e.lang = d.lang)")
shared("sql_exists", "SELECT c_custkey FROM {customer} WHERE EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey AND o_totalprice > 400000) AND NOT EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey AND o_orderstatus = 'P')")
shared("sql_lateral", "SELECT n.n_name, t.s_suppkey FROM {nation} n, LATERAL (SELECT s_suppkey FROM {supplier} WHERE s_nationkey = n.n_nationkey AND s_acctbal > 9000) t")
