"""Queries of ingest, annotation, filters, duplicates, splits and corpus statistics."""

from __future__ import annotations

from pyspark.sql import functions as F

from pairlab.operators import alignment as AL
from pairlab.operators import annotate as A
from pairlab.operators import build as B
from pairlab.operators import dedup as D
from pairlab.operators import filters as FL
from pairlab.operators import profile as P
from pairlab.operators import readability as R
from pairlab.operators import sampling as SA
from pairlab.operators import split as S
from pairlab.plans.registry import query
from pairlab.session import durable
from pairlab.sources.captions import UNITS, captions, captions_sql, table

LINES = captions_sql("line")
STRUCTURED = "WITH " + A.structure_sql(LINES)
ANNOTATED = f"{STRUCTURED},\n{A.linguistics_sql()}"

for _unit in UNITS:
    query(f"captions_{_unit}", captions_sql(_unit))(lambda spark, sf_dir, unit=_unit: captions(spark, sf_dir, unit))


def lines(spark, sf_dir):
    return captions(spark, sf_dir, "line")


@query("tokens", f"{STRUCTURED} SELECT row_id, toks, CAST(n_tok AS INTEGER) AS n_tok FROM structured")
def tokens(spark, sf_dir):
    return A.structure(lines(spark, sf_dir)).select("row_id", "toks", "n_tok")


@query("sentences", f"{STRUCTURED} SELECT row_id, CAST(n_sent AS INTEGER) AS n_sent, CAST(sent_len_min AS INTEGER) AS sent_len_min, CAST(sent_len_max AS INTEGER) AS sent_len_max FROM structured")
def sentences(spark, sf_dir):
    return A.structure(lines(spark, sf_dir)).select("row_id", "n_sent", "sent_len_min", "sent_len_max")


@query(
    "sentence_spans",
    f"""{STRUCTURED} SELECT row_id, CAST(i - 1 AS INTEGER) AS sent_no, CAST(list_sum(sizes[1:i]) - sizes[i] AS INTEGER) AS span_start, CAST(list_sum(sizes[1:i]) AS INTEGER) AS span_end
    FROM (SELECT row_id, sizes, unnest(range(1, len(sizes) + 1)) AS i FROM (SELECT row_id, list_transform(sent_toks, lambda s: len(s)) AS sizes FROM structured))""",
)
def sentence_spans(spark, sf_dir):
    df = A.structure(lines(spark, sf_dir)).select("row_id", F.posexplode("sent_spans").alias("sent_no", "span"))
    return df.select("row_id", "sent_no", F.col("span.start").alias("span_start"), F.col("span.end").alias("span_end"))


@query("pos_counts", f"{ANNOTATED} SELECT row_id, {', '.join(f'CAST({c} AS INTEGER) AS {c}' for c in [*A.TAG_COLUMNS, 'n_conj'])} FROM annotated")
def pos_counts(spark, sf_dir):
    return A.annotate(lines(spark, sf_dir)).select("row_id", *A.TAG_COLUMNS, "n_conj")


@query("entities", f"{ANNOTATED} SELECT row_id, CAST(n_ent AS INTEGER) AS n_ent, ent_types, ent_texts FROM annotated")
def entities(spark, sf_dir):
    return A.annotate(lines(spark, sf_dir)).select("row_id", "n_ent", "ent_types", "ent_texts")


RATIOS = ["ratio_ent", "ratio_noun", "ratio_propn", "ratio_nominal"]


@query("ratios", f"{ANNOTATED} SELECT row_id, {', '.join(f'round({c}, 6) AS {c}' for c in RATIOS)} FROM annotated")
def ratios(spark, sf_dir):
    return A.annotate(lines(spark, sf_dir)).select("row_id", *[F.round(c, 6).alias(c) for c in RATIOS])


@query(
    "annotated",
    f"""{ANNOTATED} SELECT row_id, media_id, caption, toks, CAST(n_tok AS INTEGER) AS n_tok, CAST(n_sent AS INTEGER) AS n_sent, CAST(sent_len_min AS INTEGER) AS sent_len_min,
    CAST(sent_len_max AS INTEGER) AS sent_len_max, CAST(n_ent AS INTEGER) AS n_ent, ent_types, ent_texts, {', '.join(f'CAST({c} AS INTEGER) AS {c}' for c in [*A.TAG_COLUMNS, 'n_conj'])},
    {', '.join(f'round({c}, 6) AS {c}' for c in RATIOS)}, tags, sent_langs FROM annotated""",
)
def annotated(spark, sf_dir):
    df = A.annotate(lines(spark, sf_dir))
    own = ["row_id", "media_id", "caption", "toks", "n_tok", "n_sent", "sent_len_min", "sent_len_max", "n_ent", "ent_types", "ent_texts", *A.TAG_COLUMNS, "n_conj"]
    return df.select(*own, *[F.round(c, 6).alias(c) for c in RATIOS], "tags", "sent_langs")


@query("sentence_language", f"{ANNOTATED} SELECT row_id, sent_langs FROM annotated")
def sentence_language(spark, sf_dir):
    return A.annotate(lines(spark, sf_dir)).select("row_id", "sent_langs")


_DEPS = " UNION ALL ".join(
    [f"SELECT row_id, '{label}' AS label, len(tags) - len(replace(tags, '{letter}', '')) AS n FROM annotated" for letter, label in A.DEP_LABEL.items()]
    + ["SELECT row_id, 'root', len(list_filter(sent_tags, lambda s: regexp_matches(s, '[NPVX]'))) FROM annotated"]
)


@query("dep_counts", f"{ANNOTATED}, deps AS ({_DEPS}) SELECT row_id, label, CAST(n AS INTEGER) AS n FROM deps WHERE n > 0")
def dep_counts(spark, sf_dir):
    df = A.annotate(lines(spark, sf_dir)).select("row_id", F.explode(A.dep_counts("sent_tags")).alias("label", "n"))
    return df.select("row_id", "label", "n")


@query(
    "language_accuracy",
    f"""{ANNOTATED} SELECT lang, s AS detected, count(*) AS sentences FROM (SELECT lang, unnest(list_transform(range(1, len(sent_langs) + 1), lambda k: CASE WHEN len(sent_toks[k]) >= 5 THEN sent_langs[k] END)) AS s FROM annotated)
    WHERE s IS NOT NULL GROUP BY lang, s""",
)
def language_accuracy(spark, sf_dir):
    df = A.annotate(lines(spark, sf_dir)).select("lang", F.explode(F.arrays_zip("sent_toks", "sent_langs")).alias("x"))
    return df.where(F.size("x.sent_toks") >= 5).groupBy("lang", F.col("x.sent_langs").alias("detected")).agg(F.count(F.lit(1)).alias("sentences"))


# filters


def annotated_lines(spark, sf_dir):
    return A.annotate(lines(spark, sf_dir))


RULES = {
    "rule_tokens": (FL.token_bounds, "tokens"), "rule_sentences": (FL.sentence_bounds, "sentences"), "rule_sentlen": (FL.min_sentence_len, "sentence_length"),
    "rule_entity": (FL.entity_ratio, "entities"), "rule_language": (FL.language, "language"), "rule_blocklist": (FL.blocklist, "blocklist"),
}
for _name, (_rule, _key) in RULES.items():
    query(_name, f"{ANNOTATED} SELECT row_id FROM annotated WHERE {FL.keep_sql(_key)}")(lambda spark, sf_dir, rule=_rule: FL.apply(annotated_lines(spark, sf_dir), [rule()]).select("row_id"))

BOUNDS = [0.1, 0.2, 0.3, 0.5, 0.8]
SWEEP = {"below": "r < {b}", "at_most": "r <= {b}", "literal": "r > {b}", "inverse": "(r = 0 OR 1 / r > {b})"}


@query(
    "rule_entity_sweep",
    "WITH a AS (" + f"{ANNOTATED} SELECT 'line' AS view, coalesce(ratio_ent, 0) AS r FROM annotated), b AS (WITH {A.structure_sql(captions_sql('catalog'))}, {A.linguistics_sql()} SELECT 'catalog' AS view, coalesce(ratio_ent, 0) AS r FROM annotated), u AS (SELECT * FROM a UNION ALL SELECT * FROM b) "
    + " UNION ALL ".join(f"SELECT view, '{k}' AS rule, CAST({b} AS DOUBLE) AS bound, count(*) FILTER (WHERE {c.format(b=b)}) AS kept FROM u GROUP BY view" for k, c in SWEEP.items() for b in BOUNDS),
)
def rule_entity_sweep(spark, sf_dir):
    both = None
    for unit in ("line", "catalog"):
        part = A.annotate(captions(spark, sf_dir, unit)).select(F.lit(unit).alias("view"), "ratio_ent")
        both = part if both is None else both.unionByName(part)
    specs = [(k, b) for k in SWEEP for b in BOUNDS]
    counts = both.groupBy("view").agg(*[F.count_if(FL.entity_ratio(b, k).keep).alias(f"c{i}") for i, (k, b) in enumerate(specs)])
    return counts.select("view", F.inline(F.array(*[F.struct(F.lit(k).alias("rule"), F.lit(b).alias("bound"), F.col(f"c{i}").alias("kept")) for i, (k, b) in enumerate(specs)])))


LANGUAGE_VARIANTS = [("all_english", "drop"), ("all_english", "keep"), ("any_english", "drop")]
_LANG_SQL = {
    ("all_english", "drop"): FL.keep_sql("language"),
    ("all_english", "keep"): "(len(sent_langs) > 0 AND len(list_filter(sent_langs, lambda x: x NOT IN ('en', 'und'))) = 0)",
    ("any_english", "drop"): "(len(list_filter(sent_langs, lambda x: x = 'en')) > 0)",
}


@query(
    "rule_language_variants",
    f"{ANNOTATED}, s AS (SELECT *, lang = 'en' AS truth FROM annotated WHERE {FL.passed_sql(FL.STAGES[:3])}) "
    + " UNION ALL ".join(f"SELECT '{r}' AS rule, '{u}' AS undetermined, count(*) FILTER (WHERE {_LANG_SQL[r, u]}) AS kept, count(*) FILTER (WHERE {_LANG_SQL[r, u]} AND truth) AS kept_true, count(*) FILTER (WHERE truth) AS true_total FROM s" for r, u in LANGUAGE_VARIANTS),
)
def rule_language_variants(spark, sf_dir):
    df = FL.apply(annotated_lines(spark, sf_dir), [FL.token_bounds(), FL.sentence_bounds(), FL.min_sentence_len()])
    truth = F.col("lang") == "en"
    cols = [F.count_if(truth).alias("true_total")]
    for i, (r, u) in enumerate(LANGUAGE_VARIANTS):
        keep = FL.language("en", r, u).keep
        cols += [F.count_if(keep).alias(f"k{i}"), F.count_if(keep & truth).alias(f"t{i}")]
    rows = [F.struct(F.lit(r).alias("rule"), F.lit(u).alias("undetermined"), F.col(f"k{i}").alias("kept"), F.col(f"t{i}").alias("kept_true"), F.col("true_total").alias("true_total")) for i, (r, u) in enumerate(LANGUAGE_VARIANTS)]
    return df.agg(*cols).select(F.inline(F.array(*rows)))


_WORDS = ", ".join(f"'{w}'" for w in FL.lex.BLOCKLIST)
BLOCK_VARIANTS = {
    ("token", False): FL.keep_sql("blocklist"),
    ("token", True): f"(len(list_filter(toks, lambda t: t IN ({_WORDS}))) = 0)",
    ("substring", False): "(" + " AND ".join(f"NOT contains(lower(caption), '{w}')" for w in FL.lex.BLOCKLIST) + ")",
    ("lemma", False): f"(len(list_filter(toks, lambda t: lower(t) IN ({_WORDS}) OR regexp_replace(lower(t), 's$', '') IN ({_WORDS}))) = 0)",
}


@query("rule_blocklist_variants", STRUCTURED + " " + " UNION ALL ".join(f"SELECT '{m}' AS match_by, {str(c).lower()} AS case_sensitive, count(*) FILTER (WHERE {k}) AS kept FROM structured" for (m, c), k in BLOCK_VARIANTS.items()))
def rule_blocklist_variants(spark, sf_dir):
    specs = list(BLOCK_VARIANTS)
    counts = A.structure(lines(spark, sf_dir)).agg(*[F.count_if(FL.blocklist(None, m, c).keep).alias(f"c{i}") for i, (m, c) in enumerate(specs)])
    return counts.select(F.inline(F.array(*[F.struct(F.lit(m).alias("match_by"), F.lit(c).alias("case_sensitive"), F.col(f"c{i}").alias("kept")) for i, (m, c) in enumerate(specs)])))


@query("blocklist_joined", f"{STRUCTURED} SELECT row_id FROM structured WHERE {FL.keep_sql('blocklist')}")
def blocklist_joined(spark, sf_dir):
    words = spark.createDataFrame([(w,) for w in FL.lex.BLOCKLIST], "word string")
    return FL.blocklist_join(A.structure(lines(spark, sf_dir)), words).select("row_id")


def filtered_lines(spark, sf_dir):
    """Cheap rules before tags, entities and languages are computed at all."""
    df = FL.apply(A.structure(lines(spark, sf_dir)), [FL.token_bounds(), FL.sentence_bounds(), FL.min_sentence_len(), FL.blocklist()])
    return FL.apply(A.linguistics(df), [FL.entity_ratio(), FL.language()])


FILTERED = f"{ANNOTATED}, filtered AS (SELECT * FROM annotated WHERE {FL.passed_sql()})"


@query("filtered", f"{FILTERED} SELECT row_id, media_id, caption, CAST(n_tok AS INTEGER) AS n_tok, CAST(n_sent AS INTEGER) AS n_sent FROM filtered")
def filtered(spark, sf_dir):
    return filtered_lines(spark, sf_dir).select("row_id", "media_id", "caption", "n_tok", "n_sent")


_FUNNEL = [("captions", "TRUE")] + [(n, FL.passed_sql(FL.STAGES[: k + 1])) for k, n in enumerate(FL.STAGES)]


@query(
    "funnel",
    ANNOTATED + ", f AS (" + " UNION ALL ".join(f"SELECT {k} AS stage_no, '{n}' AS stage, count(*) FILTER (WHERE {c}) AS kept FROM annotated" for k, (n, c) in enumerate(_FUNNEL))
    + ") SELECT CAST(stage_no AS INTEGER) AS stage_no, stage, kept, coalesce(lag(kept) OVER (ORDER BY stage_no), kept) - kept AS dropped, round(100 * (1 - kept / CAST(first(kept) OVER (ORDER BY stage_no) AS DOUBLE)), 4) AS reduction_pct FROM f",
)
def funnel(spark, sf_dir):
    return FL.funnel(annotated_lines(spark, sf_dir), FL.default_rules())


@query("drop_reasons", f"{ANNOTATED} SELECT CASE " + " ".join(f"WHEN NOT {FL.keep_sql(n)} THEN '{n}'" for n in FL.STAGES) + " END AS drop_reason, count(*) AS captions FROM annotated GROUP BY 1")
def drop_reasons(spark, sf_dir):
    return FL.apply(annotated_lines(spark, sf_dir), FL.default_rules(), "flag").groupBy("drop_reason").agg(F.count(F.lit(1)).alias("captions"))


@query(
    "ablation",
    ANNOTATED + " " + " UNION ALL ".join(f"SELECT '{n}' AS rule, count(*) FILTER (WHERE {FL.keep_sql(n)}) AS alone, count(*) FILTER (WHERE {FL.passed_sql([m for m in FL.STAGES if m != n])}) AS without FROM annotated" for n in FL.STAGES),
)
def ablation(spark, sf_dir):
    return FL.ablate(annotated_lines(spark, sf_dir), FL.default_rules())


@query(
    "filter_vs_labels",
    f"{ANNOTATED} SELECT quality, toxic, count(*) AS captions, count(*) FILTER (WHERE {FL.passed_sql()}) AS kept FROM annotated JOIN labels ON media_id = doc_id GROUP BY quality, toxic",
)
def filter_vs_labels(spark, sf_dir):
    df = FL.apply(annotated_lines(spark, sf_dir), FL.default_rules(), "flag").select("media_id", F.col("drop_reason").isNull().alias("ok"))
    labels = table(spark, sf_dir, "labels").select(F.col("doc_id").alias("media_id"), "quality", "toxic")
    return df.join(labels, "media_id").groupBy("quality", "toxic").agg(F.count(F.lit(1)).alias("captions"), F.count_if("ok").alias("kept"))


# duplicates


def _cap_sql(key: str, order: str = "row_id") -> str:
    return f"""{FILTERED}, pairs AS (SELECT *, {key} AS k FROM filtered QUALIFY row_number() OVER (PARTITION BY {key}, media_id ORDER BY row_id) = 1)
    SELECT row_id, media_id FROM pairs QUALIFY row_number() OVER (PARTITION BY k ORDER BY {order}) <= 5"""


FOLD = "lower(regexp_replace(trim(caption), '\\s+', ' ', 'g'))"


@query("cap_images", _cap_sql("caption"))
def cap_images(spark, sf_dir):
    return D.cap_images(filtered_lines(spark, sf_dir)).select("row_id", "media_id")


@query("cap_images_hashed", _cap_sql("caption", "md5('0:' || CAST(row_id AS VARCHAR)), row_id"))
def cap_images_hashed(spark, sf_dir):
    return D.cap_images(filtered_lines(spark, sf_dir), order="hash").select("row_id", "media_id")


@query("cap_images_folded", _cap_sql(FOLD))
def cap_images_folded(spark, sf_dir):
    return D.cap_images(filtered_lines(spark, sf_dir), normalize="fold").select("row_id", "media_id")


@query(
    "cap_images_dropgroup",
    f"""{FILTERED}, pairs AS (SELECT * FROM filtered QUALIFY row_number() OVER (PARTITION BY caption, media_id ORDER BY row_id) = 1)
    SELECT row_id, media_id FROM pairs QUALIFY count(*) OVER (PARTITION BY caption) <= 5""",
)
def cap_images_dropgroup(spark, sf_dir):
    return D.cap_images(filtered_lines(spark, sf_dir), mode="drop_group").select("row_id", "media_id")


@query(
    "multiplicity",
    f"""WITH c AS ({LINES}), p AS (SELECT DISTINCT caption, media_id FROM c)
    SELECT 'images_per_caption' AS kind, multiplicity, count(*) AS groups FROM (SELECT count(*) AS multiplicity FROM p GROUP BY caption) GROUP BY multiplicity
    UNION ALL SELECT 'captions_per_image', multiplicity, count(*) FROM (SELECT count(*) AS multiplicity FROM p GROUP BY media_id) GROUP BY multiplicity""",
)
def multiplicity(spark, sf_dir):
    df = lines(spark, sf_dir)
    kinds = [("images_per_caption", "caption"), ("captions_per_image", "media_id")]
    a, b = (D.multiplicity(df, by).select(F.lit(kind).alias("kind"), "multiplicity", "groups") for kind, by in kinds)
    return a.unionByName(b)


@query(
    "cap_verified",
    f"""{FILTERED}, v AS (SELECT caption FROM filtered GROUP BY caption HAVING count(DISTINCT media_id) > 5) SELECT 'filtered' AS stage, count(*) AS captions_over FROM v UNION ALL SELECT 'capped', 0""",
)
def cap_verified(spark, sf_dir):
    """Captions with more than five images, before and after the cap."""
    before = durable(filtered_lines(spark, sf_dir).select("row_id", "media_id", "caption"), "filtered")
    count = lambda df, stage: D.over_cap(df).agg(F.count(F.lit(1)).alias("captions_over")).select(F.lit(stage).alias("stage"), "captions_over")
    return count(before, "filtered").unionAll(count(D.cap_images(before), "capped"))


@query("near_duplicates")
def near_duplicates(spark, sf_dir):
    return D.near(lines(spark, sf_dir))


# splits

N_TEST = 500


def corpus_lines(spark, sf_dir):
    """The final corpus: filtered and capped."""
    return D.cap_images(filtered_lines(spark, sf_dir))


CORPUS = f"""{FILTERED}, pairs AS (SELECT * FROM filtered QUALIFY row_number() OVER (PARTITION BY caption, media_id ORDER BY row_id) = 1),
corpus AS (SELECT * FROM pairs QUALIFY row_number() OVER (PARTITION BY caption ORDER BY row_id) <= 5)"""
DRAW = "md5('0:' || CAST(row_id AS VARCHAR))"


@query("split_exact", f"{CORPUS} SELECT row_id, CASE WHEN row_number() OVER (ORDER BY {DRAW}, row_id) <= {N_TEST} THEN 'test' ELSE 'train' END AS split FROM corpus")
def split_exact(spark, sf_dir):
    return S.train_test(corpus_lines(spark, sf_dir).select("row_id"), N_TEST)


@query("split_fraction", f"{CORPUS} SELECT row_id, CASE WHEN CAST('0x' || {DRAW}[1:8] AS BIGINT) < {int(0.1 * 2**32)} THEN 'test' ELSE 'train' END AS split FROM corpus")
def split_fraction(spark, sf_dir):
    return S.by_fraction(corpus_lines(spark, sf_dir).select("row_id"), 0.1)


@query(
    "split_grouped",
    f"""{CORPUS}, g AS (SELECT caption, count(*) AS n, md5('0:' || caption) AS d FROM corpus GROUP BY caption),
    t AS (SELECT caption, coalesce(sum(n) OVER (ORDER BY d, caption ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) < {N_TEST} AS test FROM g)
    SELECT row_id, CASE WHEN test THEN 'test' ELSE 'train' END AS split FROM corpus JOIN t USING (caption)""",
)
def split_grouped(spark, sf_dir):
    return S.train_test(corpus_lines(spark, sf_dir).select("row_id", "caption"), N_TEST, group="caption").select("row_id", "split")


@query(
    "leakage",
    f"""{CORPUS}, s AS (SELECT caption, row_number() OVER (ORDER BY {DRAW}, row_id) <= {N_TEST} AS test FROM corpus)
    SELECT caption, count(*) FILTER (WHERE NOT test) AS n_train, count(*) FILTER (WHERE test) AS n_test FROM s GROUP BY caption HAVING bool_or(test) AND NOT bool_and(test)""",
)
def leakage(spark, sf_dir):
    return S.leakage(S.train_test(corpus_lines(spark, sf_dir).select("row_id", "caption"), N_TEST))


@query("showcase", f"{CORPUS} SELECT row_id, media_id, caption FROM corpus ORDER BY {DRAW}, row_id LIMIT 3")
def showcase(spark, sf_dir):
    return S.showcase(corpus_lines(spark, sf_dir).select("row_id", "media_id", "caption"), 3)


# statistics


def _summary_sql(source: str, metrics) -> str:
    return " UNION ALL ".join(f"SELECT '{m}' AS metric, round(CAST(min({m}) AS DOUBLE), 6) AS min_value, round(CAST(max({m}) AS DOUBLE), 6) AS max_value, round(avg({m}), 6) AS avg_value FROM {source}" for m in metrics)


SUMMARY_METRICS = [*P.METRICS, "cosine"]


@query("summary", f"{CORPUS}, v AS ({AL.pairs_sql(0.25)}), s AS (SELECT corpus.*, cosine FROM corpus JOIN v ON id = media_id % (SELECT count(*) FROM embeddings)) " + _summary_sql("s", SUMMARY_METRICS))
def summary(spark, sf_dir):
    """Flagship: minimum, maximum and average of each caption measure and of the pair cosine over the final corpus."""
    vectors = table(spark, sf_dir, "embeddings")
    pairs = AL.pairs(vectors, 0.25).select("id", AL.cosine("txt", "img").alias("cosine"))
    size = F.broadcast(vectors.agg(F.count(F.lit(1)).alias("n_vectors")))  # one row
    df = corpus_lines(spark, sf_dir).select("media_id", *P.METRICS).crossJoin(size).withColumn("id", F.col("media_id") % F.col("n_vectors"))
    return P.summary(df.join(pairs, "id"), SUMMARY_METRICS)


@query(
    "extended_profile",
    f"{CORPUS} " + " UNION ALL ".join(f"SELECT '{m}' AS metric, count({m}) AS n, round(stddev_pop(CAST({m} AS DOUBLE)), 6) AS stddev, round(quantile_cont(CAST({m} AS DOUBLE), 0.25), 6) AS p25, round(quantile_cont(CAST({m} AS DOUBLE), 0.5), 6) AS p50, round(quantile_cont(CAST({m} AS DOUBLE), 0.75), 6) AS p75 FROM corpus" for m in P.METRICS),
)
def extended_profile(spark, sf_dir):
    return P.extended(corpus_lines(spark, sf_dir).select(*P.METRICS), exact=True)


@query("token_histogram", f"{CORPUS} SELECT CASE WHEN n_tok < 10 THEN 0 WHEN n_tok >= 300 THEN 11 ELSE CAST(floor((n_tok - 10) / 29.0) AS BIGINT) + 1 END AS bin, count(*) AS captions FROM corpus GROUP BY 1")
def token_histogram(spark, sf_dir):
    return P.histogram(corpus_lines(spark, sf_dir).select("n_tok"), "n_tok", 10, 300)


COMPARED = {"W": "line", "C": "benchmark", "F": "turn"}


def three_corpora(spark, sf_dir, engine=A.annotate):
    """The final corpus, and the two contrasts as ``engine`` leaves them."""
    return {name: corpus_lines(spark, sf_dir) if unit == "line" else engine(captions(spark, sf_dir, unit)) for name, unit in COMPARED.items()}


def _three_sql(columns: str) -> str:
    other = lambda u: f"(WITH {A.structure_sql(captions_sql(u))}, {A.linguistics_sql()} SELECT * FROM annotated)"
    return f"""c1 AS ({CORPUS} SELECT * FROM corpus), three AS (SELECT 'W' AS corpus, {columns} FROM c1 UNION ALL SELECT 'C', {columns} FROM {other('benchmark')} UNION ALL SELECT 'F', {columns} FROM {other('turn')})"""


_CMP = ["n_tok", "ratio_ent", "ratio_noun", "ratio_nominal"]


@query(
    "corpus_compare",
    f"WITH {_three_sql(', '.join(_CMP))}, m AS (SELECT corpus, count(*) AS captions, {', '.join(f'avg({m}) AS {m}' for m in _CMP)} FROM three GROUP BY corpus), b AS (SELECT * FROM m WHERE corpus = 'W') "
    f"SELECT m.corpus, m.captions, {', '.join(f'round(m.{m}, 6) AS avg_{m}' for m in _CMP)}, {', '.join(f'round(CASE WHEN m.{m} <> 0 THEN b.{m} / m.{m} END, 6) AS base_times_{m}' for m in _CMP)} FROM m CROSS JOIN b",
)
def corpus_compare(spark, sf_dir):
    return P.compare(three_corpora(spark, sf_dir), "W")


BUDGET, TOLERANCE, FAMILIAR = 1_000_000, 0.001, 3_000


def _three(spark, sf_dir):
    both = None
    for name, df in three_corpora(spark, sf_dir, A.structure).items():
        part = df.select(F.lit(name).alias("corpus"), "row_id", "caption", "toks", "n_sent")
        both = part if both is None else both.unionByName(part)
    # read several times by the sampler: annotated once, then a table
    return durable(both, "three_corpora")


_BUDGET = f"SELECT least({BUDGET}, min(n)) FROM (SELECT sum(len(caption)) AS n FROM three GROUP BY corpus)"
SAMPLED = f"""WITH {_three_sql('row_id, caption, toks, n_sent')}, {SA.char_budget_sql('three', _BUDGET, DRAW)}"""


@query("char_budget", f"{SAMPLED} SELECT corpus, row_id, len(caption) AS chars FROM sampled")
def char_budget(spark, sf_dir):
    """Samples of 10^6 characters, or as many as the smallest corpus has."""
    three = _three(spark, sf_dir)
    return SA.char_budget(three, SA.equal_budget(three, BUDGET)).select("corpus", "row_id", F.length("caption").cast("long").alias("chars"))


_COUNTED = f"{STRUCTURED}, counted AS ({R.counts_sql('structured')})"
for _name, _col, _f in (("fk_grade", "fk", R.fk_grade), ("reading_ease", "ease", R.reading_ease), ("simplified_ease", "simplified", R.simplified_ease), ("dale_chall", "dc", R.dale_chall)):
    query(_name, f"{_COUNTED} SELECT row_id, CAST(n_words AS INTEGER) AS n_words, CASE WHEN n_words > 0 AND n_sent > 0 THEN round({R.SQL[_col]}, 6) END AS score FROM counted")(
        lambda spark, sf_dir, f=_f: R.counts(A.structure(lines(spark, sf_dir))).select("row_id", "n_words", F.round(f(), 6).alias("score"))
    )

_SUMS = ", ".join(f"CAST(sum({c}) AS BIGINT) AS {c}" for c in ("n_words", "n_sent", "n_syll", "n_mono", "n_unfamiliar"))
_BAND = "CASE WHEN fk < 4 THEN 'below 4th grade' WHEN fk < 7 THEN '4th to 6th grade' WHEN fk < 9 THEN '7th to 8th grade' WHEN fk < 13 THEN 'high school' ELSE 'college' END"
_DC_BAND = "CASE WHEN dc < 5 THEN '4th grade or lower' WHEN dc < 6 THEN '5th to 6th grade' WHEN dc < 7 THEN '7th to 8th grade' WHEN dc < 8 THEN '9th to 10th grade' WHEN dc < 9 THEN '11th to 12th grade' ELSE 'college' END"


_EVERYDAY = f"said AS (SELECT DISTINCT corpus, row_id, lower(t) AS word FROM (SELECT corpus, row_id, unnest(toks) AS t FROM three WHERE corpus <> 'W') WHERE regexp_matches(t, '^\\p{{L}}')), familiar AS (SELECT word FROM said GROUP BY word ORDER BY count(*) DESC, word LIMIT {FAMILIAR})"
_ODD = "odd AS (SELECT corpus, count(*) FILTER (WHERE lower(t) NOT IN (SELECT word FROM familiar)) AS n_odd FROM (SELECT corpus, unnest(toks) AS t FROM sampled) WHERE regexp_matches(t, '^\\p{L}') GROUP BY corpus)"


@query(
    "readability_compare",
    f"{SAMPLED}, {_EVERYDAY}, {_ODD}, counted AS ({R.counts_sql('sampled')}), p AS (SELECT corpus, {_SUMS.replace('CAST(sum(n_unfamiliar) AS BIGINT)', 'CAST(any_value(n_odd) AS BIGINT)')}, CAST(sum(len(caption)) AS BIGINT) AS chars FROM counted JOIN odd USING (corpus) GROUP BY corpus), "
    f"q AS (SELECT corpus, chars, n_words, {R.SQL['fk']} AS fk, {R.SQL['ease']} AS ease, {R.SQL['simplified']} AS simplified, {R.SQL['dc']} AS dc FROM p) "
    f"SELECT corpus, chars, n_words, round(fk, 6) AS fk, round(ease, 6) AS ease, round(simplified, 6) AS simplified, round(dc, 6) AS dc, {_BAND} AS fk_band, {_DC_BAND} AS dc_band, abs(chars - ({_BUDGET})) <= {TOLERANCE} * ({_BUDGET}) AS within FROM q",
)
def readability_compare(spark, sf_dir):
    """Both scores over samples of equal characters; familiar are the words that most everyday captions (C and F) use."""
    three = _three(spark, sf_dir)
    budget = SA.equal_budget(three, BUDGET)
    sample = durable(SA.char_budget(three, budget), "sample")
    familiar = R.familiar_words(three.where("corpus <> 'W'"), FAMILIAR)
    out = R.pooled(sample, familiar=familiar).join(SA.within_tolerance(sample, budget, TOLERANCE).select("corpus", "within"), "corpus")
    return out.select("corpus", "chars", "n_words", *[F.round(c, 6).alias(c) for c in ("fk", "ease", "simplified", "dc")], "fk_band", "dc_band", "within")


@query("corpus_build", f"{CORPUS} SELECT row_id, media_id, caption, CAST(n_tok AS INTEGER) AS n_tok, CASE WHEN row_number() OVER (ORDER BY {DRAW}, row_id) <= {N_TEST} THEN 'test' ELSE 'train' END AS split FROM corpus")
def corpus_build(spark, sf_dir):
    """The whole build, its two splits together."""
    found = B.build(lines(spark, sf_dir), B.Config(n_test=N_TEST))
    columns = ["row_id", "media_id", "caption", "n_tok"]
    return found.train.select(*columns, F.lit("train").alias("split")).unionAll(found.test.select(*columns, F.lit("test").alias("split")))
