"""Readability measures, for each caption and pooled over a sample."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairlab.functions import lexicon as lex

VOWELS = "[aeiouyáéíóúàèìòùâêîôûäëïöüœæ]+"


def words(toks: Column | str) -> Column:
    """Tokens that begin with a letter, lower-cased."""
    toks = F.col(toks) if isinstance(toks, str) else toks
    return F.transform(F.filter(toks, lambda t: t.rlike(r"^\p{L}")), F.lower)


def syllables(word: Column) -> Column:
    """Vowel groups of a lower-cased word, a final silent e not counted, at least one."""
    groups = F.size(F.regexp_extract_all(word, F.lit(VOWELS), F.lit(0)))
    silent = word.rlike("[^aeiouyl]e$").cast("int")
    return F.greatest(groups - silent, F.lit(1))


def counts(df: DataFrame, familiar: list[str] | None = None) -> DataFrame:
    """Adds n_words, n_syll, n_mono (one-syllable words), n_unfamiliar."""
    known = lex.FAMILIAR if familiar is None else familiar
    df = df.withColumn("_w", words("toks")).withColumn("_y", F.transform("_w", syllables))
    return df.withColumns(
        {
            "n_words": F.size("_w"),
            "n_syll": F.aggregate("_y", F.lit(0), lambda a, y: a + y),
            "n_mono": F.size(F.filter("_y", lambda y: y == 1)),
            "n_unfamiliar": F.size(F.filter("_w", lambda w: ~w.isin(known))),
        }
    ).drop("_w", "_y")


def _per(a: Column | str, b: Column | str) -> Column:
    return F.try_divide((F.col(a) if isinstance(a, str) else a).cast("double"), (F.col(b) if isinstance(b, str) else b).cast("double"))


#: Fixed values of the published formulas.
def fk_grade(w="n_words", s="n_sent", y="n_syll") -> Column:
    return 0.39 * _per(w, s) + 11.8 * _per(y, w) - 15.59


def reading_ease(w="n_words", s="n_sent", y="n_syll") -> Column:
    return 206.835 - 1.015 * _per(w, s) - 84.6 * _per(y, w)


def simplified_ease(w="n_words", s="n_sent", m="n_mono") -> Column:
    return 159.9 * _per(m, w) - 1.015 * _per(w, s) - 31.517


def dale_chall(w="n_words", s="n_sent", u="n_unfamiliar") -> Column:
    pct = 100 * _per(u, w)
    return 0.1579 * pct + 0.0496 * _per(w, s) + F.when(pct > 5, 3.6365).otherwise(0.0)


def band(grade: Column) -> Column:
    """School level of a grade score."""
    return F.when(grade < 4, "below 4th grade").when(grade < 7, "4th to 6th grade").when(grade < 9, "7th to 8th grade").when(grade < 13, "high school").otherwise("college")


def dale_chall_band(score: Column) -> Column:
    return F.when(score < 5, "4th grade or lower").when(score < 6, "5th to 6th grade").when(score < 7, "7th to 8th grade").when(score < 8, "9th to 10th grade").when(score < 9, "11th to 12th grade").otherwise("college")


def familiar_words(df: DataFrame, n: int = 3000) -> DataFrame:
    """word: the ``n`` words that stand in most captions of everyday text, ties by the word: a list of the size of the
    published one, for corpora whose vocabulary that doesn't fit."""
    seen = df.select(F.explode(F.array_distinct(words("toks"))).alias("word"))
    return seen.groupBy("word").agg(F.count(F.lit(1)).alias("captions")).orderBy(F.col("captions").desc(), "word").limit(n).select("word")


def pooled(df: DataFrame, by: str = "corpus", familiar: DataFrame | None = None) -> DataFrame:
    """All measures over the pooled counts of each corpus; ``familiar`` (word) is joined by words, so it can have any size."""
    sums = counts(df).groupBy(by).agg(*[F.sum(c).alias(c) for c in ("n_words", "n_sent", "n_syll", "n_mono", "n_unfamiliar")], F.sum(F.length("caption")).alias("chars"))
    if familiar is not None:
        said = df.select(by, F.explode(words("toks")).alias("word")).groupBy(by, "word").agg(F.count(F.lit(1)).alias("n"))
        odd = said.join(familiar.select("word").distinct(), "word", "left_anti").groupBy(by).agg(F.sum("n").alias("n_unfamiliar"))
        sums = sums.drop("n_unfamiliar").join(odd, by, "left").fillna(0, ["n_unfamiliar"])
    out = sums.withColumns({"fk": fk_grade(), "ease": reading_ease(), "simplified": simplified_ease(), "dc": dale_chall()})
    return out.withColumns({"fk_band": band(F.col("fk")), "dc_band": dale_chall_band(F.col("dc"))})


def counts_sql(source: str) -> str:
    """DuckDB select that adds the same counts to ``source`` with toks."""
    known = ", ".join(f"'{w}'" for w in lex.FAMILIAR)
    y = f"greatest(len(regexp_extract_all(w, '{VOWELS}')) - CAST(regexp_matches(w, '[^aeiouyl]e$') AS INTEGER), 1)"
    return f"""SELECT *, len(w_) AS n_words, coalesce(list_sum(y_), 0) AS n_syll, len(list_filter(y_, lambda y: y = 1)) AS n_mono, len(list_filter(w_, lambda w: w NOT IN ({known}))) AS n_unfamiliar
    FROM (SELECT *, list_transform(w_, lambda w: {y}) AS y_ FROM (SELECT *, list_transform(list_filter(toks, lambda t: regexp_matches(t, '^\\p{{L}}')), lambda t: lower(t)) AS w_ FROM {source}))"""


SQL = {
    "fk": "0.39 * n_words / n_sent + 11.8 * n_syll / n_words - 15.59",
    "ease": "206.835 - 1.015 * n_words / n_sent - 84.6 * n_syll / n_words",
    "simplified": "159.9 * n_mono / n_words - 1.015 * n_words / n_sent - 31.517",
    "dc": "0.1579 * (100.0 * n_unfamiliar / n_words) + 0.0496 * n_words / n_sent + CASE WHEN 100.0 * n_unfamiliar / n_words > 5 THEN 3.6365 ELSE 0 END",
}
