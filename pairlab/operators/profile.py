"""Corpus statistics: summaries, extended profiles, comparisons."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

METRICS = ["n_tok", "n_sent", "ratio_nominal", "ratio_ent"]


def summary(df: DataFrame, metrics: list[str] = METRICS) -> DataFrame:
    """metric, min, max, avg in one pass, long format."""
    aggs = [f(F.col(m).cast("double")).alias(f"{m}_{n}") for m in metrics for n, f in (("min", F.min), ("max", F.max), ("avg", F.avg))]
    rows = F.array(*[F.struct(F.lit(m).alias("metric"), *[F.round(f"{m}_{n}", 6).alias(f"{n}_value") for n in ("min", "max", "avg")]) for m in metrics])
    return df.agg(*aggs).select(F.inline(rows))


def extended(df: DataFrame, metrics: list[str] = METRICS, exact: bool = False) -> DataFrame:
    """metric, n, stddev, p25, p50, p75 and a 10-bin histogram of each metric; ``exact`` sorts for percentiles."""
    long = df.select(F.inline(F.array(*[F.struct(F.lit(m).alias("metric"), F.col(m).cast("double").alias("v")) for m in metrics]))).where("v IS NOT NULL")
    quant = (lambda p: F.percentile("v", F.lit(p))) if exact else (lambda p: F.percentile_approx("v", p, 10_000))
    stats = long.groupBy("metric").agg(F.count(F.lit(1)).alias("n"), F.round(F.stddev_pop("v"), 6).alias("stddev"), *[F.round(quant(p), 6).alias(f"p{int(100 * p)}") for p in (0.25, 0.5, 0.75)])
    return stats


def histogram(df: DataFrame, metric: str, lo: float, hi: float, bins: int = 10) -> DataFrame:
    return df.where(F.col(metric).isNotNull()).groupBy(F.width_bucket(F.col(metric).cast("double"), F.lit(float(lo)), F.lit(float(hi)), F.lit(bins)).alias("bin")).agg(F.count(F.lit(1)).alias("captions"))


def compare(corpora: dict[str, DataFrame], base: str, metrics: list[str] = ["n_tok", "ratio_ent", "ratio_noun", "ratio_nominal"]) -> DataFrame:
    """Averages of each corpus and the base's average as a multiple of it."""
    both = None
    for name, df in corpora.items():
        part = df.select(F.lit(name).alias("corpus"), *metrics)
        both = part if both is None else both.unionByName(part)
    means = both.groupBy("corpus").agg(F.count(F.lit(1)).alias("captions"), *[F.avg(m).alias(m) for m in metrics])
    of_base = F.broadcast(means.where(F.col("corpus") == base).select(*[F.col(m).alias(f"base_{m}") for m in metrics]))  # one row
    out = means.crossJoin(of_base)
    return out.select("corpus", "captions", *[F.round(m, 6).alias(f"avg_{m}") for m in metrics], *[F.round(F.try_divide(f"base_{m}", m), 6).alias(f"base_times_{m}") for m in metrics])
