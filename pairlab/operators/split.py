"""Deterministic train/test splits, leakage and showcases."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def draw(seed: int, key: Column | str = "row_id") -> Column:
    """A reproducible random string for each key: the order of a seeded md5."""
    return F.md5(F.concat(F.lit(f"{seed}:"), (F.col(key) if isinstance(key, str) else key).cast("string")))


def train_test(df: DataFrame, n_test: int = 5000, seed: int = 0, group: str | None = None, key: str = "row_id") -> DataFrame:
    """Adds split = train or test with exactly ``n_test`` test rows; with ``group`` whole groups move, at
    least ``n_test`` rows of them. The drawn keys are the result of a top-n, which needs no global sort."""
    if group is None:
        test = df.select(key).orderBy(draw(seed, key), key).limit(n_test).withColumn("_t", F.lit(True))
        return df.join(test, key, "left").withColumn("split", F.when(F.col("_t"), "test").otherwise("train")).drop("_t")
    # whole groups in drawn order until n_test rows: n_test groups are always enough
    sizes = df.groupBy(group).count().withColumn("_d", draw(seed, group))
    first = sizes.orderBy("_d", group).limit(n_test)
    from pyspark.sql import Window

    before = F.sum("count").over(Window.orderBy("_d", group).rowsBetween(Window.unboundedPreceding, -1))  # n_test rows at most
    test = first.withColumn("_b", F.coalesce(before, F.lit(0))).where(F.col("_b") < n_test).select(group, F.lit(True).alias("_t"))
    return df.join(test, group, "left").withColumn("split", F.when(F.col("_t"), "test").otherwise("train")).drop("_t")


def by_fraction(df: DataFrame, fraction: float = 0.02, seed: int = 0, key: str = "row_id") -> DataFrame:
    """A row is a test row if the first 32 bits of its draw fall under the fraction: no shuffle at any size."""
    cut = int(fraction * 2**32)
    value = F.conv(F.substring(draw(seed, key), 1, 8), 16, 10).cast("long")
    return df.withColumn("split", F.when(value < cut, "test").otherwise("train"))


def leakage(df: DataFrame) -> DataFrame:
    """Captions that stand in both splits, with their row counts."""
    counts = df.groupBy("caption").agg(F.count_if(F.col("split") == "train").alias("n_train"), F.count_if(F.col("split") == "test").alias("n_test"))
    return counts.where("n_train > 0 AND n_test > 0")


def showcase(df: DataFrame, n: int = 3, seed: int = 0, key: str = "row_id") -> DataFrame:
    return df.orderBy(draw(seed, key), key).limit(n)
