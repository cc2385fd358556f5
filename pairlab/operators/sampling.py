"""Samples of equal character budget."""

from __future__ import annotations

from bisect import bisect_right
from itertools import accumulate

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pairlab.operators.split import draw

BUCKET_DIGITS = 3


def equal_budget(df: DataFrame, budget: int = 1_000_000, by: str = "corpus") -> int:
    """``budget``, or the characters of the smallest corpus if that has fewer: the most that all can give."""
    sums = df.groupBy(by).agg(F.sum(F.length("caption").cast("long")).alias("n")).collect()  # a row for each corpus
    return min([budget, *(r["n"] or 0 for r in sums)])


def char_budget(df: DataFrame, budget: int = 1_000_000, seed: int = 0, by: str = "corpus", two_level: bool = True, fill: bool = True) -> DataFrame:
    """The rows of each corpus, in drawn order, whose lengths add up to at most ``budget``, and with ``fill`` the one
    row of the others that brings the sum closest to it (shorter first, then by draw), if any brings it closer.

    One window for each corpus would sort a whole corpus in one task. The two-level way sums lengths over
    4,096 buckets of the draw first, finds on the driver the bucket in which each corpus runs over, and
    needs a window in those buckets only; the filling row is a minimum, found without a sort."""
    own = df.columns
    df = df.withColumns({"_d": draw(seed), "_len": F.length("caption").cast("long")})
    w = Window.partitionBy(by).orderBy("_d", "row_id").rowsBetween(Window.unboundedPreceding, 0)
    if not two_level:
        df = df.withColumn("_in", F.sum("_len").over(w) <= budget)
    else:
        df = df.withColumn("_b", F.substring("_d", 1, BUCKET_DIGITS))
        sums = df.groupBy(by, "_b").agg(F.sum("_len").alias("n")).collect()  # corpora times 4,096 rows at most
        cuts = []
        for name in {r[by] for r in sums}:
            buckets = sorted((r["_b"], r["n"]) for r in sums if r[by] == name)
            upto = list(accumulate(n for _, n in buckets))
            k = bisect_right(upto, budget)
            cuts.append((name, buckets[k][0] if k < len(buckets) else "g", upto[k - 1] if k else 0))
        cut = F.broadcast(df.sparkSession.createDataFrame(cuts, f"{by} string, _cut string, _base long"))  # a row for each corpus
        df = df.join(cut, by)
        edge = df.where("_b = _cut").withColumn("_in", F.sum("_len").over(w) + F.col("_base") <= budget)
        df = edge.unionByName(df.where("_b <> _cut").withColumn("_in", F.col("_b") < F.col("_cut")))
    taken = df.where("_in").select(*own)
    if not fill:
        return taken
    room = df.groupBy(by).agg((F.lit(budget) - F.coalesce(F.sum(F.when(F.col("_in"), F.col("_len"))), F.lit(0))).alias("_room"))
    left = df.where("NOT _in").join(F.broadcast(room), by)  # a row for each corpus
    off = F.abs(F.col("_len") - F.col("_room"))
    best = left.where(off < F.col("_room")).groupBy(by).agg(F.min(F.struct(off.alias("off"), "_len", "_d", F.col("row_id").alias("_row"))).alias("m"))
    best = best.select(by, F.col("m._row").alias("row_id"))
    return taken.unionByName(df.join(F.broadcast(best), [by, "row_id"], "left_semi").where("NOT _in").select(*own))


def char_budget_sql(source: str, budget: str, order: str, by: str = "corpus") -> str:
    """CTEs drawn, room, best and sampled over ``source`` in DuckDB's SQL."""
    return f"""drawn AS MATERIALIZED (SELECT *, {order} AS d_, sum(len(caption)) OVER (PARTITION BY {by} ORDER BY {order}, row_id ROWS UNBOUNDED PRECEDING) <= ({budget}) AS in_ FROM {source}),
    room AS (SELECT {by}, ({budget}) - coalesce(sum(len(caption)) FILTER (WHERE in_), 0) AS room FROM drawn GROUP BY {by}),
    best AS (SELECT {by}, row_id FROM drawn JOIN room USING ({by}) WHERE NOT in_ AND abs(len(caption) - room) < room
        QUALIFY row_number() OVER (PARTITION BY {by} ORDER BY abs(len(caption) - room), len(caption), d_, row_id) = 1),
    sampled AS (SELECT * FROM drawn WHERE in_ OR EXISTS (SELECT 1 FROM best b WHERE b.{by} = drawn.{by} AND b.row_id = drawn.row_id))"""


def within_tolerance(sample: DataFrame, budget: int = 1_000_000, tol: float = 0.001, by: str = "corpus") -> DataFrame:
    return sample.groupBy(by).agg(F.sum(F.length("caption")).alias("chars")).withColumn("within", F.abs(F.col("chars") - budget) <= tol * budget)
