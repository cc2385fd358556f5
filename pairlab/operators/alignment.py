"""Caption/image vectors: synthetic pairs over the given embeddings, cosines, reports, filters."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

THRESHOLD = 0.3


def dot(a: Column | str, b: Column | str) -> Column:
    a, b = (F.col(x) if isinstance(x, str) else x for x in (a, b))
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)


def cosine(a: Column | str, b: Column | str) -> Column:
    return F.try_divide(dot(a, b), F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)))


def pairs(vectors: DataFrame, alpha: float, n: int | None = None) -> DataFrame:
    """id, img, txt: image vectors, and caption vectors that lean towards them by ``alpha``.

    The rest of a caption vector is the reversed vector of the next id, the first after the last; ``alpha`` stands for a
    model's strength. Ids are dense, so the next id is arithmetic and a self join, not an ordered window."""
    v = vectors.select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("img"))
    if n is not None:
        v = v.where(F.col("id") < n)
    size = F.broadcast(v.agg(F.count(F.lit(1)).alias("size")))  # one row
    nxt = v.select(F.col("id").alias("next_id"), F.reverse("img").alias("rest"))
    df = v.crossJoin(size).withColumn("next_id", (F.col("id") + 1) % F.col("size")).join(nxt, "next_id")
    return df.select("id", "img", F.zip_with("img", "rest", lambda x, y: x * alpha + y * (1 - alpha)).alias("txt"))


def report(df: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """pairs, min, max, avg, share at or over the threshold, and whether the average reaches it."""
    out = df.agg(F.count(F.lit(1)).alias("pairs"), *[F.round(f("cosine"), 6).alias(f"{n}_cosine") for n, f in (("min", F.min), ("max", F.max), ("avg", F.avg))], F.round(F.avg((F.col("cosine") >= threshold).cast("double")), 6).alias("share_above"), (F.avg("cosine") >= threshold).alias("acceptable"))
    return out


def filter_aligned(df: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    return df.where(F.col("cosine") >= threshold)


def pairs_sql(alpha: float, n: int | None = None) -> str:
    own = f"(SELECT vec_id, CAST(embedding AS DOUBLE[]) AS embedding FROM embeddings{'' if n is None else f' WHERE vec_id < {n}'})"
    txt = f"list_transform(list_zip(a.embedding, list_reverse(b.embedding)), lambda p: p[1] * {alpha} + p[2] * {1 - alpha})"
    dots = lambda x, y: f"list_reduce(list_transform(list_zip({x}, {y}), lambda p: p[1] * p[2]), lambda s, q: s + q)"
    return f"""SELECT id, img, txt, {dots('txt', 'img')} / (sqrt({dots('txt', 'txt')}) * sqrt({dots('img', 'img')})) AS cosine
    FROM (SELECT a.vec_id AS id, a.embedding AS img, {txt} AS txt FROM {own} a JOIN {own} b ON b.vec_id = (a.vec_id + 1) % (SELECT count(*) FROM {own}))"""
