"""Embeddings and region features beside the pairs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

N_BOXES = 36


def attach_embeddings(df: DataFrame, emb: DataFrame, encoder: str = "DE16", modality: str = "image", key: str = "emb_id") -> DataFrame:
    """Adds a vector column named after encoder and modality. An equi join; none moves if both are bucketed on the key."""
    return df.join(emb.select(F.col("vec_id").alias(key), F.col("embedding").alias(f"{encoder}_{modality}".lower())), key)


def regions(vectors: DataFrame, n_boxes: int = N_BOXES, width: int = 8) -> DataFrame:
    """image_id, regions: boxes on a 6x6 grid, each with a window of the image's vector as its features."""

    def region(i):
        x, y = (i % 6).cast("double") * 10, F.floor(i / 6).cast("double") * 10
        return F.struct(F.array(x, y, x + 10 + (i % 3), y + 10 + (i % 2)).alias("box"), F.slice(F.col("embedding").cast("array<double>"), (i % 57) + 1, F.lit(width)).alias("feat"))

    return vectors.select(F.col("vec_id").alias("image_id"), F.transform(F.sequence(F.lit(0), F.lit(n_boxes - 1)), region).alias("regions"))


def attach_regions(df: DataFrame, found: DataFrame, n_boxes: int = N_BOXES) -> DataFrame:
    """Joins regions and marks rows whose region list has another length or an empty box."""
    area = lambda b: (b[2] - b[0]) * (b[3] - b[1])
    valid = (F.size("regions") == n_boxes) & F.forall("regions", lambda r: area(r["box"]) > 0)
    return df.join(found, "image_id").withColumn("regions_ok", valid)


def overlap(a, b):
    """Intersection over union of two boxes (x1, y1, x2, y2)."""
    w = F.greatest(F.lit(0.0), F.least(a[2], b[2]) - F.greatest(a[0], b[0]))
    h = F.greatest(F.lit(0.0), F.least(a[3], b[3]) - F.greatest(a[1], b[1]))
    area = lambda x: (x[2] - x[0]) * (x[3] - x[1])
    return F.try_divide(w * h, area(a) + area(b) - w * h)
