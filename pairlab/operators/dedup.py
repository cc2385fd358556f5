"""Duplicate captions: the cap on images for each caption, multiplicities, near duplicates."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pairlab.operators.graph import components, dealt, sorted_groups
from pairlab.session import durable, ship_package


def folded(col):
    return F.lower(F.regexp_replace(F.trim(col), r"\s+", " "))


def cap_images(df: DataFrame, k: int = 5, mode: str = "keep_k", order: str = "id", normalize: str = "exact", seed: int = 0) -> DataFrame:
    """At most ``k`` different images for each caption.

    keep_k keeps the first k by source order or by a seeded hash; drop_group drops captions with more. Pairs
    are made different first. The rank filter reaches Spark's window group limit, which cuts each caption to k rows before
    the shuffle, so a caption with a third of all rows moves k rows a task."""
    text = folded(F.col("caption")) if normalize == "fold" else F.col("caption")
    df = df.withColumns({"_cap": text, "cap_hash": F.xxhash64(text)})
    first = Window.partitionBy("cap_hash", "_cap", "media_id").orderBy("row_id")
    pairs = df.withColumn("_n", F.row_number().over(first)).where("_n = 1").drop("_n")
    if mode == "drop_group":
        many = pairs.groupBy("cap_hash", "_cap").count().where(F.col("count") > k).select("cap_hash", "_cap")
        return pairs.join(many, ["cap_hash", "_cap"], "left_anti").drop("_cap")
    by = [F.col("row_id")] if order == "id" else [F.md5(F.concat(F.lit(f"{seed}:"), F.col("row_id").cast("string"))), F.col("row_id")]
    rank = Window.partitionBy("cap_hash", "_cap").orderBy(*by)
    return pairs.withColumn("_n", F.row_number().over(rank)).where(F.col("_n") <= k).drop("_n", "_cap")


def multiplicity(df: DataFrame, by: str = "caption") -> DataFrame:
    """multiplicity, groups: how many captions have so many images, or images so many captions."""
    other = {"caption": "media_id", "media_id": "caption"}[by]
    pairs = df.select(by, other).distinct()
    return pairs.groupBy(by).agg(F.count(F.lit(1)).alias("multiplicity")).groupBy("multiplicity").agg(F.count(F.lit(1)).alias("groups"))


def over_cap(df: DataFrame, k: int = 5) -> DataFrame:
    """caption, images: the captions with more than ``k`` different images."""
    return df.select("caption", "media_id").distinct().groupBy("caption").agg(F.count(F.lit(1)).alias("images")).where(F.col("images") > k)


def verify_cap(df: DataFrame, k: int = 5) -> bool:
    """*(action)* Whether no caption has more."""
    return over_cap(df, k).isEmpty()


def _shingled(captions: DataFrame, shingle: int) -> DataFrame:
    """cid, g: each caption's distinct word shingles as hashes; fewer words make one shingle of them all."""
    words = F.filter(F.split(F.lower("caption"), r"\s+"), lambda w: w != "")

    def hashed(w):
        return F.when(F.size(w) <= shingle, F.array(F.xxhash64(w))).otherwise(F.transform(F.sequence(F.lit(1), F.size(w) - shingle + 1), lambda i: F.xxhash64(F.slice(w, i, F.lit(shingle)))))

    return captions.select("cid", F.transform(F.array(words), lambda w: F.array_distinct(hashed(w)))[0].alias("g"))  # words are split once


def _links(members: list[tuple[int, np.ndarray]], apart: np.ndarray | None, threshold: float) -> list[tuple[int, int]]:
    """Links among sets, or only between those of ``apart`` and the rest, enough to connect all that are linked."""
    sizes = np.array([len(g) for _, g in members])
    owners: dict[int, list[int]] = {}
    for k, (_, g) in enumerate(members):
        for x in g.tolist():
            owners.setdefault(x, []).append(k)
    tree, out = np.arange(len(members)), []
    for k, (cid, g) in enumerate(members):
        if apart is not None and not apart[k]:
            continue
        common = np.bincount(np.concatenate([owners[x] for x in g.tolist()]), minlength=len(members))
        alike = common >= threshold * (sizes + len(g) - common) - 1e-9
        alike[k] = False
        if apart is not None:
            alike &= ~apart
        for j in np.flatnonzero(alike):
            if tree[j] != tree[k]:
                out.append((cid, members[j][0]))
                tree[tree == tree[j]] = tree[k]
    return out


def near(df: DataFrame, threshold: float = 0.8, shingle: int = 5, block: int = 512) -> DataFrame:
    """row_id, class_id for every caption: classes of captions that are equal or linked by a Jaccard likeness of their
    word shingles of at least ``threshold``, over any number of links; the id is the class's smallest row_id.

    Exact, by prefix filtering: of two sets that alike, the rarest ``n - ceil(threshold * n) + 1`` shingles of each have one in
    common, so captions meet at those only, and at none that a single caption has. Who meets is compared in blocks
    and leaves as a spanning forest, never as all pairs. Null captions are classes of their own."""
    spark = df.sparkSession
    ship_package(spark)
    n = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    rows = df.select("row_id", "caption")
    keyed = rows.select("row_id", F.xxhash64("caption").alias("h"), F.xxhash64(F.lit(1), "caption").alias("k"), F.col("caption").isNull().alias("none"))
    keyed = keyed.withColumn("k", F.when(F.col("none"), F.col("row_id")).otherwise(F.col("k")))
    firsts = durable(keyed.groupBy("h", "k", "none").agg(F.min("row_id").alias("cid")), "firsts")
    members = durable(keyed.join(firsts, ["h", "k", "none"]).select("row_id", "cid"), "members")
    distinct = rows.where("caption IS NOT NULL").join(firsts.select("cid").distinct(), F.col("row_id") == F.col("cid"))
    sets = durable(_shingled(distinct, shingle), "sets")
    each = sets.select("cid", F.explode("g").alias("s"))
    often = each.groupBy("s").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    shared = each.hint("merge").join(often, "s").groupBy("cid").agg(F.sort_array(F.collect_list(F.struct("n", "s"))).alias("shared"))
    size, m = F.size("g"), F.size("shared")
    room = size - F.ceil(F.lit(threshold) * size - 1e-9).cast("int") + 1 - (size - m)  # rarest first: those of one caption only come before
    starts = shared.join(sets, "cid").where(room > 0).select(F.explode(F.slice("shared", F.lit(1), room)).alias("x"), "cid", "g").select(F.col("x.s").alias("s"), "cid", "g")
    usual, large = dealt(durable(starts, "starts"), "s", "cid", block, n)

    def small(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for cid, g in sorted_groups(batches, 1):
            yield _batch(_links(list(zip(cid.tolist(), g)), None, threshold))

    def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for own, cid, g in sorted_groups(batches, 3):
            first = own == own.min()
            yield _batch(_links(list(zip(cid.tolist(), g)), None if first.all() else first, threshold))

    found = usual.mapInArrow(small, "a long, b long").unionAll(large.mapInArrow(blocks, "a long, b long"))
    roots = durable(components(durable(found.distinct(), "links")), "roots")
    return members.join(roots, F.col("cid") == F.col("node"), "left").select("row_id", F.coalesce("root", "cid").alias("class_id"))


def _batch(links: list[tuple[int, int]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([x[i] for x in links], pa.int64()) for i in (0, 1)], names=["a", "b"])
