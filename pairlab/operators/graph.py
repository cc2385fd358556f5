"""Connected components, and what block-wise comparison of groups needs."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairlab.session import discard, durable


def sorted_groups(batches: Iterator[pa.RecordBatch], keys: int) -> Iterator[list[np.ndarray]]:
    """Groups of consecutive equal keys over all batches, as their remaining columns."""
    held: list[np.ndarray] | None = None
    for b in batches:
        cols = [c.to_numpy(zero_copy_only=False) for c in b.columns]
        if held is not None:
            cols = [np.concatenate([h, c]) for h, c in zip(held, cols)]
        if not len(cols[0]):
            continue
        change = np.zeros(len(cols[0]) - 1, dtype=bool)
        for c in cols[:keys]:
            change |= c[1:] != c[:-1]
        cuts = [0, *(np.flatnonzero(change) + 1).tolist()]
        for lo, hi in zip(cuts, cuts[1:]):
            if hi - lo > 1:
                yield [c[lo:hi] for c in cols[keys:]]
        held = [c[cuts[-1] :] for c in cols]
    if held is not None and len(held[0]) > 1:
        yield [c for c in held[keys:]]


def dealt(rows: DataFrame, key: str, item: str, block: int, n: int) -> tuple[DataFrame, DataFrame]:
    """``rows`` in groups of ``key`` for comparison within the group, sorted by group: those of at most ``block`` rows as they
    are (key first), larger ones as pairs (i, j) of blocks of their items with each row's own block (key, i, j, block first), so
    that no task holds a large group and any two items of it still meet in one."""
    sizes = rows.groupBy(key).count().where(F.col("count") > block)
    hot = durable(sizes.select(key, F.ceil(F.col("count") / block).cast("int").alias("blocks")), "hot")
    others = [c for c in rows.columns if c != key]
    usual = rows.join(hot, key, "left_anti").select(key, *others).repartition(n, key).sortWithinPartitions(key)
    large = rows.join(hot, key).withColumn("block", F.pmod(F.xxhash64(item), F.col("blocks")).cast("int"))
    large = large.withColumn("with", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    large = large.select(key, F.least("block", "with").alias("i"), F.greatest("block", "with").alias("j"), "block", *others)
    return usual, large.repartition(n, key, "i", "j").sortWithinPartitions(key, "i", "j")


def components(links: DataFrame) -> DataFrame:
    """node, root for the nodes of ``links`` (a, b) that aren't their component's smallest: root is that one."""
    edges = durable(links.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "edges")
    before, n = edges, -1
    while True:
        # large star: a node's larger neighbours move to the smallest of it and its neighbours
        both = edges.select("u", "v").unionAll(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = durable(both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m")), "least")
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = durable(large.distinct(), "large")
        discard(least)
        # small star: a node and its smaller neighbours move to the smallest of them
        least = durable(large.groupBy("u").agg(F.min("v").alias("m")), "least")
        moved = large.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v")
        before, edges = edges, durable(moved.unionAll(least.select("u", F.col("m").alias("v"))).distinct(), "small")
        discard(large, least)
        # the same edges as before: as many, and none that wasn't there
        was, n = n, edges.count()
        still = n == was and edges.join(before, ["u", "v"], "left_anti").isEmpty()
        discard(before)
        if still:
            return edges.select(F.col("u").alias("node"), F.col("v").alias("root"))
