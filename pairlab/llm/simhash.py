"""SimHash near-duplicates by anchor-point covering, and their connected components.

Fingerprints: words of the text (A-Z lower-cased, split at ASCII white space), shingles of
four words, XXH64 of each; a bit is set where more than half of the hashes have it.

Linking: two fingerprints at most 4 bits apart differ by at most 2 bits in one of their two
32-bit halves. Each half has its own covering code: a perfect Hamming code of length 31 (covering
radius 1) beside one free bit. Of the halves of a linked pair some word lies within 1 bit of
both, and the anchor of that word lies within the covering radius of it. So every fingerprint is
replicated to all anchors within the covering radius plus its share of the threshold (1 + 1
bits, 33 anchors in all), and any linked pair meets at an anchor. Per anchor the members are
compared in blocks; a spanning forest of the links leaves the task, never all pairs. Equal
fingerprints are one node from the start, and anchors with many members are dealt to several
tasks as pairs of blocks, so no task holds a hot one.

Components: alternating large-star and small-star rounds over the forest's edges, each a
written table, until nothing moves.

Defined cases: null and blank texts have fingerprint zero and link like any other; fewer than
four words make one shingle of them all; repeated rows get the same component; rows with null
doc_id get a fingerprint and null or their group's smallest id; an empty table gives an empty
result; extra columns are dropped.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from pairlab.llm.common import begin, discard, durable, id_text, partitions
from pairlab.operators.graph import components, dealt, sorted_groups
from pairlab.session import ship_package

SHINGLE = 4
SEED = 42
THRESHOLD = 4
BLOCK = 2048  # members of an anchor compared with as many at a time
FOLD = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))


def fingerprint(text: str, width: int = SHINGLE) -> int:
    words = text.encode().translate(FOLD).split()  # bytes split at \x20 and \x09-\x0D exactly
    if not words:
        return 0
    digest = xxhash.xxh64_intdigest
    if len(words) <= width:
        return digest(b" ".join(words), SEED)
    line = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words]).tolist()
    starts = [0, *ends]
    hashes = np.array([digest(line[s : e - 1], SEED) for s, e in zip(starts, ends[width - 1 :])], dtype=np.uint64)
    half, counts = len(hashes), np.zeros(64, dtype=np.int64)
    for lo in range(0, half, 1 << 14):
        bits = np.unpackbits(hashes[lo : lo + (1 << 14)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        counts += bits.sum(axis=0, dtype=np.int64)
    return int(np.packbits(counts * 2 > half, bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, fp: the signed 64-bit fingerprint of every whole text."""
    ship_package(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begin("simhash")
        for b in batches:
            found = np.fromiter((fingerprint(t.as_py()) for t in b.column(1)), dtype=np.uint64, count=b.num_rows)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(found.view(np.int64))], names=["doc_id", "fp"])

    return id_text(docs, id_col, text_col).mapInArrow(run, "doc_id long, fp long")


def _syndrome(words: np.ndarray) -> np.ndarray:
    """XOR of the positions (1 to 31) of the set bits of 31-bit words: their Hamming syndrome."""
    out = np.zeros(len(words), dtype=np.uint32)
    for i in range(1, 32):
        out ^= np.where(words >> np.uint32(i - 1) & np.uint32(1), np.uint32(i), np.uint32(0))
    return out


def anchors(half: np.ndarray) -> np.ndarray:
    """All anchors within 2 bits of each 32-bit word: an (n, 17) array, the first repeated where
    a word has only 16. An anchor is a Hamming codeword in the low 31 bits and any top bit."""
    low, top = half & np.uint32(0x7FFFFFFF), half & np.uint32(0x80000000)
    s = _syndrome(low)
    bit = lambda i: np.where(i > 0, np.uint32(1) << (i - np.uint32(1)).astype(np.uint32), np.uint32(0)).astype(np.uint32)
    near = low ^ bit(s)  # the codeword within 1 bit
    out = np.empty((len(half), 17), dtype=np.uint32)
    out[:, 0] = near | top
    out[:, 1] = near | (top ^ np.uint32(0x80000000))  # 1 bit at most there, 1 for the free bit
    # two flips i, j with i xor j = s lead to a codeword too: i < j, both from 1 to 31
    i = np.arange(1, 32, dtype=np.uint32)[None, :]
    j = i ^ s[:, None]
    ok = (i < j) & (s[:, None] > 0)
    row, col = np.nonzero(ok)
    out[:, 2:] = out[:, :1]
    place = 2 + (np.cumsum(ok, axis=1) - 1)[row, col]
    out[row, place] = (low[row] ^ bit(i[0, col]) ^ bit(j[row, col])) | top[row]
    return out


def replicate(nodes: DataFrame) -> DataFrame:
    """fp -> anchor, fp: one row for each anchor that a fingerprint is replicated to."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 20_000):
                fp = b.column(0).slice(lo, 20_000).to_numpy(zero_copy_only=False).astype(np.int64)
                halves = fp.view(np.uint32).reshape(-1, 2)
                for k in (0, 1):
                    a = np.sort(anchors(np.ascontiguousarray(halves[:, k])), axis=1)
                    new = np.ones(a.shape, dtype=bool)
                    new[:, 1:] = a[:, 1:] != a[:, :-1]
                    row, col = np.nonzero(new)
                    key = a[row, col].astype(np.int64) | (k << 32)
                    yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(fp[row])], names=["anchor", "fp"])

    return nodes.mapInArrow(run, "anchor long, fp long")


def _forest(left: np.ndarray, right: np.ndarray | None) -> tuple[np.ndarray, np.ndarray]:
    """Links within ``left``, or between it and ``right``, that connect all that is linked."""
    nodes = left if right is None else np.concatenate([left, right])
    start = 0 if right is None else len(left)
    tree = np.arange(len(nodes))
    a, b = [], []
    for i, x in enumerate(left):
        lo = start or i + 1
        near = np.flatnonzero(np.bitwise_count(nodes[lo:] ^ x) <= THRESHOLD) + lo
        for j in near[tree[near] != tree[i]]:
            if tree[j] != tree[i]:
                a.append(x)
                b.append(nodes[j])
                tree[tree == tree[j]] = tree[i]
    return np.array(a, dtype=np.uint64), np.array(b, dtype=np.uint64)


def _compare(groups: Iterator[tuple[np.ndarray, np.ndarray | None]]) -> Iterator[pa.RecordBatch]:
    for left, right in groups:
        a, b = _forest(left, right)
        if len(a):
            yield pa.RecordBatch.from_arrays([pa.array(a.view(np.int64)), pa.array(b.view(np.int64))], names=["a", "b"])


def links(nodes: DataFrame) -> DataFrame:
    """a, b: links between distinct fingerprints, enough to connect all that are linked."""
    n = partitions(nodes.sparkSession)
    rows = durable(replicate(nodes), "anchors")
    usual, large = dealt(rows, "anchor", "fp", BLOCK, n)

    def small(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        return _compare((g[0].view(np.uint64), None) for g in sorted_groups(batches, 1))

    def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def pairs():
            for block, fp in sorted_groups(batches, 3):
                fp = fp.view(np.uint64)
                first = block == block.min()
                yield (fp, None) if first.all() else (fp[first], fp[~first])

        return _compare(pairs())

    usual, large = usual.mapInArrow(small, "a long, b long"), large.mapInArrow(blocks, "a long, b long")
    found = durable(usual.unionAll(large).distinct(), "links")
    discard(rows)
    return found


def groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, fp, root (the group's smallest fingerprint), component_id for every row."""
    own = durable(fingerprints(docs, id_col, text_col), "fingerprints")
    nodes = durable(own.groupBy("fp").agg(F.min("doc_id").alias("first_id")), "nodes")
    linked = links(nodes.select("fp"))
    roots = durable(components(linked), "roots")
    discard(linked)
    rooted = nodes.join(roots, nodes.fp == roots.node, "left").select("fp", "first_id", F.coalesce("root", "fp").alias("root"))
    rooted = durable(rooted, "rooted")
    discard(nodes, roots)
    least = durable(rooted.groupBy("root").agg(F.min("first_id").alias("component_id")), "least_ids")
    ids = durable(rooted.join(least, "root").select("fp", "root", "component_id"), "component_ids")
    discard(rooted, least)
    return own.join(ids, "fp").select("doc_id", "fp", "root", "component_id")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, fingerprint, component_id for every row."""
    return groups(docs, id_col, text_col).select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row of every group, all its columns: that of the smallest doc_id, of the smallest fingerprint and text where rows
    repeat an id; a null id only where the group has no other."""
    rows = durable(groups(docs, id_col, text_col).select("doc_id", "fp", "root"), "grouped")
    first = rows.groupBy("root").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "fp")).alias("f"))
    first = durable(first.select(F.col("f.doc_id").alias("__id"), F.col("f.fp").alias("__first")), "first")
    repeated = durable(rows.groupBy("doc_id").count().where("count > 1 OR doc_id IS NULL").select(F.col("doc_id").alias("__again")), "repeated")
    discard(rows)
    own = F.col(id_col).cast("long")
    once = first.join(repeated, F.col("__id").eqNullSafe(F.col("__again")), "left_anti")
    stay = docs.join(once, own.eqNullSafe(F.col("__id")), "left_semi")
    if repeated.isEmpty():
        return stay
    # ids that repeat: which of their rows stays is told by the fingerprint, worked out for these rows again
    again = docs.join(repeated, own.eqNullSafe(F.col("__again")), "left_semi")
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begin("simhash")
        for b in batches:
            found = np.fromiter((fingerprint(t.as_py() or "") for t in b.column(at)), dtype=np.uint64, count=b.num_rows)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(found.view(np.int64))], names=[*b.schema.names, "__fp"])

    printed = again.mapInArrow(run, StructType([*docs.schema, StructField("__fp", LongType())]))
    chosen = printed.join(first, own.eqNullSafe(F.col("__id")) & (F.col("__fp") == F.col("__first")), "left_semi")
    order = Window.partitionBy(own, "__fp").orderBy(F.col(text_col))
    return stay.unionByName(chosen.withColumn("__n", F.row_number().over(order)).where("__n = 1").drop("__n", "__fp"))
