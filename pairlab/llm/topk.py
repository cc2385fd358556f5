"""Exact top-k inner products by a bit-sliced index.

Every candidate block keeps its vectors twice: as exact integers and as bit slices, one
packed bitmap per (dimension, bit) of the coarsely quantised component. For a query the
slices are added with bitmap full adders, weighted by the query's leading bits, which
gives each row's coarse score as a stack of bitmaps. Rows are then selected from the most
significant slice downward; what the coarse score can't decide - the rows within its error
bound of the k-th one - is resolved with exact integer products. The result is exact, whatever the
components' size: wide ones are cut to as many slices, with an error bound as much wider, and multiplied without overflow.

Queries lie in the shared folder in files of QUERY_BLOCK rows. A task indexes its candidates BLOCK_ROWS at a time and
reads the queries past each block, so candidates are scanned once and no query passes the driver.

Defined cases: vectors that are null or hold null or non-finite components take no part, neither as query nor as candidate;
an empty vector takes part and scores 0; shorter vectors count as padded with zeros; equal scores go to the smaller id;
repeated rows of one id are candidates each, except for a query of the same id; scores beyond 64 bits come out as the
nearest 64-bit integer, equal ones ranked by id between blocks.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pairlab.llm.common import begin
from pairlab.session import read_block, shared_blocks, ship_package

BLOCK_ROWS = 65_536
QUERY_BLOCK = 4_096
SCALE = 1024
STEP_BITS = 5
SLICES = 12  # of a component at most
WEIGHT_BITS = 16  # of a query's component that the adders see
LONG = 2**63


def quantise(vectors: list) -> tuple[np.ndarray, np.ndarray]:
    """Which vectors take part, and their floor(SCALE * x) integers, padded to one width: 64 bits where all fit, else Python's."""
    kept = [i for i, v in enumerate(vectors) if v is not None and not any(x is None for x in v) and np.isfinite(np.asarray(v, dtype=np.float64)).all()]
    width = max((len(vectors[i]) for i in kept), default=0)
    out = np.zeros((len(kept), width), dtype=np.float64)
    for r, i in enumerate(kept):
        out[r, : len(vectors[i])] = vectors[i]
    at = np.asarray(kept, dtype=np.int64)
    if float(np.abs(out).max(initial=0)) < 2**50:
        return at, np.floor(out * SCALE).astype(np.int64)
    exact = np.array([[int(x) * SCALE if abs(x) >= 2**50 else int(np.floor(x * SCALE)) for x in row] for row in out.tolist()], dtype=object)
    return at, exact.reshape(out.shape)


def largest(ints: np.ndarray) -> int:
    """Largest absolute value."""
    return max(abs(int(ints.max())), abs(int(ints.min()))) if ints.size else 0


def products(rows: np.ndarray, query: np.ndarray) -> np.ndarray:
    """Exact inner products."""
    if rows.dtype != object and query.dtype != object and largest(rows) * largest(query) * max(1, rows.shape[1]) < LONG:
        return rows @ query
    return np.array([sum(int(a) * int(b) for a, b in zip(row, query)) for row in rows], dtype=object)


def stacked(parts: list[np.ndarray]) -> np.ndarray:
    """Integers of several widths under each other."""
    width = max(x.shape[1] for x in parts)
    out = np.zeros((sum(len(x) for x in parts), width), dtype=object if any(x.dtype == object for x in parts) else np.int64)
    at = 0
    for x in parts:
        out[at : at + len(x), : x.shape[1]] = x
        at += len(x)
    return out


class SlicedBlock:
    """Bit slices of up to BLOCK_ROWS rows of integers."""

    def __init__(self, ids: np.ndarray, ints: np.ndarray):
        order = np.argsort(ids, kind="stable")
        self.ids, self.ints = ids[order], ints[order]
        n, self.width = self.ints.shape
        self.words = -(-n // 64)
        self.low = self.ints.min(axis=0) if n else np.zeros(self.width, np.int64)
        span = self.ints - self.low
        self.shift = max(STEP_BITS, (int(span.max()) if span.size else 0).bit_length() - SLICES)
        coarse = (span >> self.shift).astype(np.int64)
        self.top = [int(x) for x in coarse.max(axis=0)] if n else [0] * self.width
        self.bits = max(self.top, default=0).bit_length()
        self.slices = np.zeros((self.width, max(self.bits, 1), self.words), dtype=np.uint64)
        for b in range(self.bits):
            plane = np.packbits(((coarse >> b) & 1).astype(np.uint8).T, axis=1, bitorder="little")
            padded = np.zeros((self.width, self.words * 8), dtype=np.uint8)
            padded[:, : plane.shape[1]] = plane
            self.slices[:, b] = padded.view(np.uint64)
        live = np.zeros(self.words * 8, dtype=np.uint8)
        packed = np.packbits(np.ones(n, np.uint8), bitorder="little")
        live[: len(packed)] = packed
        self.live = live.view(np.uint64)
        self.turned = ~self.slices & self.live

    def coarse_sum(self, weights: np.ndarray) -> list[np.ndarray]:
        """Sum over dimensions of |w| times the slice value (its complement for w < 0), as bitmaps."""
        total: list[np.ndarray] = []
        for d in np.flatnonzero(weights):
            w = int(weights[d])
            planes = self.slices[d] if w > 0 else self.turned[d]
            w, at = abs(w), 0
            while w:
                if w & 1:
                    add(total, planes[: self.bits], at)
                w >>= 1
                at += 1
        return total

    def select(self, planes: list[np.ndarray], k: int) -> int:
        """The k-th largest coarse value, read from the most significant slice downward."""
        rest, value = self.live.copy(), 0
        for b in range(len(planes) - 1, -1, -1):
            ones = rest & planes[b]
            c = int(np.bitwise_count(ones).sum())
            if c >= k:
                rest, value = ones, value | (1 << b)
            else:
                k -= c
                rest = rest & ~planes[b]
        return value

    def at_least(self, planes: list[np.ndarray], value: int) -> np.ndarray:
        """Row numbers whose coarse value is ``value`` or more."""
        if value <= 0:
            return np.arange(len(self.ids))
        if value.bit_length() > len(planes):
            return np.empty(0, np.int64)
        equal, more = self.live.copy(), np.zeros_like(self.live)
        for b in range(len(planes) - 1, -1, -1):
            if value >> b & 1:
                equal = equal & planes[b]
            else:
                more |= equal & planes[b]
                equal = equal & ~planes[b]
        return np.flatnonzero(np.unpackbits((more | equal).view(np.uint8), bitorder="little")[: len(self.ids)])

    def best(self, query_id: int, query: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
        """Ids and exact scores of the block's k best rows, the query's own id left out."""
        q = np.zeros(self.width, query.dtype)
        q[: min(self.width, len(query))] = query[: self.width]
        need = k + int(np.searchsorted(self.ids, query_id, "right") - np.searchsorted(self.ids, query_id, "left"))
        rows = np.arange(len(self.ids))
        if need < len(rows) and self.bits:
            size = [abs(int(x)) for x in q]
            drop = max(0, max(size, default=0).bit_length() - WEIGHT_BITS)
            weights = np.array([(1 if x > 0 else -1) * (a >> drop) for x, a in zip(q, size)], dtype=np.int64)
            planes = self.coarse_sum(weights)
            if planes:
                # what is cut off: the components' low bits, and the weights' low bits times the slices
                lost = ((1 << self.shift) - 1) * sum(size) + (sum((a & ((1 << drop) - 1)) * t for a, t in zip(size, self.top)) << self.shift)
                rows = self.at_least(planes, self.select(planes, need) - -(-lost >> (self.shift + drop)) - 1)
        rows = rows[self.ids[rows] != query_id]
        scores = products(self.ints[rows], q)
        order = np.lexsort((self.ids[rows], -scores))[:k] if scores.dtype != object else np.array(sorted(range(len(rows)), key=lambda r: (-scores[r], self.ids[rows[r]]))[:k], dtype=np.int64)
        return self.ids[rows][order], scores[order]


def add(total: list[np.ndarray], planes: np.ndarray, at: int) -> None:
    """Adds ``planes`` shifted by ``at`` slices to ``total`` with full adders."""
    while len(total) < at:
        total.append(np.zeros_like(planes[0]))
    carry = None
    for i, p in enumerate(planes):
        if at + i == len(total):
            total.append(np.zeros_like(p))
        t = total[at + i]
        x = t ^ p
        if carry is None:
            carry = t & p
            total[at + i] = x
        else:
            total[at + i] = x ^ carry
            carry = (t & p) | (x & carry)
    i = at + len(planes)
    while carry is not None and carry.any():
        if i == len(total):
            total.append(carry)
            return
        t = total[i]
        total[i] = t ^ carry
        carry = t & carry
        i += 1


RESULT = pa.schema([("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.int64())])


def _scorer(places: list[str], k: int):
    def read(place: str) -> tuple[np.ndarray, np.ndarray]:
        block = read_block(place)
        which, ints = quantise(block["embedding"].to_pylist())
        return block["vec_id"].to_numpy()[which], ints

    def score(index: SlicedBlock, query_ids: np.ndarray, queries: np.ndarray) -> pa.RecordBatch:
        out: tuple[list, list, list] = ([], [], [])
        for qid, q in zip(query_ids.tolist(), queries):
            got, s = index.best(qid, q, k)
            out[0].extend([qid] * len(got))
            out[1].extend(got.tolist())
            out[2].extend(max(-LONG, min(LONG - 1, int(x))) for x in s)
        return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in out], schema=RESULT)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begin("topk")
        only = read(places[0]) if len(places) == 1 else None
        ids: list[np.ndarray] = []
        ints: list[np.ndarray] = []
        held = 0

        def flush() -> Iterator[pa.RecordBatch]:
            index = SlicedBlock(np.concatenate(ids), stacked(ints))
            for place in places:
                yield score(index, *(read(place) if only is None else only))

        for b in batches:
            for lo in range(0, b.num_rows, 8192):
                part = b.slice(lo, 8192)
                which, q = quantise(part.column(1).to_pylist())
                if len(which):
                    ids.append(np.asarray(part.column(0).to_numpy(zero_copy_only=False), dtype=np.int64)[which])
                    ints.append(q)
                    held += len(which)
                if held >= BLOCK_ROWS:
                    yield from flush()
                    ids, ints, held = [], [], 0
        if held:
            yield from flush()

    return run


def top_k(queries: DataFrame, candidates: DataFrame, k: int = 10, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """Each query's ``k`` best candidates: query_id, rank, vec_id, score. Candidates never move."""
    ship_package(candidates.sparkSession)
    side = lambda df: df.where(F.col(id_col).isNotNull() & F.col(vec_col).isNotNull()).select(F.col(id_col).cast("long").alias("vec_id"), F.col(vec_col).cast("array<double>").alias("embedding"))
    places = shared_blocks(side(queries), QUERY_BLOCK, "queries")
    found = side(candidates).mapInArrow(_scorer(places, k), "query_id long, vec_id long, score long")
    order = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
