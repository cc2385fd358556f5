"""Document quality: random-indexing word vectors, pooled, into a small calibrated network.

Random indexing gives every word bucket a fixed sparse ternary index vector; a bucket's context
vector is the sum of the index vectors beside it in the whole corpus. Buckets are a fixed
number of hashed words and of surface shapes with trailing marks, so the vector table has one
size whatever the corpus. A document is pooled to the means of its words' and shapes' vectors and
of the products of neighbours' vectors (which tell repetition from prose). A two-layer network
in numpy is fitted on a bounded sample of labelled rows and its temperature on a held-back part
of that sample. Every count behind the vectors covers all documents, and every whole text is scored.

Defined cases: null and blank texts are scored like any text, from pooled zeros; with no usable labels, or
labels of one class only, the score is that class's smoothed share; repeated documents are scored alike, and of several texts
of one labelled id one is learned from; repeated labels each count; null doc_id rows are scored and never learned from; an empty table gives an empty result.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairlab.llm.common import begin, cached, durable, id_text, trim
from pairlab.session import ship_package

BUCKETS = 2048  # of which the first SHAPES are surface shapes
SHAPES = 256
DIMENSIONS = 24
NONZERO = 4
SAMPLE = 20_000  # at most so many labelled documents are learned from
FOLDS = 5
THRESHOLD = 0.3
CACHE = 200_000
CHUNK = 64  # buckets in a row of the partial sums


def index_vectors() -> np.ndarray:
    rng = np.random.default_rng(7)
    out = np.zeros((BUCKETS, DIMENSIONS), dtype=np.int64)
    for row in out:
        row[rng.choice(DIMENSIONS, NONZERO, replace=False)] = rng.permutation([1, -1] * (NONZERO // 2))
    return out


def _code(chunk: str) -> int:
    """Word bucket and shape bucket of a blank-separated piece, in one integer."""
    core = chunk.strip("!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~")
    tail = chunk[len(chunk.rstrip("!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~")) :] if core else chunk
    if not core:
        shape = "0"
    elif core.isdigit():
        shape = "9"
    elif core.isupper() and len(core) > 1:
        shape = "A"
    elif core[0].isupper():
        shape = "Aa"
    else:
        shape = "a" if core.isalpha() else "x"
    word = SHAPES + zlib.crc32(core.lower().encode()) % (BUCKETS - SHAPES)
    return word * SHAPES + zlib.crc32(f"{shape} {tail[:8]}".encode()) % SHAPES


class Coder:
    def __init__(self):
        self.known: dict[str, int] = {}

    def __call__(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Words and shapes of all texts in a row, and each text's number of pieces."""
        known = self.known
        if len(known) > CACHE:
            known.clear()
        codes: list[int] = []
        sizes = np.zeros(len(texts), dtype=np.int64)
        for i, t in enumerate(texts):
            chunks = t.split()
            try:
                codes += [known[c] for c in chunks]
            except KeyError:
                for c in set(chunks):
                    if c not in known:
                        known[c] = _code(c)
                codes += [known[c] for c in chunks]
            sizes[i] = len(chunks)
        flat = np.array(codes, dtype=np.int64)
        return flat // SHAPES, flat % SHAPES, sizes


_CODER: list[Coder] = []
cached("quality", _CODER.clear)


def coder() -> Coder:
    if not _CODER:
        _CODER.append(Coder())
    return _CODER[0]


def per_task(run):
    """A task's codes go with it: they are cheap to make again."""

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begin("quality")
        yield from run(batches)
        _CODER.clear()
        trim()

    return task


def context_vectors(docs: DataFrame) -> np.ndarray:
    """The bucket table of context vectors over all documents, each of length 1 (or zero)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        code, index = coder(), index_vectors()
        total = np.zeros((BUCKETS, DIMENSIONS), dtype=np.int64)
        pairs = np.zeros(BUCKETS * BUCKETS, dtype=np.int32)
        held = 0

        def fold() -> None:
            nonlocal held
            c = pairs.reshape(BUCKETS, BUCKETS)
            live = np.flatnonzero(c.any(axis=1))
            # counts to index vectors, both directions; float64 is exact here
            total[:] += np.rint(c.astype(np.float64) @ index).astype(np.int64)
            total[:] += np.rint(c[live].astype(np.float64).T @ index[live]).astype(np.int64)
            pairs[:] = 0
            held = 0

        for b in batches:
            for lo in range(0, b.num_rows, 500):
                words, shapes, sizes = code(b.column(1).slice(lo, 500).to_pylist())
                if not len(words):
                    continue
                owner = np.repeat(np.arange(len(sizes)), sizes)
                for left, right, gap in ((words, words, 1), (words, words, 2), (words, shapes, 0), (shapes, shapes, 1)):
                    n = len(left) - gap
                    if n > 0:
                        same = owner[:n] == owner[gap:]
                        np.add.at(pairs, (left[:n] * BUCKETS + right[gap:])[same], 1)
                held += len(words)
                if held >= 1 << 28:
                    fold()
        fold()
        rows = total.reshape(-1, CHUNK * DIMENSIONS)
        live = np.flatnonzero(rows.any(axis=1))
        yield pa.RecordBatch.from_arrays(
            [pa.array(live.astype(np.int32)), pa.array(np.full(len(live), zlib.crc32(total.tobytes()) % 64, np.int32)), pa.array([rows[i].tobytes() for i in live], pa.binary())],
            names=["chunk", "part", "sums"],
        )

    def merge(table: pa.Table) -> pa.Table:
        total = np.zeros(CHUNK * DIMENSIONS, dtype=np.int64)
        for x in table.column("sums"):
            total += np.frombuffer(x.as_py(), dtype=np.int64)
        return pa.table({"chunk": table.column("chunk").slice(0, 1), "part": pa.array([0], pa.int32()), "sums": pa.array([total.tobytes()], pa.binary())})

    schema = "chunk int, part int, sums binary"
    parts = docs.select("doc_id", "text").mapInArrow(per_task(run), schema)
    # two levels of sums: a group has a 64th of the tasks' rows, then 64 rows
    found = parts.groupBy("chunk", "part").applyInArrow(merge, schema).groupBy("chunk").applyInArrow(merge, schema)
    out = np.zeros((BUCKETS // CHUNK, CHUNK * DIMENSIONS))
    for r in found.collect():  # at most BUCKETS / CHUNK rows
        out[r["chunk"]] = np.frombuffer(r["sums"], dtype=np.int64)
    out = out.reshape(BUCKETS, DIMENSIONS)
    norm = np.linalg.norm(out, axis=1, keepdims=True)
    return (out / np.where(norm > 0, norm, 1)).astype(np.float32)


def pool(texts: list[str], vectors: np.ndarray) -> np.ndarray:
    """One feature row for each text."""
    words, shapes, sizes = coder()(texts)
    out = np.zeros((len(texts), 4 * DIMENSIONS + 2), dtype=np.float32)
    out[:, -1] = 1
    out[:, -2] = np.log1p(sizes) / 10
    starts = np.cumsum(sizes) - sizes
    for group in np.array_split(np.arange(len(texts)), max(1, int(sizes.sum()) >> 17)):
        group = group[sizes[group] > 0]
        if not len(group):
            continue
        lo, hi = starts[group[0]], starts[group[-1]] + sizes[group[-1]]
        at = starts[group] - lo
        n = sizes[group][:, None]
        last = np.zeros(hi - lo, dtype=bool)
        last[at + sizes[group] - 1] = True
        for k, ids in enumerate((words[lo:hi], shapes[lo:hi])):
            v = vectors[ids]
            out[group, k * DIMENSIONS : (k + 1) * DIMENSIONS] = np.add.reduceat(v, at, axis=0) / n
            v[:-1] *= v[1:]
            v[last] = 0
            out[group, (k + 2) * DIMENSIONS : (k + 3) * DIMENSIONS] = np.add.reduceat(v, at, axis=0) / n
    return out


@dataclass
class Network:
    mean: np.ndarray
    scale: np.ndarray
    w1: np.ndarray
    b1: np.ndarray
    w2: np.ndarray
    b2: float
    temperature: float = 1.0
    constant: float | None = None
    history: list[float] = field(default_factory=list)

    def logits(self, x: np.ndarray) -> np.ndarray:
        h = np.tanh(((x - self.mean) / self.scale) @ self.w1 + self.b1)
        return h @ self.w2 + self.b2

    def score(self, x: np.ndarray) -> np.ndarray:
        if self.constant is not None:
            return np.full(len(x), self.constant)
        return 1 / (1 + np.exp(-np.clip(self.logits(x) / self.temperature, -40, 40)))


def train(x: np.ndarray, y: np.ndarray, held: np.ndarray, hidden: int = 24, epochs: int = 60, rate: float = 0.01, decay: float = 1e-4) -> Network:
    """Adam on the logistic loss of the rows not ``held``; the temperature on those that are."""
    x = x.astype(np.float64)
    mean, scale = x.mean(axis=0) if len(x) else np.zeros(x.shape[1]), x.std(axis=0) if len(x) else np.ones(x.shape[1])
    scale = np.where(scale > 1e-9, scale, 1.0)
    rng = np.random.default_rng(11)
    net = Network(mean, scale, rng.normal(0, 1 / np.sqrt(x.shape[1]), (x.shape[1], hidden)), np.zeros(hidden), rng.normal(0, 1 / np.sqrt(hidden), hidden), 0.0)
    if not len(y) or len(set(y.tolist())) < 2 or len(set(y[~held].tolist())) < 2:
        net.constant = float((y.sum() + 1) / (len(y) + 2))
        return net
    a, t = (x[~held] - mean) / scale, y[~held].astype(np.float64)
    params = [net.w1, net.b1, net.w2, np.array([net.b2])]
    m, v, step = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params], 0
    for _ in range(epochs):
        order = rng.permutation(len(t))
        loss = 0.0
        for lo in range(0, len(order), 128):
            i = order[lo : lo + 128]
            h = np.tanh(a[i] @ params[0] + params[1])
            p = 1 / (1 + np.exp(-np.clip(h @ params[2] + params[3], -40, 40)))
            d = (p - t[i]) / len(i)
            back = np.outer(d, params[2]) * (1 - h * h)
            grads = [a[i].T @ back + decay * params[0], back.sum(axis=0), h.T @ d + decay * params[2], np.array([d.sum()])]
            step += 1
            for k, g in enumerate(grads):
                m[k] = 0.9 * m[k] + 0.1 * g
                v[k] = 0.999 * v[k] + 0.001 * g * g
                params[k] -= rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.999**step)) + 1e-8)
            loss -= float(np.sum(t[i] * np.log(p + 1e-12) + (1 - t[i]) * np.log(1 - p + 1e-12)))
        net.history.append(loss / len(t))
    net.w1, net.b1, net.w2, net.b2 = params[0], params[1], params[2], float(params[3][0])
    if held.any():
        z, t = net.logits(x[held]), y[held].astype(np.float64)
        grid = np.exp(np.linspace(np.log(0.25), np.log(8), 60))
        net.temperature = float(min(grid, key=lambda c: float(np.mean(np.logaddexp(0, -z / c) * t + np.logaddexp(0, z / c) * (1 - t)))))
    return net


def fold_of(doc_id) -> F.Column:
    return F.crc32(F.col(doc_id).cast("string").cast("binary")) % FOLDS


def fit(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> tuple[np.ndarray, Network]:
    """Vector table and network. Learned from labelled rows of folds 1 to 4, at most ``sample`` of them
    in the order of a hash; fold 1's also choose the temperature, and no gradient sees those."""
    docs = id_text(docs)
    vectors = context_vectors(docs)
    chosen = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("quality"))
    chosen = chosen.where("doc_id IS NOT NULL AND quality IN (0, 1)").where(fold_of("doc_id") != 0)
    chosen = chosen.orderBy(F.xxhash64("doc_id"), "doc_id", "quality").limit(sample)
    chosen = durable(chosen.groupBy("doc_id", "quality").agg(F.count(F.lit(1)).cast("int").alias("times")), "chosen")
    learned = docs.join(F.broadcast(chosen), "doc_id").withColumn("held", fold_of("doc_id") == 1)  # at most ``sample`` rows

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = pool(b.column(0).to_pylist(), vectors)
            yield pa.RecordBatch.from_arrays([*b.columns[1:], pa.array([r.tobytes() for r in x], pa.binary())], names=["doc_id", "quality", "times", "held", "x"])

    rows = learned.select("text", "doc_id", "quality", "times", "held").mapInArrow(per_task(run), "doc_id long, quality int, times int, held boolean, x binary")
    # one text for each labelled id, however often the id repeats: no more rows than the sample
    rows = [r for r in rows.groupBy("doc_id", "quality", "times", "held").agg(F.min("x").alias("x")).collect() for _ in range(r["times"])]
    rows.sort(key=lambda r: (r["doc_id"], r["quality"], r["x"]))
    x = np.array([np.frombuffer(r["x"], dtype=np.float32) for r in rows]).reshape(len(rows), 4 * DIMENSIONS + 2)
    return vectors, train(x, np.array([r["quality"] for r in rows], dtype=np.int64), np.array([r["held"] for r in rows], dtype=bool))


def score(docs: DataFrame, vectors: np.ndarray, net: Network) -> DataFrame:
    """doc_id, held_out, score, predicted for every document."""
    net.history = []

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 1000):
                part = b.slice(lo, 1000)
                s = net.score(pool(part.column(1).to_pylist(), vectors))
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(s, pa.float64())], names=["doc_id", "score"])

    scored = id_text(docs).mapInArrow(per_task(run), "doc_id long, score double")
    held = F.coalesce(fold_of("doc_id") == 0, F.lit(False))
    return scored.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))


def classify(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> DataFrame:
    ship_package(docs.sparkSession)
    vectors, net = fit(docs, labels, sample)
    return score(docs, vectors, net)


def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The documents predicted good, all their columns; scored where they lie, no join."""
    ship_package(docs.sparkSession)
    vectors, net = fit(docs, labels)
    net.history = []
    schema = docs.schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            at = b.schema.get_field_index("text")
            for lo in range(0, b.num_rows, 1000):
                part = b.slice(lo, 1000)
                s = net.score(pool([t or "" for t in part.column(at).to_pylist()], vectors))
                yield part.filter(pa.array(s >= THRESHOLD))

    return docs.mapInArrow(per_task(run), schema)
