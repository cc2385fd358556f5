"""Text-to-image retrieval and its evaluation.

Queries are (query_id, vec), galleries (image_id, vec). The scale path writes the queries to the shared folder in blocks of
at most QUERY_BLOCK vectors; the gallery's partitions read them a block at a time, score them as matrix products against
GALLERY_ROWS rows at once and return k rows or two counts for each query. The gallery never moves and is read once, however
many queries there are. Null vectors and vectors with a null component take no part; vectors of unlike length are an error.
``score`` returns all pairs by the same blocks, each sum taken in the order of the components."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pairlab.operators.alignment import dot
from pairlab.session import durable, read_block, shared_blocks, ship_package

QUERY_BLOCK = 4096
GALLERY_ROWS = 1000  # scored at once: 4,096 times as many doubles
HELD_BYTES = 32 << 20  # of the gallery, while the query blocks go by
TILE = 32  # queries whose sums in order stay in a core's cache
SORTED_ROWS = 4096  # of the gallery, whose rounded scores with a block are sorted at once: 128 MB of keys
REPEATS = 4  # of a rounded score, on average, from which sorting saves room: an id of 2 to 3 bytes more, a double less
BATCH_ROWS = 1 << 15
KS = (1, 5, 10)


def usable(df: DataFrame, vec: str = "vec") -> DataFrame:
    """Rows whose vector is there and whole."""
    return df.where(F.col(vec).isNotNull() & ~F.exists(vec, lambda x: x.isNull()))


def _matrix(column: pa.Array | pa.ChunkedArray) -> np.ndarray:
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    sizes = pc.list_value_length(column)
    if column.null_count or column.flatten().null_count or len(pc.unique(sizes)) > 1:
        raise ValueError("vectors must be whole and of one length")
    return np.asarray(column.flatten().to_numpy(zero_copy_only=False), dtype=np.float64).reshape(len(column), -1)


def _by_blocks(queries: DataFrame, gallery: DataFrame, kernel: Callable, schema: str, columns: list[str], extra: list[str] = []) -> DataFrame:
    """``kernel(block, slices)`` of every query block against every stretch of the gallery, as record batches; slices are
    (ids, matrix, extra columns)."""
    ship_package(gallery.sparkSession)
    as_double = lambda df: usable(df).withColumn("vec", F.col("vec").cast("array<double>"))
    places = shared_blocks(as_double(queries).select(*columns), QUERY_BLOCK, "queries")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only = read_block(places[0]) if len(places) == 1 else None
        held, size = [], 0

        def flush() -> Iterator[pa.RecordBatch]:
            for place in places:
                yield from kernel(read_block(place) if only is None else only, held)

        for b in batches:
            for lo in range(0, b.num_rows, GALLERY_ROWS):
                part = b.slice(lo, GALLERY_ROWS)
                m = _matrix(part.column(1))
                held.append((part.column(0).to_numpy(), m, *(c.to_numpy(zero_copy_only=False) for c in part.columns[2:])))
                size += m.nbytes
                if size >= HELD_BYTES:
                    yield from flush()
                    held, size = [], 0
        if held:
            yield from flush()

    return as_double(gallery).select("image_id", "vec", *extra).mapInArrow(run, schema)


def _in_order(q: np.ndarray, columns: np.ndarray) -> np.ndarray:
    """Inner products of rows ``q`` with ``columns`` (dims, rows), added up component by component: a pair's value is the
    same wherever it stands, which a matrix product doesn't promise."""
    out = np.zeros((len(q), columns.shape[1]))
    part = np.empty((min(TILE, len(q)), columns.shape[1]))
    for lo in range(0, len(q) if len(columns) else 0, TILE):
        own, s = q[lo : lo + TILE], out[lo : lo + TILE]
        np.multiply(own[:, :1], columns[0], out=s)
        for d in range(1, len(columns)):
            s += np.multiply(own[:, d : d + 1], columns[d], out=part[: len(own)])
    return out


def _whole(x: np.ndarray, digits: int) -> np.ndarray:
    """Whole numbers nearest to ``x`` scaled by ``digits`` places, halves away from zero."""
    scaled = x * 10.0**digits
    half = np.abs(scaled - np.trunc(scaled)) == 0.5
    return np.where(half, np.trunc(scaled) + np.copysign(1.0, scaled), np.rint(scaled))


def _rounded(x: np.ndarray, digits: int) -> np.ndarray:
    """Rounded at ``digits``, halves of the scaled value away from zero."""
    return _whole(x, digits) / 10.0**digits


def _whole_products(q: np.ndarray, columns: np.ndarray, digits: int) -> np.ndarray:
    """``_whole`` of ``_in_order``, to the last bit: sums in any order lie within ``reach`` of each other, so a matrix product
    decides all but those that near a half or zero, and these are added up in order."""
    longest = [np.sqrt((x * x).sum(axis=axis).max(initial=0.0)) for x, axis in ((q, 1), (columns, 0))]
    reach = 4 * (len(columns) + 4) * 2.0**-53 * 10.0**digits * longest[0] * longest[1] + 1e-300
    if not reach < 0.1:  # not finite, too
        return _whole(_in_order(q, columns), digits)
    scaled = (q @ columns) * 10.0**digits
    out = np.rint(scaled)
    near = (np.abs(scaled - out) >= 0.5 - reach) | (np.abs(scaled) <= reach)
    i, j = np.nonzero(near)
    if len(i) * 16 > near.size:
        return _whole(_in_order(q, columns), digits)
    if len(i):
        s = q[i, 0] * columns[0, j]
        for d in range(1, len(columns)):
            s += q[i, d] * columns[d, j]
        out[i, j] = _whole(s, digits)
    return out


def _pair_keys(q: np.ndarray, parts: list[np.ndarray], digits: int) -> tuple[np.ndarray, int, int] | None:
    """A key for each pair of ``q`` and the rows of ``parts``: its whole score, -0.0 as -1 and what is below one less, over the
    places of both sides; the bits of the gallery's place and of both. None where a score is no such number."""
    rows = sum(len(m) for m in parts)
    low = max(rows - 1, 0).bit_length()
    bits = low + max(len(q) - 1, 0).bit_length()
    keys, at = np.empty((len(q), rows), np.int64), 0
    for m in parts:
        columns = np.ascontiguousarray(m.T)
        place = np.arange(at, at + len(m))
        for lo in range(0, len(q), TILE):
            w = _whole_products(q[lo : lo + TILE], columns, digits)
            if not (np.abs(w) < 2.0 ** min(53, 62 - bits)).all():
                return None
            codes = w.astype(np.int64) - np.signbit(w)
            keys[lo : lo + TILE, at : at + len(m)] = (codes << bits) | (np.arange(lo, lo + len(w))[:, None] << low) | place
        at += len(m)
    return keys.ravel(), low, bits


def _repeats(keys: np.ndarray, bits: int) -> bool:
    """Whether the scores repeat so often that rows in their order are the smaller ones."""
    first, last = (int(x) >> bits for x in (keys.min(), keys.max())) if len(keys) else (0, 0)
    if last - first >= len(keys):
        return False
    seen = np.zeros(last - first + 1, bool)
    for lo in range(0, len(keys), BATCH_ROWS):
        seen[(keys[lo : lo + BATCH_ROWS] >> bits) - first] = True
    return REPEATS * int(seen.sum()) <= len(keys)


def _stretches(slices: list[tuple]) -> Iterator[list[tuple]]:
    """Slices by runs of at most SORTED_ROWS rows, or one slice."""
    run, rows = [], 0
    for x in slices:
        if run and rows + len(x[0]) > SORTED_ROWS:
            yield run
            run, rows = [], 0
        run.append(x)
        rows += len(x[0])
    if run:
        yield run


def score(queries: DataFrame, gallery: DataFrame, digits: int | None = None) -> DataFrame:
    """query_id, image_id, score of every pair, rounded where ``digits`` are given: as many rows as pairs, so the gallery's
    partitions are the tasks, however small they are.

    Rounded scores of a block leave in their order where they repeat: a column of equal neighbours takes a small part of
    the room in a written table that scores in the order of the ids take, which no encoding shortens."""
    names = ["query_id", "image_id", "score"]

    def plain(ids: np.ndarray, q: np.ndarray, slices: list[tuple]) -> Iterator[pa.RecordBatch]:
        for own, m in slices:
            columns = np.ascontiguousarray(m.T)
            for lo in range(0, len(ids), TILE):  # small batches for the JVM
                s = _in_order(q[lo : lo + TILE], columns).ravel()
                part = ids[lo : lo + TILE]
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(part, len(own))), pa.array(np.tile(own, len(part))), pa.array(s if digits is None else _rounded(s, digits))], names=names)

    def kernel(block: pa.Table, slices: list[tuple]) -> Iterator[pa.RecordBatch]:
        ids, q = block["query_id"].to_numpy(), _matrix(block["vec"])
        if digits is None:
            yield from plain(ids, q, slices)
            return
        for run in _stretches(slices):
            found = _pair_keys(q, [m for _, m in run], digits)
            if found is None:
                yield from plain(ids, q, run)
                continue
            keys, low, bits = found
            if _repeats(keys, bits):
                keys.sort()
            own = np.concatenate([x for x, _ in run])
            for lo in range(0, len(keys), BATCH_ROWS):
                part = keys[lo : lo + BATCH_ROWS]
                code, place = part >> bits, part & ((1 << bits) - 1)
                s = np.copysign((code ^ (code >> 63)).astype(np.float64), code) / 10.0**digits
                yield pa.RecordBatch.from_arrays([pa.array(ids[place >> low]), pa.array(own[place & ((1 << low) - 1)]), pa.array(s)], names=names)
            del keys, found

    return _by_blocks(queries, gallery, kernel, "query_id long, image_id long, score double", ["query_id", "vec"])


def _merged(best: tuple[np.ndarray, np.ndarray], own: np.ndarray, scores: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The k first of a query's ids and scores and new ones."""
    found, scores = np.concatenate([best[0], own]), np.concatenate([best[1], scores])
    first = np.lexsort((found, -scores))[:k]
    return found[first], scores[first]


def _found(ids: np.ndarray, best: list[tuple[np.ndarray, np.ndarray]]) -> Iterator[pa.RecordBatch]:
    sizes = [len(b[0]) for b in best]
    if sum(sizes):
        yield pa.RecordBatch.from_arrays([pa.array(np.repeat(ids, sizes)), pa.array(np.concatenate([b[0] for b in best])), pa.array(np.concatenate([b[1] for b in best]))], names=["query_id", "image_id", "score"])


def topk(queries: DataFrame, gallery: DataFrame, k: int = 10, in_order: bool = False) -> DataFrame:
    """query_id, rank, image_id, score: exact, ties to the smaller id. ``in_order`` adds components up one by one, so that
    equal vectors have equal scores to the last bit."""

    def kernel(block: pa.Table, slices: list[tuple]) -> Iterator[pa.RecordBatch]:
        ids, q = block["query_id"].to_numpy(), _matrix(block["vec"])
        best: list[tuple[np.ndarray, np.ndarray]] = [(np.zeros(0, np.int64), np.zeros(0))] * len(ids)
        floor = np.full(len(ids), -np.inf)
        for own, m in slices:
            s = _in_order(q, np.ascontiguousarray(m.T)) if in_order else q @ m.T
            near = s >= floor[:, None]  # what is tied with the k-th stays until the order by id decides
            for i in np.flatnonzero(near.any(axis=1)):
                at = np.flatnonzero(near[i])
                best[i] = _merged(best[i], own[at], s[i, at], k)
                if len(best[i][0]) == k:
                    floor[i] = best[i][1][-1]
        yield from _found(ids, best)

    return _first_k(_by_blocks(queries, gallery, kernel, "query_id long, image_id long, score double", ["query_id", "vec"]), k)


def _best_alike(queries: DataFrame, gallery: DataFrame, same: str) -> DataFrame:
    """query_id, s, true_id: the best image that has the query's value of ``same``, other than the query's own."""

    def kernel(block: pa.Table, slices: list[tuple]) -> Iterator[pa.RecordBatch]:
        ids, q, kind = block["query_id"].to_numpy(), _matrix(block["vec"]), block["same"].to_numpy()
        top, at = np.full(len(ids), -np.inf), np.zeros(len(ids), np.int64)
        for own, m, kinds in slices:
            s = np.where((kind[:, None] == kinds[None, :]) & (ids[:, None] != own[None, :]), q @ m.T, -np.inf)
            j = s.argmax(axis=1)
            v = s[np.arange(len(ids)), j]
            better = v > top
            top[better], at[better] = v[better], own[j[better]]
        live = top > -np.inf
        if live.any():
            yield pa.RecordBatch.from_arrays([pa.array(ids[live]), pa.array(top[live]), pa.array(at[live])], names=["query_id", "s", "true_id"])

    q, g = queries.withColumn("same", F.col(same)).where("same IS NOT NULL"), gallery.withColumn("same", F.col(same)).where("same IS NOT NULL")
    found = _by_blocks(q, g, kernel, "query_id long, s double, true_id long", ["query_id", "vec", "same"], ["same"])
    best = found.groupBy("query_id").agg(F.max(F.struct("s", "true_id")).alias("m"))
    return best.select("query_id", "m.s", "m.true_id")


def _counted(queries: DataFrame, gallery: DataFrame, ties: str, qrels: DataFrame | None, digits: int | None, same: str | None) -> DataFrame:
    """query_id, more, seen: better images and images compared, a row for each query and stretch of the gallery."""
    if same is not None:
        best = _best_alike(queries, gallery, same)
    else:
        pairs = queries.select("query_id", F.col("true_id").alias("image_id")) if qrels is None else qrels.select("query_id", "image_id")
        truth = pairs.join(usable(queries).select("query_id", F.col("vec").alias("q")), "query_id").join(usable(gallery).select("image_id", F.col("vec").alias("g")), "image_id")
        truth = truth.select("query_id", "image_id", dot("q", "g").alias("s"))
        best = truth.groupBy("query_id").agg(F.max(F.struct("s", (-F.col("image_id")).alias("i"))).alias("m"))
        best = best.select("query_id", F.col("m.s").alias("s"), (-F.col("m.i")).alias("true_id"))
    q = queries.select("query_id", "vec").join(best, "query_id")

    def kernel(block: pa.Table, slices: list[tuple]) -> Iterator[pa.RecordBatch]:
        ids, vec, s0, true_id = block["query_id"].to_numpy(), _matrix(block["vec"]), block["s"].to_numpy(), block["true_id"].to_numpy()
        s0 = s0 if digits is None else np.round(s0, digits)
        more, seen = np.zeros(len(ids), np.int64), 0
        for own, m in slices:
            s = vec @ m.T
            s = s if digits is None else np.round(s, digits)
            hit = s > s0[:, None]
            if ties == "pessimistic":
                hit |= s == s0[:, None]
            elif ties == "by_id":
                hit |= (s == s0[:, None]) & (own[None, :] < true_id[:, None])
            more += (hit & (own[None, :] != true_id[:, None])).sum(axis=1)
            seen += len(own)
        yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(more), pa.array(np.full(len(ids), seen))], names=["query_id", "more", "seen"])

    return _by_blocks(q, gallery, kernel, "query_id long, more long, seen long", ["query_id", "vec", "s", "true_id"])


def true_rank(queries: DataFrame, gallery: DataFrame, ties: str = "optimistic", qrels: DataFrame | None = None, digits: int | None = None, same: str | None = None) -> DataFrame:
    """query_id, rank of the right image by counting better ones, without any sort.

    The right image is true_id, the best of ``qrels`` (query_id, image_id), or the best other one with the query's value of the
    column ``same``, which both sides then have: found by a pass of the same kernel, not by a join of all that are alike.
    ``digits`` rounds scores first. Ties count for ('optimistic'), against ('pessimistic') or by id ('by_id')."""
    return _counted(queries, gallery, ties, qrels, digits, same).groupBy("query_id").agg((F.sum("more") + 1).alias("rank"))


def recall(ranks: DataFrame, ks=KS, by: list[str] = []) -> DataFrame:
    """k, recall in percent over queries (for each group of ``by``)."""
    agg = ranks.groupBy(*by).agg(*[(100 * F.avg((F.col("rank") <= k).cast("double"))).alias(f"r{k}") for k in ks])
    return agg.select(*by, F.inline(F.array(*[F.struct(F.lit(k).alias("k"), F.round(f"r{k}", 6).alias("recall")) for k in ks])))


def rank_summary(ranks: DataFrame, by: list[str] = []) -> DataFrame:
    return ranks.groupBy(*by).agg(F.round(F.percentile("rank", F.lit(0.5)), 6).alias("median_rank"), F.round(F.avg(1 / F.col("rank")), 6).alias("mrr"), F.count(F.lit(1)).alias("queries"))


def interval(hits: Column, n: Column, z: float = 1.96) -> tuple[Column, Column]:
    """Wilson's interval of a share, as percentages."""
    p = F.try_divide(hits.cast("double"), n.cast("double"))
    mid, width, under = p + z * z / (2 * n), z * F.sqrt(p * (1 - p) / n + z * z / (4 * n * n)), 1 + z * z / n
    return 100 * (mid - width) / under, 100 * (mid + width) / under


def widened(wide: DataFrame, keys: list[str]) -> DataFrame:
    """Recall in columns r1, r5, r10."""
    return wide.groupBy(*keys).pivot("k", list(KS)).agg(F.first("recall")).select(*keys, *[F.col(str(k)).alias(f"r{k}") for k in KS])


def gaps(grid: DataFrame, base: str = "W") -> DataFrame:
    """Points and relative drop between a model's recall on ``base`` and on its other corpora.

    Models are compared with themselves where they were not trained on a corpus (zero-shot), otherwise in their own domain
    ('in_domain': trained on base against trained on the other) and transferred ('transferred': trained on the other)."""
    at, on = grid.where(F.col("eval_corpus") == base), grid.where(F.col("eval_corpus") != base)
    a = at.select(F.col("model").alias("m"), F.col("train_corpus").alias("ta"), F.col("k").alias("kk"), F.col("recall").alias("base_recall"))
    j = on.join(a, (F.col("model") == F.col("m")) & (F.col("k") == F.col("kk")) & (F.col("ta").isin("-", base) | (F.col("ta") == F.col("eval_corpus"))))
    kind = F.when(F.col("ta") == "-", "zero_shot").when(F.col("ta") == base, "in_domain").otherwise("transferred")
    points = F.col("base_recall") - F.col("recall")
    return j.select("model", "eval_corpus", "k", kind.alias("kind"), F.round(points, 6).alias("points"), F.round(100 * F.try_divide(points, F.col("recall")), 6).alias("relative_pct"))


def cost(queries: DataFrame, gallery: DataFrame, dims: int) -> DataFrame:
    """pairs scored, multiply-adds, bytes broadcast for the blocked path."""
    q, g = queries.agg(F.count(F.lit(1)).alias("queries")), gallery.agg(F.count(F.lit(1)).alias("gallery"))
    both = q.crossJoin(g)  # one row by one row
    return both.select("queries", "gallery", (F.col("queries") * F.col("gallery")).alias("pairs_scored"), (F.col("queries") * F.col("gallery") * dims).alias("multiply_adds"), (F.col("queries") * dims * 8).alias("bytes_broadcast"))


def work(queries: DataFrame, gallery: DataFrame, dims: int) -> DataFrame:
    """What ranking really did, counted by the tasks that did it: pairs scored, multiply-adds, rows that left the tasks for
    the shuffle and rows after it."""
    counted = _counted(queries, gallery, "optimistic", None, None, None)
    done = counted.groupBy("query_id").agg(F.sum("seen").alias("seen"), F.count(F.lit(1)).alias("rows"))
    return done.agg(F.sum("seen").alias("pairs_scored"), (F.sum("seen") * dims).alias("multiply_adds"), F.sum("rows").alias("rows_emitted"), F.count(F.lit(1)).alias("rows_ranked"))


# approximate search


def _planes(dims: int, tables: int, bits: int, seed: int) -> np.ndarray:
    return np.random.default_rng(seed).standard_normal((tables, bits, dims))


def _probed(m: np.ndarray, bits: int, probes: int) -> np.ndarray:
    """Codes of the ``probes`` buckets that a row's margins (rows, tables, bits) come nearest to, its own first."""
    flipped = ((np.arange(1 << bits)[:, None] >> np.arange(bits)) & 1).astype(np.float64)
    own = ((m > 0) * (1 << np.arange(bits))).sum(axis=2)
    order = np.argsort(m * m @ flipped.T, axis=2, kind="stable")[:, :, :probes]
    return own[:, :, None] ^ order


def _bucketed_topk(queries: DataFrame, gallery: DataFrame, k: int, index: Callable, probed: Callable) -> DataFrame:
    """The k best of the images that lie in the buckets a query looks into, over one scan of the gallery.

    ``index(matrix)`` has a row of bits for each bucket, a bit for each of the matrix's rows; ``probed(matrix)`` the numbers of
    each query's buckets. A query's rows of bits are joined, so an image is scored once, and a bucket of any size is no
    key of a shuffle: each task indexes the images it holds."""

    def kernel(block: pa.Table, slices: list[tuple]) -> Iterator[pa.RecordBatch]:
        ids, q = block["query_id"].to_numpy(), _matrix(block["vec"])
        best: list[tuple[np.ndarray, np.ndarray]] = [(np.zeros(0, np.int64), np.zeros(0))] * len(ids)
        wanted = probed(q)
        for own, m in slices:
            bits, columns = index(m), np.ascontiguousarray(m.T)
            for i in range(len(ids)):
                at = np.flatnonzero(np.unpackbits(np.bitwise_or.reduce(bits[wanted[i]], axis=0), count=len(own)))
                if len(at):
                    best[i] = _merged(best[i], own[at], _in_order(q[i : i + 1], columns[:, at])[0], k)
        yield from _found(ids, best)

    return _first_k(_by_blocks(queries, gallery, kernel, "query_id long, image_id long, score double", ["query_id", "vec"]), k)


def _bits(codes: np.ndarray, buckets: int) -> np.ndarray:
    """Rows of bits, one for each bucket, from the bucket numbers (rows, tables) of a matrix's rows."""
    rows = np.zeros((buckets, len(codes)), bool)
    for t in range(codes.shape[1]):
        rows[codes[:, t], np.arange(len(codes))] = True
    return np.packbits(rows, axis=1)


def lsh_topk(queries: DataFrame, gallery: DataFrame, k: int = 10, tables: int = 12, bits: int = 6, seed: int = 1, probes: int = 6) -> DataFrame:
    """Sign hashes of random hyperplanes: a query looks into the ``probes`` likeliest buckets of each table, and what lies
    there is scored exactly."""

    def keys(m: np.ndarray, probes: int) -> np.ndarray:
        codes = _probed(np.einsum("tbd,nd->ntb", _planes(m.shape[1], tables, bits, seed), m), bits, probes)
        return (codes + (np.arange(tables) << bits)[:, None]).reshape(len(m), -1)

    return _bucketed_topk(queries, gallery, k, lambda m: _bits(keys(m, 1), tables << bits), lambda m: keys(m, probes))


def ivf_topk(queries: DataFrame, gallery: DataFrame, k: int = 10, clusters: int = 16, nprobe: int = 12, seed: int = 1) -> DataFrame:
    """Coarse clusters by k-means over the whole gallery; a query probes its nearest ``nprobe`` ones."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    rows = usable(gallery).select(array_to_vector(F.col("vec").cast("array<double>")).alias("f"))
    centers = np.array(KMeans(k=clusters, seed=seed, featuresCol="f").fit(rows).clusterCenters())  # at most ``clusters`` rows

    def nearest(m: np.ndarray, n: int) -> np.ndarray:
        far = np.stack([((m - c) ** 2).sum(axis=1) for c in centers], axis=1)
        return np.argsort(far, axis=1, kind="stable")[:, :n]

    return _bucketed_topk(queries, gallery, k, lambda m: _bits(nearest(m, 1), len(centers)), lambda m: nearest(m, nprobe))


def _first_k(found: DataFrame, k: int) -> DataFrame:
    w = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "image_id")
    return found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "image_id", "score")


def overlap(found: DataFrame, exact: DataFrame) -> DataFrame:
    """Share of the exact top-k that an approximate search has found."""
    hit = exact.select("query_id", "image_id").join(found.select("query_id", "image_id", F.lit(1).alias("hit")), ["query_id", "image_id"], "left")
    return hit.agg(F.avg(F.coalesce("hit", F.lit(0)).cast("double")).alias("recall_vs_exact"), F.count(F.lit(1)).alias("exact_rows"))


def bow_topk(queries: DataFrame, docs: DataFrame, k: int = 1) -> DataFrame:
    """Lexical floor: TF-IDF inner products of (query_id, toks) with (doc_id, toks), over an inverted index.

    Document frequencies come from all documents. A query's terms are few, so a document's postings are cut to
    terms that some query has before they are counted."""
    terms = lambda df, i: df.select(i, F.explode(F.transform("toks", F.lower)).alias("t")).groupBy(i, "t").agg(F.count(F.lit(1)).alias("tf"))
    q, d = terms(queries, "query_id").withColumnRenamed("tf", "qtf"), docs.select("doc_id", F.explode(F.transform("toks", F.lower)).alias("t"))
    n = docs.agg(F.count(F.lit(1)).alias("n"))  # one row
    asked = durable(q, "asked")
    # postings of the queries' terms only, counted once and used twice
    d = d.join(asked.select("t").distinct(), "t", "left_semi").groupBy("doc_id", "t").agg(F.count(F.lit(1)).alias("tf"))
    d = durable(d, "postings")
    idf = d.groupBy("t").agg(F.count(F.lit(1)).alias("df")).crossJoin(F.broadcast(n)).select("t", F.log((F.col("n") + 1) / (F.col("df") + 1)).alias("idf"))
    s = asked.join(idf, "t").join(d, "t").groupBy("query_id", "doc_id").agg(F.round(F.sum(F.col("qtf") * F.col("tf") * F.col("idf") * F.col("idf")), 4).alias("score"))
    w = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "doc_id")
    return s.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "doc_id", "score")
