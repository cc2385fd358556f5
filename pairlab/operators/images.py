"""Image stage: fetch, validate, normalise.

Geometry is integer Column arithmetic. Pixels are touched in one narrow ``mapInArrow``, a few images at a time, and never enter
a shuffle: what joins is the media id."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pairlab.operators import formats, png
from pairlab.session import ship_package

LIMIT = 640
MAX_DPI = 72
IMAGES_AT_ONCE = 64
SUFFIX = r"([^/]+)\.[^./]+$"


def files(spark: SparkSession, folder: str, glob: str = "*") -> DataFrame:
    """media_id (file name without suffix) and bytes of a file tree."""
    found = spark.read.format("binaryFile").option("pathGlobFilter", glob).option("recursiveFileLookup", True).load(folder)
    return found.select(F.regexp_extract("path", SUFFIX, 1).alias("media_id"), F.col("content").alias("bytes"))


class Missing(Exception):
    """A fetcher's word that there is no such image; anything else it raises is tried again."""


class FileFetcher:
    """The offline fetcher: an image's place under a folder of any file system that Arrow reaches."""

    def __init__(self, folder: str):
        self.folder = folder.rstrip("/")

    def __call__(self, place: str) -> bytes:
        from pyarrow import fs

        store, at = fs.FileSystem.from_uri(f"{self.folder}/{place}")
        try:
            with store.open_input_stream(at, compression=None) as f:
                return f.read()
        except FileNotFoundError as e:
            raise Missing(place) from e


FETCHED = pa.schema([("media_id", pa.string()), ("bytes", pa.binary()), ("reason", pa.string())])


def fetch(df: DataFrame, fetcher: Callable[[str], bytes], per_host_limit: int = 2, attempts: int = 3, pause: float = 0.5) -> DataFrame:
    """(media_id, host, place) to media_id, bytes, reason: 'missing' if the fetcher says so, 'failed' after ``attempts``.

    A host's images are dealt to ``per_host_limit`` runs, each fetched one after the other by one task, so no host
    sees more requests at once, however many tasks there are; that bound is the point, so a host's runs aren't split further."""
    spark = df.sparkSession
    ship_package(spark)
    n = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))

    def one(media: str, place: str | None) -> tuple:
        if place is None:
            return media, None, "missing"
        for k in range(attempts):
            try:
                return media, fetcher(place), None
            except Missing:
                return media, None, "missing"
            except Exception:  # the network's, whatever it is
                time.sleep(pause * 2**k if k + 1 < attempts else 0)
        return media, None, "failed"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, IMAGES_AT_ONCE):
                part = b.slice(lo, IMAGES_AT_ONCE)
                rows = [one(m, p) for m, p in zip(part.column(0).to_pylist(), part.column(1).to_pylist())]
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), FETCHED)], schema=FETCHED)

    dealt = df.withColumn("slot", F.pmod(F.xxhash64("media_id"), F.lit(per_host_limit)))
    dealt = dealt.select(F.col("media_id").cast("string"), "place", "host", "slot").repartition(n, "host", "slot").sortWithinPartitions("host", "slot")
    return dealt.select("media_id", "place").mapInArrow(run, "media_id string, bytes binary, reason string")


def load(spark: SparkSession, folder: str, glob: str = "*") -> DataFrame:
    """media_id, height, width, channels, pixels of a tree of image files, decoded in the JVM, which reads JPEG, PNG, GIF
    and BMP; pixels are null where it can't. Density isn't known here."""
    found = spark.read.format("image").option("dropInvalid", False).option("pathGlobFilter", glob).option("recursiveFileLookup", True).load(folder).select("image.*")
    ok = F.col("height") > 0
    keep = lambda c: F.when(ok, F.col(c))
    return found.select(F.regexp_extract("origin", SUFFIX, 1).alias("media_id"), keep("height").alias("height"), keep("width").alias("width"), keep("nChannels").alias("channels"), keep("data").alias("pixels"))


def fit(width: Column, height: Column, limit: int = LIMIT) -> tuple[Column, Column]:
    """Largest size of the same shape within ``limit``, never larger than before, at least one pixel."""
    wide = width >= height
    longest = F.greatest(width, height)
    short = F.greatest(F.expr("1"), F.floor(F.least(width, height) * limit / longest).cast("int"))
    w = F.when(longest <= limit, width).when(wide, limit).otherwise(short)
    h = F.when(longest <= limit, height).when(wide, short).otherwise(limit)
    return w.cast("int"), h.cast("int")


def fit_size(w: int, h: int, limit: int = LIMIT) -> tuple[int, int]:
    longest = max(w, h)
    return (w, h) if longest <= limit else (max(1, w * limit // longest), max(1, h * limit // longest))


def cap_density(dpi: Column, limit: int = MAX_DPI) -> Column:
    """At most ``limit``; a lower or unknown density stays."""
    return F.when(dpi.isNull(), None).otherwise(F.least(dpi, F.lit(limit)))


def _big(data: Column, at: int, n: int = 4) -> Column:
    return F.conv(F.hex(F.substring(data, at, n)), 16, 10).cast("long")


def _little(data: Column, at: int, n: int) -> Column:
    return F.conv(F.concat(*[F.hex(F.substring(data, at + k, 1)) for k in range(n - 1, -1, -1)]), 16, 10).cast("long")


def sniff(data: Column) -> Column:
    """The format that the first bytes tell, in the JVM."""
    head = F.hex(F.substring(data, 1, 8))
    out = F.lit(None).cast("string")
    for name, magic in formats.MAGIC.items():
        out = F.when(head.startswith(magic.hex().upper()), name).otherwise(out)
    return out


def validate(df: DataFrame, min_side: int = 1, data: str = "bytes") -> DataFrame:
    """Adds width, height and reason (null where the image is usable), from header bytes only, in the JVM: of PNG, GIF
    and BMP, whose sizes have a fixed place; other known formats are left to their decoder, with null sizes."""
    b, kind = F.col(data), sniff(F.col(data))
    whole = F.when(kind == "png", (F.octet_length(b) >= 33) & (F.hex(F.substring(b, 13, 4)) == b"IHDR".hex().upper()))
    whole = whole.when(kind == "gif", F.octet_length(b) >= 14).when(kind == "bmp", F.octet_length(b) >= 54).otherwise(kind.isNotNull())
    ok = F.coalesce(whole, F.lit(False))
    sizes = {}
    for c, at in (("width", {"png": 17, "gif": 7, "bmp": 19}), ("height", {"png": 21, "gif": 9, "bmp": 23})):
        sizes[c] = F.when(ok & (kind == "png"), _big(b, at["png"])).when(ok & (kind == "gif"), _little(b, at["gif"], 2)).when(ok & (kind == "bmp"), _little(b, at["bmp"], 4))
    df = df.withColumns(sizes)
    small = F.least("width", "height") < min_side
    return df.withColumn("reason", F.when(b.isNull(), "missing").when(~ok, "format").when(small, "too_small"))


def to_rgb(px: np.ndarray) -> np.ndarray:
    return np.repeat(px[:, :, None], 3, axis=2) if px.ndim == 2 else px


def cubic(x: np.ndarray, a: float = -0.5) -> np.ndarray:
    x = np.abs(x)
    return np.where(x <= 1, (a + 2) * x**3 - (a + 3) * x**2 + 1, np.where(x < 2, a * x**3 - 5 * a * x**2 + 8 * a * x - 4 * a, 0.0))


def weights(before: int, after: int) -> np.ndarray:
    """(after, before) matrix of the cubic kernel, stretched when it shrinks an axis, rows of sum 1."""
    scale = before / after
    stretch = max(scale, 1.0)
    centre = (np.arange(after) + 0.5) * scale - 0.5
    w = cubic((np.arange(before)[None, :] - centre[:, None]) / stretch)
    return w / w.sum(axis=1, keepdims=True)


def resize_bicubic(px: np.ndarray, w: int, h: int) -> np.ndarray:
    """Separable bicubic resampling, one axis after the other."""
    if px.shape[:2] == (h, w):
        return px
    out = np.tensordot(weights(px.shape[0], h), px.astype(np.float64), axes=(1, 0))
    out = np.moveaxis(np.tensordot(weights(px.shape[1], w), out, axes=(1, 1)), 0, 1)
    return np.clip(np.rint(out), 0, 255).astype(np.uint8)


NORMAL = pa.schema([("media_id", pa.string()), ("width", pa.int32()), ("height", pa.int32()), ("dpi", pa.int32()), ("png", pa.binary()), ("reason", pa.string()), ("format", pa.string())])
NORMAL_DDL = "media_id string, width int, height int, dpi int, png binary, reason string, format string"


def _normal(media: str, px: np.ndarray, dpi: int | None, kind: str | None, min_side: int, limit: int, max_dpi: int) -> tuple:
    if min(px.shape[:2]) < min_side:
        return media, px.shape[1], px.shape[0], dpi, None, "too_small", kind
    w, h = fit_size(px.shape[1], px.shape[0], limit)
    dpi = None if dpi is None else min(dpi, max_dpi)
    return media, w, h, dpi, png.encode(resize_bicubic(to_rgb(px), w, h), dpi), None, kind


def _mapped(df: DataFrame, one: Callable[..., tuple]) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, IMAGES_AT_ONCE):
                part = b.slice(lo, IMAGES_AT_ONCE)
                rows = [one(*(x.as_py() for x in row)) for row in zip(*part.columns)]
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), NORMAL)], schema=NORMAL)

    return df.mapInArrow(run, NORMAL_DDL)


def normalise(df: DataFrame, min_side: int = 1, limit: int = LIMIT, max_dpi: int = MAX_DPI, decoders: dict[str, Callable] | None = None) -> DataFrame:
    """(media_id, bytes) to media_id, width, height, dpi, png, reason, format: usable images as RGB PNG of bounded sides
    and density, the others with why they are not. ``decoders`` adds formats or replaces readers."""
    ship_package(df.sparkSession)
    known = formats.DECODERS | (decoders or {})

    def one(media: str, data: bytes | None) -> tuple:
        if data is None:
            return media, None, None, None, None, "missing", None
        kind = formats.sniff(data)
        try:
            px, dpi = known[kind](data)
        except (KeyError, ValueError):
            return media, None, None, None, None, "format", kind
        return _normal(media, px, dpi, kind, min_side, limit, max_dpi)

    return _mapped(df.select(F.col("media_id").cast("string"), "bytes"), one)


def normalise_decoded(df: DataFrame, min_side: int = 1, limit: int = LIMIT, max_dpi: int = MAX_DPI) -> DataFrame:
    """The same for images that ``load`` has decoded."""
    ship_package(df.sparkSession)

    def one(media: str, h: int | None, w: int | None, channels: int | None, data: bytes | None) -> tuple:
        if data is None or channels not in (1, 3, 4):
            return media, None, None, None, None, "format", None
        px = np.frombuffer(data, np.uint8).reshape(h, w, channels)
        px = px[:, :, 0] if channels == 1 else np.ascontiguousarray(px[:, :, 2::-1])  # the JVM's order is blue, green, red
        return _normal(media, px, None, None, min_side, limit, max_dpi)

    return _mapped(df.select("media_id", "height", "width", "channels", "pixels"), one)


def write(df: DataFrame, folder: str) -> DataFrame:
    """Normalised images as Parquet rows, which any number of tasks writes and commits as one."""
    df.write.parquet(folder)
    return df.sparkSession.read.parquet(folder)


def rasters(vectors: DataFrame, mixed: bool = False) -> DataFrame:
    """(media_id, bytes): synthetic image files, 8x8 grey tiles of 64 floats repeated to several sizes; every
    seventh is damaged and every eleventh a single pixel. PNG files, or with ``mixed`` by turns of four formats."""
    ship_package(vectors.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for i, v in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                tile = np.asarray(v[:64], dtype=np.float64).reshape(8, 8)
                tile = np.rint((tile - tile.min()) / (np.ptp(tile) or 1) * 255).astype(np.uint8)
                px = np.tile(tile, (1 + i % 5, 1 + i % 90)) if i % 11 else tile[:1, :1]
                dpi = (300, 72, 50, None)[i % 4]
                if mixed and i % 4:
                    data = (None, formats.encode_bmp, lambda p, _: formats.encode_pnm(p), lambda p, _: formats.encode_gif(p))[i % 4](px, dpi)
                else:
                    data = png.encode(px if i % 2 else to_rgb(px), dpi)
                out.append((str(i), data[: len(data) // 2] if i % 7 == 0 else data))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*out)], names=["media_id", "bytes"])

    return vectors.select("vec_id", "embedding").mapInArrow(run, "media_id string, bytes binary")


def pixel_sums(df: DataFrame) -> DataFrame:
    """media_id, width, height, pixel_sum of the PNG files of ``normalise``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for media, data in zip(b.column(0).to_pylist(), b.column(1)):
                px, _ = png.decode(data.as_py())
                out.append((media, px.shape[1], px.shape[0], int(px.sum(dtype=np.int64))))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*out)], names=["media_id", "width", "height", "pixel_sum"])

    return df.where("png IS NOT NULL").select("media_id", "png").mapInArrow(run, "media_id string, width long, height long, pixel_sum long")
