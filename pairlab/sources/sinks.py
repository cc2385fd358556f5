"""Release sinks: pair tables by split, images, feature archives."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairlab.functions.lexicon import LICENSE_NOTE
from pairlab.session import ship_package
from pairlab.sources.archive import FeatureArchive


def write_release(df: DataFrame, folder: str, fmt: str = "parquet") -> None:
    """One folder for each split; the licence and the note of changes travel as a column. CSV takes nested columns as JSON."""
    df = df.withColumn("license", F.lit(LICENSE_NOTE))
    if fmt == "csv":
        nested = [f.name for f in df.schema if f.dataType.typeName() in ("array", "map", "struct")]
        df = df.withColumns({c: F.to_json(c) for c in nested})
    writer = df.write.partitionBy("split")
    getattr(writer.option("header", True) if fmt == "csv" else writer, fmt)(folder)


def write_bucketed(df: DataFrame, name: str, key: str, buckets: int = 16) -> None:
    """A table bucketed and sorted on ``key``: later joins on it move nothing."""
    df.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(name)


def write_archives(regions: DataFrame, folder: str) -> None:
    df = regions.select("image_id", F.transform("regions", lambda r: r["box"]).alias("boxes"), F.transform("regions", lambda r: r["feat"]).alias("feats"))
    df.sparkSession.dataSource.register(FeatureArchive)
    df.write.format("feature_archive").mode("append").save(folder)


def _filed(df: DataFrame, folder: str, write: Callable, schema: str, names: list[str]) -> DataFrame:
    """Runs ``write(store, folder of the task, batches)`` and keeps what it yields as the manifest, folder/_manifest: what isn't
    named there was left by a lost or repeated attempt."""
    ship_package(df.sparkSession)
    scheme = folder[: folder.index("://") + 3] if "://" in folder else "file://"
    place = folder if "://" in folder else "file://" + folder

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyarrow import fs

        store, root = fs.FileSystem.from_uri(place)
        own = f"{root}/{uuid.uuid4().hex}"
        store.create_dir(own, recursive=True)
        for rows in write(store, own, batches):
            rows = [(scheme + path, *rest) for path, *rest in rows]
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*rows)], names=names)

    df.mapInArrow(run, schema).write.parquet(f"{place}/_manifest")
    return df.sparkSession.read.schema(schema).parquet(f"{place}/_manifest")


def write_pngs(df: DataFrame, folder: str) -> DataFrame:
    """A single PNG file for each image of ``images.normalise`` that is usable; the manifest: path, media_id, bytes."""

    def write(store, own: str, batches: Iterator[pa.RecordBatch]) -> Iterator[list[tuple]]:
        n = 0
        for b in batches:
            done = []
            for media, data in zip(b.column(0).to_pylist(), b.column(1)):
                # a folder for each thousand files, and names that no repeated media id can share
                path = f"{own}/{n // 1000}/{n % 1000}/{media}.png"
                store.create_dir(path.rpartition("/")[0], recursive=True)
                view = memoryview(data.as_buffer())
                with store.open_output_stream(path) as f:
                    f.write(view)
                done.append((path, media, len(view)))
                n += 1
            yield done

    return _filed(df.where("png IS NOT NULL").select("media_id", "png"), folder, write, "path string, media_id string, bytes long", ["path", "media_id", "bytes"])


TENSOR_ROWS = 65_536


def write_tensor(df: DataFrame, folder: str) -> DataFrame:
    """(row_id, vec) as NumPy matrices of 32-bit floats, at most TENSOR_ROWS rows a file, each with a file of its row ids beside
    it (.ids.npy); the manifest: path, rows, dims."""

    def save(store, path: str, x: np.ndarray) -> str:
        with store.open_output_stream(path) as f:
            np.lib.format.write_array(_Sink(f), np.ascontiguousarray(x))
        return path

    def write(store, own: str, batches: Iterator[pa.RecordBatch]) -> Iterator[list[tuple]]:
        ids, rows, n, number = [], [], 0, 0

        def flush() -> list[tuple]:
            x = np.concatenate(rows)
            at = f"{own}/{number:06d}"
            save(store, f"{at}.ids.npy", np.concatenate(ids))
            return [(save(store, f"{at}.npy", x), len(x), x.shape[1])]

        for b in batches:
            if b.num_rows:
                ids.append(b.column(0).to_numpy())
                rows.append(np.asarray(b.column(1).flatten(), dtype=np.float32).reshape(b.num_rows, -1))
                n += b.num_rows
            if n >= TENSOR_ROWS:
                yield flush()
                ids, rows, n, number = [], [], 0, number + 1
        if n:
            yield flush()

    whole = df.where("vec IS NOT NULL").select("row_id", F.col("vec").cast("array<float>").alias("vec"))
    return _filed(whole, folder, write, "path string, rows long, dims long", ["path", "rows", "dims"])


class _Sink:
    """What NumPy needs of a file to write to it."""

    def __init__(self, stream):
        self.write = stream.write


def read_tensor(manifest: DataFrame) -> DataFrame:
    """(row_id, vec) of the matrices that a manifest names."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import io

        from pyarrow import fs

        def array(place: str) -> np.ndarray:
            store, at = fs.FileSystem.from_uri(place)
            with store.open_input_stream(at, compression=None) as f:
                return np.load(io.BytesIO(f.read()))

        for b in batches:
            for place in b.column(0).to_pylist():
                x, ids = array(place), array(place.removesuffix(".npy") + ".ids.npy")
                for lo in range(0, len(x), 4096):
                    part = x[lo : lo + 4096]
                    offsets = np.arange(0, part.size + 1, part.shape[1], dtype=np.int32)
                    yield pa.RecordBatch.from_arrays([pa.array(ids[lo : lo + 4096]), pa.ListArray.from_arrays(pa.array(offsets), pa.array(part.reshape(-1)))], names=["row_id", "vec"])

    return manifest.select("path").mapInArrow(run, "row_id long, vec array<float>")


def write_embeddings(tensors: dict[tuple[str, str], DataFrame], folder: str) -> DataFrame:
    """The tensors of several encoders and modalities, (encoder, modality) -> (row_id, vec), each in a folder of its own;
    their manifests together, with encoder and modality."""
    out = None
    for (encoder, modality), df in tensors.items():
        part = write_tensor(df, f"{folder}/{encoder}_{modality}").select(F.lit(encoder).alias("encoder"), F.lit(modality).alias("modality"), "*")
        out = part if out is None else out.unionByName(part)
    return out
