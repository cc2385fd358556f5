"""Per-image feature archives as a Spark data source: ``spark.read.format("feature_archive").load(folder)``.

An archive is a NumPy .npz file of one image's boxes and vectors. A writing task has a folder of its own; on commit a
manifest names the folders of the tasks that won, and only those are read, so nothing is renamed and a lost or
repeated attempt leaves nothing to be read. Rows that repeat an image are archives each. Files that lie in the folder
itself, written by others, are read too, in groups."""

from __future__ import annotations

import io
import os
import uuid
from collections.abc import Iterator

import numpy as np
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, InputPartition, WriterCommitMessage

SCHEMA = "image_id long, boxes array<array<double>>, feats array<array<double>>"
FILES_PER_PARTITION = 256
MANIFEST = "_written-"


class Files(InputPartition):
    """Files by name, or all archives of a task's folder."""

    def __init__(self, paths: list[str], folder: str | None = None):
        self.paths, self.folder = paths, folder


class Written(WriterCommitMessage):
    def __init__(self, folder: str | None):
        self.folder = folder


def _store(path: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(path if "://" in path else "file://" + os.path.abspath(path))


def _archives(store, folder: str) -> list[str]:
    from pyarrow import fs

    return sorted(f.path for f in store.get_file_info(fs.FileSelector(folder)) if f.path.endswith(".npz"))


class ArchiveReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[Files]:
        from pyarrow import fs

        store, root = _store(self.path)
        parts = []
        for f in store.get_file_info(fs.FileSelector(root)):
            if os.path.basename(f.path).startswith(MANIFEST):
                with store.open_input_stream(f.path) as m:
                    parts += [Files([], f"{root}/{name}") for name in m.read().decode().split()]
        names = _archives(store, root)
        parts += [Files(names[i : i + FILES_PER_PARTITION]) for i in range(0, len(names), FILES_PER_PARTITION)]
        return parts or [Files([])]

    def read(self, partition: Files) -> Iterator[tuple]:
        store, _ = _store(self.path)
        for name in _archives(store, partition.folder) if partition.folder else partition.paths:
            with store.open_input_stream(name) as f, np.load(io.BytesIO(f.read())) as z:
                yield int(z["image_id"]), z["boxes"].tolist(), z["feats"].tolist()


class ArchiveWriter(DataSourceWriter):
    def __init__(self, path: str):
        self.path = path

    def write(self, rows: Iterator) -> Written:
        store, root = _store(self.path)
        folder = uuid.uuid4().hex
        n = 0
        for r in rows:
            if not n:
                store.create_dir(f"{root}/{folder}", recursive=True)
            data = io.BytesIO()
            np.savez(data, image_id=r.image_id, boxes=np.array(r.boxes, dtype=np.float64), feats=np.array(r.feats, dtype=np.float64))
            with store.open_output_stream(f"{root}/{folder}/{r.image_id}-{n}.npz") as f:
                f.write(data.getvalue())
            n += 1
        return Written(folder if n else None)

    def commit(self, messages: list[Written | None]) -> None:
        store, root = _store(self.path)
        store.create_dir(root, recursive=True)
        with store.open_output_stream(f"{root}/{MANIFEST}{uuid.uuid4().hex}") as f:
            f.write("\n".join(m.folder for m in messages if m and m.folder).encode())

    def abort(self, messages: list[Written | None]) -> None:
        store, root = _store(self.path)
        for m in messages:
            if m and m.folder:
                store.delete_dir(f"{root}/{m.folder}")


class FeatureArchive(DataSource):
    @classmethod
    def name(cls) -> str:
        return "feature_archive"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> ArchiveReader:
        return ArchiveReader(self.options["path"])

    def writer(self, schema, overwrite: bool) -> ArchiveWriter:
        return ArchiveWriter(self.options["path"])
