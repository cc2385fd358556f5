"""Session helpers that leave the session's settings as given."""

from __future__ import annotations

import os
import re
import tempfile
import uuid
import weakref
import zipfile
from pathlib import Path

import pyarrow as pa
import pyarrow.parquet as pq
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession

_SHIPPED: set[str] = set()
_LOCAL_ROOT: dict[str, str] = {}
_PATHS: dict[int, tuple] = {}


def shared_root(spark: SparkSession) -> str:
    """Folder for intermediate tables: spark.checkpoint.dir of the session, a
    temporary folder only where the session names none and runs on one machine (tests)."""
    sc = spark.sparkContext
    root = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not root and not re.fullmatch(r"local(\[.*\])?", sc.master):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share: a local one would hold a part of each table")
    if not root:
        if "root" not in _LOCAL_ROOT:
            _LOCAL_ROOT["root"] = "file://" + tempfile.mkdtemp(prefix="pairlab-")
        root = _LOCAL_ROOT["root"]
    return root.rstrip("/")


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_root(spark)}/pairlab-{uuid.uuid4().hex}/{name}"


def durable(df: DataFrame, name: str) -> DataFrame:
    """Cuts lineage: writes ``df`` to the shared folder as Parquet and reads it back."""
    spark = df.sparkSession
    path = fresh_path(spark, name)
    df.write.parquet(path)
    back = spark.read.schema(df.schema).parquet(path)
    _PATHS[id(back)] = (weakref.ref(back, lambda _, key=id(back): _PATHS.pop(key, None)), path)
    return back


def discard(*tables: DataFrame) -> None:
    """Deletes tables that ``durable`` wrote and nothing reads any more."""
    for t in tables:
        _, path = _PATHS.pop(id(t), (None, None))
        if path is not None:
            sc = t.sparkSession.sparkContext
            folder = sc._jvm.org.apache.hadoop.fs.Path(path).getParent()
            folder.getFileSystem(sc._jsc.hadoopConfiguration()).delete(folder, True)


def shared_blocks(df: DataFrame, rows: int, name: str) -> list[str]:
    """Writes ``df`` to the shared folder in files of at most ``rows`` rows and returns their places: what tasks read
    a file at a time needs neither the driver nor a broadcast, however many there are."""
    spark, path = df.sparkSession, fresh_path(df.sparkSession, name)
    kept = durable(df, name)  # counted and dealt out from one reading
    n = kept.count()
    if not n:
        return []
    kept.repartition(-(-n // rows)).write.option("maxRecordsPerFile", rows).parquet(path)
    discard(kept)
    return sorted(spark.read.parquet(path).inputFiles())


def read_block(place: str) -> pa.Table:
    """One file of ``shared_blocks``, on an executor."""
    store, at = fs.FileSystem.from_uri(place)
    with store.open_input_file(at) as f:
        return pq.read_table(f)


def ship_package(spark: SparkSession) -> None:
    """Makes this package importable on the executors of a session that is already running."""
    sc = spark.sparkContext
    if sc.applicationId in _SHIPPED:
        return
    root = Path(__file__).resolve().parent
    path = os.path.join(tempfile.mkdtemp(prefix="pairlab-ship-"), "pairlab_package.zip")
    with zipfile.ZipFile(path, "w", zipfile.ZIP_DEFLATED) as z:
        for f in sorted(root.rglob("*.py")):
            z.write(f, f.relative_to(root.parent))
    sc.addPyFile(path)
    _SHIPPED.add(sc.applicationId)
