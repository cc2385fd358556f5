"""What the operators share: durable tables, safe column choice, Arrow rows."""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairlab.session import discard, durable, fresh_path, ship_package, shared_root  # noqa: F401

_CACHES: dict[str, Callable[[], None]] = {}
_OWNER = [""]


def cached(name: str, clear: Callable[[], None]) -> None:
    """Names an operator's cache in this Python worker, and how to empty it."""
    _CACHES[name] = clear


def begin(name: str) -> None:
    """An operator's task begins in this worker, which lives on between tasks: what other operators cached goes."""
    if _OWNER[0] != name:
        for other, clear in _CACHES.items():
            if other != name:
                clear()
        _OWNER[0] = name
        trim()


def trim() -> None:
    """Gives memory that nothing uses back to the machine."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def partitions(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship_package(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def id_text(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Only the two columns that matter, null texts as empty ones; whatever else the
    table carries, clashing names included, is dropped before any join."""
    return docs.select(
        F.col(id_col).cast("long").alias("doc_id"),
        F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"),
    )


def batch(schema: pa.Schema, columns: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(columns, schema)], schema=schema)
