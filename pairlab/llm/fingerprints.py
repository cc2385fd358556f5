"""Exact-duplicate fingerprints of whole documents.

A text's canonical form is NFKC with case folded and runs of white space squeezed; its
fingerprint is the 128-bit XXH3 of that form in hexadecimal. Documents are grouped by
fingerprint, and inside a group the canonical bytes themselves are compared, as the smallest and
the largest of the bucket, which partial aggregation finds without gathering it anywhere. A
bucket of unlike bytes has all fingerprints, edited texts' too, lengthened by SHA-256 of the bytes; so equal
fingerprints mean equal bytes.

Defined cases: null texts are empty; equal texts have equal fingerprints and likeness 1, unlike canonical forms 0;
a document with no other after it has the first in descending order as its next one (itself, if alone); repeated
doc_ids are ordered by their texts; null doc_ids come last in descending order; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairlab.llm.common import begin, discard, durable, id_text, partitions
from pairlab.session import ship_package

FLAG_BITS = 20


def canonical(text: str) -> bytes:
    if not text.isascii():
        text = unicodedata.normalize("NFKC", unicodedata.normalize("NFKC", text).casefold())
    else:
        text = text.lower()
    return " ".join(text.split()).encode()


def digest(form: bytes, long: bool = False) -> str:
    return xxhash.xxh3_128_hexdigest(form) + (hashlib.sha256(form).hexdigest() if long else "")


SCHEMA = pa.schema(
    [
        ("doc_id", pa.int64()), ("n_chars", pa.int64()), ("edited_sha256", pa.string()), ("fingerprint", pa.string()), ("edited_fingerprint", pa.string()),
        ("near_edited", pa.float64()), ("near_next", pa.float64()), ("edge", pa.int32()), ("part", pa.int32()), ("text", pa.string()),
    ]
)
DDL = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double, edge int, part int, text string"
FIRST, LAST = 1, 2


def edited(text: str, following: str) -> str:
    k = len(text) // 3
    return text[: len(text) - k] + following[:k]


def _pair(text: str, form: bytes, following: str, next_form: bytes, long: bool) -> tuple[str, str, float, float]:
    changed = edited(text, following)
    own = canonical(changed)
    # likeness of exact digests: equal digests, confirmed on the bytes
    return hashlib.sha256(changed.encode()).hexdigest(), digest(own, long), float(own == form), float(next_form == form)


def _walk(batches: Iterator[pa.RecordBatch], long: bool) -> Iterator[pa.RecordBatch]:
    """Rows in descending order of id within one range of ids; the last row, whose next one lies
    in another range, and the first, which is the next one of another, leave with their texts."""
    from pyspark import TaskContext

    begin("fingerprints")
    part = TaskContext.get().partitionId()
    held: tuple | None = None
    first = True

    def emit(rows: list[tuple]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), SCHEMA)], schema=SCHEMA)

    out: list[tuple] = []
    for b in batches:
        for doc_id, text in zip(b.column(0).to_pylist(), b.column(1)):
            text = text.as_py()
            form = canonical(text)
            if held is not None:
                i, t, f = held
                sha, e, ne, nn = _pair(t, f, text, form, long)
                out.append((i, len(t), sha, digest(f, long), e, ne, nn, FIRST if first else 0, part, t if first else None))
                first = False
                if len(out) >= 2000:
                    yield emit(out)
                    out = []
            held = (doc_id, text, form)
    if held is not None:
        i, t, f = held
        out.append((i, len(t), None, digest(f, long), None, None, None, LAST | (FIRST if first else 0), part, t))
        yield emit(out)


def _confirm(docs: DataFrame, rows: DataFrame) -> DataFrame:
    """fingerprint, unlike: the buckets of several documents whose canonical bytes differ.

    Which documents are in such buckets is told by a bitmap of 2**FLAG_BITS fingerprint prefixes, a broadcast
    of one size whatever the corpus; what it lets through for nothing forms buckets of one row and is harmless."""
    many = rows.groupBy("fingerprint").count().where("count > 1")
    prefix = F.conv(F.substring("fingerprint", 1, FLAG_BITS // 4), 16, 10).cast("int").alias("prefix")
    flags = np.zeros(1 << FLAG_BITS, dtype=bool)
    flags[[r[0] for r in many.select(prefix).distinct().collect()]] = True  # at most 2**FLAG_BITS integers
    packed = np.packbits(flags).tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.unpackbits(np.frombuffer(packed, np.uint8))
        for b in batches:
            prints, forms = [], []
            for t in b.column(0):
                form = canonical(t.as_py())
                p = digest(form)
                if table[int(p[: FLAG_BITS // 4], 16)]:
                    prints.append(p)
                    forms.append(form.decode())
                if len(prints) >= 1000:
                    yield pa.RecordBatch.from_arrays([pa.array(prints, pa.string()), pa.array(forms, pa.string())], names=["fingerprint", "form"])
                    prints, forms = [], []
            yield pa.RecordBatch.from_arrays([pa.array(prints, pa.string()), pa.array(forms, pa.string())], names=["fingerprint", "form"])

    forms = docs.select("text").mapInArrow(run, "fingerprint string, form string")
    return forms.groupBy("fingerprint").agg((F.min("form") != F.max("form")).alias("unlike")).where("unlike")


def fingerprint_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: fingerprints of it and of its edited text, and likenesses."""
    ship_package(docs.sparkSession)
    docs = id_text(docs, id_col, text_col)
    rows = durable(_rows(docs, False), "rows")
    if not _confirm(docs, rows).isEmpty():  # a collision of 128 bits: all fingerprints are lengthened by SHA-256 of the bytes
        discard(rows)
        rows = durable(_rows(docs, True), "rows")
    inner = rows.where(f"edge & {LAST} = 0").drop("edge", "part", "text")
    # the ends of the ranges, two rows of each partition: which range follows which is told without their texts
    parts = sorted(r["part"] for r in rows.where(f"edge & {LAST} <> 0").select("part").collect())  # a number for each partition
    after = docs.sparkSession.createDataFrame(list(zip(parts, parts[1:] + parts[:1])), "part int, next int")
    first = rows.where(f"edge & {FIRST} <> 0").select(F.col("part").alias("next"), F.col("text").alias("following"))
    edges = rows.where(f"edge & {LAST} <> 0").join(F.broadcast(after), "part").join(first, "next")
    is_long = F.length("fingerprint") > 32

    def close(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for r in b.to_pylist():
                sha, *x = _pair(r["text"], canonical(r["text"]), r["following"], canonical(r["following"]), r["is_long"])
                out.append((r["doc_id"], r["n_chars"], sha, r["fingerprint"], *x))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out), list(SCHEMA)[:7])], schema=pa.schema(list(SCHEMA)[:7]))

    ends = edges.select("doc_id", "n_chars", "fingerprint", "text", "following", is_long.alias("is_long")).mapInArrow(close, ", ".join(DDL.split(", ")[:7]))
    return inner.unionByName(ends)


def _rows(docs: DataFrame, long: bool) -> DataFrame:
    """The documents in descending order, each with its next one's share, range by range."""
    order = [F.col("doc_id").desc_nulls_last(), F.col("text").desc()]
    ranged = docs.repartitionByRange(partitions(docs.sparkSession), F.col("doc_id").desc_nulls_last()).sortWithinPartitions(*order)
    return ranged.mapInArrow(lambda batches: _walk(batches, long), DDL)


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, fingerprint, class_id (smallest doc_id with the same canonical form), copies."""
    prints = durable(fingerprint_documents(docs, id_col, text_col).select("doc_id", "fingerprint"), "prints")
    classes = durable(prints.groupBy("fingerprint").agg(F.min("doc_id").alias("class_id"), F.count(F.lit(1)).alias("copies")), "classes")
    return prints.join(classes, "fingerprint").select("doc_id", "fingerprint", "class_id", "copies")
