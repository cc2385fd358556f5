"""Line-level deduplication by a deletion-neighbourhood join.

A line (lower-cased words, white space squeezed) goes when an earlier one, in the order of
(doc_id, text digest, line number), is equal to it or within one word edit: a word replaced, added or left out.
Lines under MIN_WORDS words go only when they are equal: one edit there leaves under 0.8 of the words.
"Earlier" means any earlier line of the input, gone or not: of a chain A, B within one edit of A, C within one of B, only A stays.

A document is a doc_id and a text: rows that repeat both are one document, rows of one doc_id with other texts are documents
of their own. Equal lines are one class, known by 128 bits. Near classes meet in two steps. First a sieve that loses none:
two lines within one edit share the first or the last half of their words, so classes without a common half go no
further. The others are numbered in the order of their places and emit their deletion neighbourhood as hashed keys - the line
itself and the line without each word - and join on equal keys: two lines without their i-th word are equal under a replacement,
one line is another without a word under an addition. Per key only the earliest partner is taken, never all pairs; each
such pair is then verified on the words.

Lines and neighbourhoods are made in Python, a bounded number of characters at a time; classes, joins and cuts are DataFrame
operations.

Defined cases: null texts stay null; texts without line breaks are one line; blank lines stay; rows with null doc_id keep their
lines and take none from others; columns beside id and text are kept as they are.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairlab.llm.common import begin, discard, durable, partitions, trim
from pairlab.session import ship_package

MIN_WORDS = 5
WORDS_AT_ONCE = 1 << 15
CHARS_AT_ONCE = 1 << 20
FLAG_BITS = 22
MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)
PLACE = ["owner", "digest", "line_no"]
HALVES = ["k0", "k1", "k2", "k3"]


def words_of(line: str) -> list[str]:
    return line.lower().split()


def within_one_edit(a: list[str], b: list[str]) -> bool:
    if abs(len(a) - len(b)) > 1:
        return False
    if len(a) > len(b):
        a, b = b, a
    i = 0
    while i < len(a) and a[i] == b[i]:
        i += 1
    return a[i + 1 :] == b[i + 1 :] if len(a) == len(b) else a[i:] == b[i + 1 :]


def _texts(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """owner, digest (which tells texts of one doc_id apart), text of the rows that have both."""
    text = F.col(text_col).cast("string")
    rows = docs.where(F.col(id_col).isNotNull() & F.col(text_col).isNotNull())
    return rows.select(F.col(id_col).cast("long").alias("owner"), F.xxhash64(text).alias("digest"), text.alias("text"))


def _halves(words: list[str]) -> list[int]:
    """Keys of the halves that a line shares with any within one edit: the longer of the two has n or n + 1 words."""
    out, n = [], len(words)
    for longer in (n, n + 1):
        h = longer // 2  # at least half of longer - 1
        for side, part in (("first", words[:h]), ("last", words[n - h :])):
            out.append(xxhash.xxh3_64_intdigest(f"{longer} {side} {' '.join(part)}") - 2**63)
    return out


def _slices(b: pa.RecordBatch, column: int, most: int) -> Iterator[pa.RecordBatch]:
    """Slices of about ``most`` bytes of a text column, one row at least."""
    ends = np.cumsum(pc.binary_length(b.column(column)).to_numpy(zero_copy_only=False) + 1)
    lo = 0
    while lo < b.num_rows:
        hi = max(lo + 1, int(np.searchsorted(ends, (ends[lo - 1] if lo else 0) + most, "right")))
        yield b.slice(lo, hi - lo)
        lo = hi


def _lines(texts: DataFrame) -> DataFrame:
    """A row for each line that isn't blank: its place, h and g (128 bits of its form) and its half keys, null under MIN_WORDS words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begin("line_dedup")
        none = [0] * 4
        for b in batches:
            for part in _slices(b, 2, CHARS_AT_ONCE):
                at, no, forms, halves, short = [], [], [], [], []
                for r, text in enumerate(part.column(2).to_pylist()):
                    for n, line in enumerate(text.split("\n")):
                        words = words_of(line)
                        if words:
                            at.append(r)
                            no.append(n)
                            forms.append(xxhash.xxh3_128_digest(" ".join(words)))
                            long = len(words) >= MIN_WORDS
                            halves.append(_halves(words) if long else none)
                            short.append(not long)
                hg = np.frombuffer(b"".join(forms), dtype=">i8").astype(np.int64).reshape(-1, 2)
                k, mask, rows = np.array(halves, dtype=np.int64).reshape(-1, 4), np.array(short, dtype=bool), np.array(at, dtype=np.int64)
                own = [part.column(c).to_numpy()[rows] for c in (0, 1)]
                yield pa.RecordBatch.from_arrays([*map(pa.array, own), pa.array(no, pa.int32()), pa.array(hg[:, 0]), pa.array(hg[:, 1]), *[pa.array(k[:, i], mask=mask) for i in range(4)]], names=[*PLACE, "h", "g", *HALVES])
        trim()

    return texts.mapInArrow(run, "owner long, digest long, line_no int, h long, g long, " + ", ".join(f"{k} long" for k in HALVES))


def _with_words(texts: DataFrame, ranked: DataFrame) -> DataFrame:
    """rank, form of the ranked classes: the words of their places, which a bitmap of 2**FLAG_BITS hash prefixes (of one size
    whatever the corpus) picks out of the texts where they lie; what it lets through for nothing, the join drops."""
    slot = F.shiftrightunsigned("h", 64 - FLAG_BITS)
    bits = ranked.select(F.shiftright(slot, 6).cast("int").alias("w"), F.expr(f"shiftleft(1L, cast(shiftrightunsigned(h, {64 - FLAG_BITS}) & 63 as int))").alias("bit"))
    table = np.zeros(1 << (FLAG_BITS - 6), dtype=np.int64)
    for w, bit in bits.groupBy("w").agg(F.bit_or("bit")).collect():  # at most 2**(FLAG_BITS - 6) rows
        table[w] = bit
    packed = table.tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begin("line_dedup")
        flags = np.unpackbits(np.frombuffer(packed, np.uint8), bitorder="little").tobytes()
        shift = 128 - FLAG_BITS
        for b in batches:
            for part in _slices(b, 2, CHARS_AT_ONCE):
                at, no, forms = [], [], []
                for r, text in enumerate(part.column(2).to_pylist()):
                    for n, line in enumerate(text.split("\n")):
                        words = words_of(line)
                        if len(words) >= MIN_WORDS and flags[xxhash.xxh3_128_intdigest(form := " ".join(words)) >> shift]:
                            at.append(r)
                            no.append(n)
                            forms.append(form)
                own = [part.column(c).to_numpy()[np.array(at, dtype=np.int64)] for c in (0, 1)]
                yield pa.RecordBatch.from_arrays([*map(pa.array, own), pa.array(no, pa.int32()), pa.array(forms, pa.string())], names=[*PLACE, "form"])
        trim()

    flagged = texts.mapInArrow(run, "owner long, digest long, line_no int, form string")
    return ranked.hint("merge").join(flagged, PLACE).select("rank", "form").dropDuplicates(["rank"])


def _sieved(classes: DataFrame) -> DataFrame:
    """rank, place and h of the classes that share a half with another one; ranks are in the order of places."""
    halves = durable(classes.select(*PLACE, "h", F.explode(F.array_distinct(F.array(*HALVES))).alias("k")), "halves")
    shared = durable(halves.groupBy("k").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("k"), "shared")
    found = durable(halves.hint("merge").join(shared, "k", "left_semi").select(*PLACE, "h").distinct(), "found")
    ordered = found.repartitionByRange(partitions(found.sparkSession), *PLACE).sortWithinPartitions(*PLACE)
    ranked = durable(ordered.withColumn("rank", F.monotonically_increasing_id()), "ranked")
    discard(halves, shared, found)
    return ranked


def _variant_keys(forms: list[str], known: dict[str, int]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Key, role (0 replaced at its place, 1 the whole line, 2 one word left out) and line of every member of the neighbourhoods."""
    keys, roles, row_of = [], [], []
    for r, form in enumerate(forms):
        words = form.split(" ")
        if len(known) > 100_000:
            known.clear()
        w = np.array([known.get(x) or known.setdefault(x, xxhash.xxh3_64_intdigest(x)) for x in words], dtype=np.uint64)
        n = len(w)
        with np.errstate(over="ignore"):
            power = np.cumprod(np.concatenate([[np.uint64(1)], np.full(n, MULTIPLIER)]).astype(np.uint64))
            up = np.concatenate([[np.uint64(0)], np.cumsum(w * power[:n])])
            down = np.cumsum((w[1:] * power[: n - 1])[::-1])[::-1] if n > 1 else np.zeros(0, np.uint64)
            without = up[:n] + np.concatenate([down, [np.uint64(0)]])
            place = (without ^ (np.arange(1, n + 1, dtype=np.uint64) * np.uint64(0xD6E8FEB86659FD93))) * MULTIPLIER
        keys.append(np.concatenate([place, without, up[n:]]))
        roles.append(np.repeat(np.array([0, 2, 1], np.int8), [n, n, 1]))
        row_of.append(np.full(2 * n + 1, r, np.int32))
    return np.concatenate(keys), np.concatenate(roles), np.concatenate(row_of)


def _neighbourhood(worded: DataFrame) -> DataFrame:
    """Deletion neighbourhoods: key, role, rank."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begin("line_dedup")
        known: dict[str, int] = {}
        for b in batches:
            for part in _slices(b, 1, 6 * WORDS_AT_ONCE):
                keys, roles, at = _variant_keys(part.column(1).to_pylist(), known)
                yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(roles), pa.array(part.column(0).to_numpy()[at])], names=["key", "role", "rank"])
        known.clear()
        trim()

    return worded.select("rank", "form").mapInArrow(run, "key long, role byte, rank long")


def _verified(pairs: DataFrame) -> DataFrame:
    """Ranks of the pairs (rank, form, earlier) that really are within one edit."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begin("line_dedup")
        for b in batches:
            ok = [within_one_edit(x.as_py().split(" "), y.as_py().split(" ")) for x, y in zip(b.column(1), b.column(2))]
            yield b.select([0]).filter(pa.array(ok, pa.bool_()))
        trim()

    return pairs.select("rank", "form", "earlier").mapInArrow(run, "rank long").distinct()


def near_classes(texts: DataFrame, classes: DataFrame) -> DataFrame:
    """The earliest places of the classes with an earlier class within one word edit."""
    ranked = _sieved(classes.where("k0 IS NOT NULL"))
    worded = durable(_with_words(texts, ranked), "worded")
    keys = durable(_neighbourhood(worded), "neighbourhoods")
    least = keys.groupBy("key").agg(*[F.min(F.when(F.col("role") == r, F.col("rank"))).alias(f"m{r}") for r in (0, 1, 2)], F.count(F.lit(1)).alias("n"))
    least = durable(least.where("n > 1").drop("n"), "least")
    partner = F.when(F.col("role") == 0, F.col("m0")).when(F.col("role") == 1, F.col("m2")).otherwise(F.col("m1"))
    pairs = durable(keys.hint("merge").join(least, "key").select("rank", partner.alias("partner")).where("partner < rank").distinct(), "pairs")
    discard(keys, least)
    with_own = durable(pairs.join(worded, "rank"), "with_own")
    near = _verified(with_own.join(worded.select(F.col("rank").alias("partner"), F.col("form").alias("earlier")), "partner"))
    near = durable(ranked.join(near, "rank", "left_semi").select(*PLACE), "near")
    discard(ranked, worded, pairs, with_own)
    return near


def removals(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """owner, digest, gone: the line numbers that go, for each document that loses lines."""
    ship_package(docs.sparkSession)
    texts = _texts(docs, id_col, text_col)
    lines = durable(_lines(texts), "lines")
    classes = lines.groupBy("h", "g").agg(F.min(F.struct(*PLACE)).alias("f"), F.count(F.lit(1)).alias("n"), *[F.first(k).alias(k) for k in HALVES])
    classes = durable(classes.select("h", "g", "f.*", "n", *HALVES), "classes")
    near = near_classes(texts, classes)
    doomed = classes.join(near.withColumn("near", F.lit(True)), PLACE, "left").where("n > 1 OR near")
    kept = [F.when(F.col("near"), None).otherwise(F.col(c)).alias(f"kept_{c}") for c in PLACE]
    doomed = durable(doomed.select("h", "g", *kept), "doomed")
    stays = " AND ".join(f"{c} = kept_{c}" for c in PLACE)
    gone = lines.select(*PLACE, "h", "g").hint("merge").join(doomed, ["h", "g"]).where(f"NOT coalesce({stays}, false)")
    gone = durable(gone.groupBy("owner", "digest").agg(F.collect_set("line_no").alias("gone")), "gone")
    discard(lines, classes, near, doomed)
    return gone


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with the texts left, and n_lines, n_removed (which replace columns of these names). Texts move once,
    to the decisions on them."""
    docs = docs.drop("n_lines", "n_removed")
    gone = removals(docs, id_col, text_col).withColumnsRenamed({"owner": "__owner", "digest": "__digest", "gone": "__gone"})
    text = F.col(text_col).cast("string")
    # what decides grows with the texts: sorted and merged at every size
    joined = docs.hint("merge").join(gone, (F.col(id_col).cast("long") == F.col("__owner")) & (F.xxhash64(text) == F.col("__digest")), "left")
    lines = F.split(text, "\n")
    left = F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), F.col("__gone"))
    # the split text is bound once: the inner function only looks lines up
    cut = F.transform(F.array(lines), lambda own: F.array_join(F.transform(left, lambda i: own[i]), "\n"))[0]
    out = {
        "n_lines": F.when(text.isNull(), 0).otherwise(F.size(lines)),
        "n_removed": F.when(F.col("__gone").isNull(), 0).otherwise(F.size("__gone")),
        text_col: F.when(F.col("__gone").isNull(), text).otherwise(cut),
    }
    return joined.select(*[out[text_col].alias(text_col) if c == text_col else F.col(f"`{c}`") for c in docs.columns], out["n_lines"].alias("n_lines"), out["n_removed"].alias("n_removed"))
