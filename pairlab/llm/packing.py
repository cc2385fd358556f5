"""Sequence packing along a space-filling curve.

Token ids of every document, each closed by an end id, are laid on one line and cut at every
``length`` ids. The order on the line is the order of neighbouring documents: a document's hashed
vector (mean of fixed random rows of its token ids) has a few dimensions, which are standardised
over the corpus, mapped to a grid and read off as a Hilbert key. Documents are range-partitioned by
(key, id); a first light pass takes each range's total, so every range knows where on the line it
starts, and the pass that carries the ids cuts pieces by itself. What is left at the end of the line is
cut into powers of two, which need no padding, so no sequence is padded at all.

Defined cases: null and empty texts are the end id alone; a document longer than a sequence spans several;
repeated rows and null doc_ids are packed like any others (null before all ids); an empty table gives an empty result.
"""

from __future__ import annotations

import re
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairlab.llm.common import begin, cached, durable, id_text, partitions, trim
from pairlab.session import ship_package

LENGTH = 4096
END = 2
DIMENSIONS = 3
BITS = 10
CACHE = 300_000  # of the newer pieces; as many older ones are kept behind them
DOCS_AT_ONCE = 1500
TOGETHER = 2000  # new words encoded as one text
#: Where a space can go in without a change of ids: the pre-tokenizer parts a letter or digit from a mark anyway.
PARTING = re.compile(r"(?<=[^\W_])(?=[^\w\s]|_)")
#: Class of each Latin-1 character: a letter or digit, white space, or a mark.
CLASS = bytes(97 if chr(b).isalnum() else 32 if chr(b).isspace() else 46 for b in range(256))
#: Characters that Python takes for white space and the vocabulary's pattern doesn't.
ODD_WHITE = "\x1c\x1d\x1e\x1f"
NULL_ID = -(2**63)


class WordTokens:
    """Ids of a vocabulary file whose pre-tokenizer drops white space, by blank-separated pieces."""

    def __init__(self, path: str):
        self.path, self.whole = path, None
        self.bare = self._load()
        self.normalizer = self.bare.normalizer
        self.bare.normalizer = None  # pieces come to it as normalisation leaves them
        self.code = "H" if self.bare.get_vocab_size(with_added_tokens=True) <= 1 << 16 else "I"
        self.dtype = "<u2" if self.code == "H" else "<u4"
        self.known: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}
        self.end = array(self.code, [END]).tobytes()
        self.suffix = getattr(self.bare.model, "end_of_word_suffix", None)
        vocab = self.bare.get_vocab(with_added_tokens=True) if self.suffix else {}
        self.last, self.width = np.zeros(max(vocab.values(), default=0) + 1, bool), np.zeros(max(vocab.values(), default=0) + 1, np.int64)
        for t, i in vocab.items():
            self.last[i] = t.endswith(self.suffix)
            self.width[i] = len(t.removesuffix(self.suffix))

    def _load(self):
        from tokenizers import Tokenizer

        t = Tokenizer.from_file(self.path)
        t.no_truncation()
        t.no_padding()
        return t

    def _as_it_stands(self, text: str) -> bytes:
        """Ids of a text that can hold special tokens or odd white space, by the vocabulary file as it is."""
        if self.whole is None:
            self.whole = self._load()
        return array(self.code, self.whole.encode(text, add_special_tokens=False).ids).tobytes()

    def _learn(self, pieces: set[str]) -> None:
        """Ids of pieces that normalisation wouldn't change."""
        new = list(pieces.difference(self.known))
        if len(self.known) + len(new) > CACHE:  # what is met again moves on, the rest goes at the next turn
            self.old, self.known = self.known, {}
            new = list(pieces)
        if self.old:
            self.known.update((p, self.old[p]) for p in new if p in self.old)
            new = [p for p in new if p not in self.known]
        code, known = self.code, self.known
        words = [p for p in new if p.isalpha()] if self.suffix else []
        for lo in range(0, len(words), TOGETHER):
            part = words[lo : lo + TOGETHER]
            if (ids := self._together(part)) is not None:
                known.update(zip(part, ids))
        if words:
            new = [p for p in new if p not in known]
        for lo in range(0, len(new), 20_000):
            part = new[lo : lo + 20_000]
            for p, e in zip(part, self.bare.encode_batch_fast(part, add_special_tokens=False)):
                known[p] = array(code, e.ids).tobytes()

    def _together(self, words: list[str]) -> list[bytes] | None:
        """Ids of words encoded as one text, parted where a token ends a word; none unless each part has its word's bytes."""
        ids = np.array(self.bare.encode_batch_fast([" ".join(words)], add_special_tokens=False)[0].ids, dtype=self.dtype)
        ends = np.flatnonzero(self.last[ids]) + 1
        if len(ends) != len(words):
            return None
        starts = np.concatenate([[0], ends[:-1]])
        if (np.add.reduceat(self.width[ids], starts) != np.fromiter((len(w.encode()) for w in words), np.int64, len(words))).any():
            return None
        raw, size = ids.tobytes(), ids.itemsize
        return [raw[a:b] for a, b in zip((starts * size).tolist(), (ends * size).tolist())]

    @staticmethod
    def _plain(t: str) -> str | None:
        """The text lower-cased and parted from marks, so that fewer pieces differ; none where that could change an id."""
        try:
            t.encode("latin-1")  # there lower-casing is the vocabulary's own, and normalisation does nothing
        except UnicodeEncodeError:
            return None
        if "<|" in t or any(c in t for c in ODD_WHITE):  # could be a special token, or white space to Python alone
            return None
        t = t.lower()
        if "\x85" in t or "\xa0" in t:
            t = t.replace("\x85", " ").replace("\xa0", " ")
        if b".." in t.encode("latin-1").translate(CLASS):
            return PARTING.sub(" ", t)
        return t.replace(". ", " . ").replace(", ", " , ").replace(".\n", " .\n")

    def __call__(self, texts: list[str]) -> list[bytes]:
        """Ids of each text in ``dtype``, closed by END."""
        out: list[bytes] = [b""] * len(texts)
        plain: tuple[list[int], list[str]] = ([], [])
        for i, t in enumerate(texts):
            if (p := self._plain(t)) is not None:
                plain[0].append(i)
                plain[1].append(p)
            elif "<|" in t or any(c in t for c in ODD_WHITE):
                out[i] = self._as_it_stands(t) + self.end
            else:
                pieces = (self.normalizer.normalize_str(t) if self.normalizer is not None else t).split()
                self._learn(set(pieces))
                known = self.known
                out[i] = b"".join([known[p] for p in pieces]) + self.end
        if plain[0]:
            # pieces as dictionary codes: Python sees each differing piece of the batch once
            lists = pc.ascii_split_whitespace(pa.array(plain[1], pa.large_string()))
            coded = lists.flatten().dictionary_encode()
            differ = coded.dictionary.to_pylist()
            self._learn(set(differ))
            ids = [self.known[p] for p in differ]
            pool = np.frombuffer(b"".join(ids), dtype=self.dtype)
            sizes = np.fromiter(map(len, ids), dtype=np.int64, count=len(ids)) // pool.itemsize
            code = coded.indices.to_numpy()
            n = sizes[code]
            upto = np.concatenate([[0], np.cumsum(n)])
            flat = pool[np.repeat((np.cumsum(sizes) - sizes)[code] - upto[:-1], n) + np.arange(upto[-1])]
            ends = upto[lists.offsets.to_numpy()]
            for i, a, b in zip(plain[0], ends, ends[1:]):
                out[i] = flat[a:b].tobytes() + self.end
        return out


_LOADED: dict[str, WordTokens] = {}
cached("packing", _LOADED.clear)


def tokens(path: str) -> WordTokens:
    if path not in _LOADED:
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        _LOADED[path] = WordTokens(path)
    return _LOADED[path]


def directions(size: int = 1 << 16) -> np.ndarray:
    return np.random.default_rng(3).standard_normal((size, DIMENSIONS)).astype(np.float32)


def hilbert_key(grid: np.ndarray, bits: int = BITS) -> np.ndarray:
    """Position along the Hilbert curve of integer points (n, d), each coordinate of ``bits`` bits."""
    x = grid.astype(np.int64).T.copy()
    d = len(x)
    top = 1 << (bits - 1)
    q = top
    while q > 1:
        p = q - 1
        for i in range(d):
            flip = (x[i] & q) > 0
            swap = np.where(flip, 0, (x[0] ^ x[i]) & p)
            x[0] = np.where(flip, x[0] ^ p, x[0]) ^ swap
            x[i] ^= swap
        q >>= 1
    for i in range(1, d):
        x[i] ^= x[i - 1]
    t = np.zeros_like(x[0])
    q = top
    while q > 1:
        t = np.where(x[d - 1] & q, t ^ (q - 1), t)
        q >>= 1
    x ^= t
    key = np.zeros_like(x[0])
    for b in range(bits - 1, -1, -1):
        for i in range(d):
            key = key << 1 | (x[i] >> b & 1)
    return key


def tokenised(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n, x, ids: token count, hashed vector and ids (16 bits each where the vocabulary fits, else 32)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begin("packing")
        encode, rows = tokens(vocabulary), directions()
        for b in batches:
            for lo in range(0, b.num_rows, DOCS_AT_ONCE):
                part = b.slice(lo, DOCS_AT_ONCE)
                n, xs, ids = [], [], []
                for raw in encode(part.column(1).to_pylist()):
                    a = np.frombuffer(raw, dtype=encode.dtype)
                    n.append(len(a))
                    xs.append(rows[a & 0xFFFF].mean(axis=0, dtype=np.float64).tolist())
                    ids.append(raw)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(n, pa.int64()), pa.array(xs, pa.list_(pa.float64())), pa.array(ids, pa.binary())], names=["doc_id", "n", "x", "ids"])
        trim()

    rows = id_text(docs, id_col, text_col).withColumn("doc_id", F.coalesce("doc_id", F.lit(NULL_ID)))
    return rows.mapInArrow(run, "doc_id long, n long, x array<double>, ids binary")


def tail_cuts(total: int, length: int) -> list[tuple[int, int]]:
    """(start, sequence number) of the powers of two that the end of the line is cut into."""
    at, number, out = total // length * length, total // length, []
    while at < total:
        out.append((at, number))
        at += 1 << ((total - at).bit_length() - 1)
        number += 1
    return out


PIECES = pa.schema([(c, pa.int64()) for c in ("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")])
PIECES_DDL = ", ".join(f"{f.name} long" for f in PIECES)


def pack(docs: DataFrame, vocabulary: str, length: int = LENGTH, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each piece of a document in a sequence."""
    spark = docs.sparkSession
    ship_package(spark)
    rows = durable(tokenised(docs, vocabulary, id_col, text_col), "tokens")
    stats = rows.agg(F.sum("n"), *[f(F.col("x")[i]) for i in range(DIMENSIONS) for f in (F.avg, F.stddev_pop)]).first()
    total = stats[0] or 0
    mean = np.array([x or 0.0 for x in stats[1::2]])
    scale = np.array([x or 1.0 for x in stats[2::2]])

    def keys(x: pa.Array) -> np.ndarray:
        flat = np.asarray(x.flatten().to_numpy(zero_copy_only=False)).reshape(-1, DIMENSIONS)
        u = 1 / (1 + np.exp(-1.702 * (flat - mean) / scale))  # close to the normal distribution's share below
        return hilbert_key(np.minimum((u * (1 << BITS)).astype(np.int64), (1 << BITS) - 1))

    # 1: light rows, ranges of (key, id), each range's first place and its number of ids
    n_parts = partitions(spark)

    def keyed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begin("places")  # the vocabulary goes: all ids are known
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array(keys(b.column(2))), b.column(0), b.column(1)], names=["key", "doc_id", "n"])

    light = rows.select("doc_id", "n", "x").mapInArrow(keyed, "key long, doc_id long, n long")

    def range_total(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first, n = None, 0
        for b in batches:
            if b.num_rows:
                k, i = (b.column(c).to_numpy() for c in (0, 1))
                lead = np.lexsort((i, k))[0]
                first = min(first or (int(k[lead]), int(i[lead])), (int(k[lead]), int(i[lead])))
                n += int(b.column(2).to_numpy().sum())
        if first is not None:
            yield pa.RecordBatch.from_arrays([pa.array([v], pa.int64()) for v in (*first, n)], names=["key", "doc_id", "n"])

    # a document stands in the sample of the ranges once for each sequence it fills, so ranges hold like numbers of ids;
    # more ranges than parts: a part is a run of ranges with its share of the ids
    light = light.withColumn("w", F.explode(F.sequence(F.lit(0), F.floor(F.col("n") / length)))).withColumn("n", F.when(F.col("w") == 0, F.col("n")).otherwise(0))
    ranges = light.select("key", "doc_id", "n").repartitionByRange(4 * n_parts, "key", "doc_id").mapInArrow(range_total, "key long, doc_id long, n long")
    found = sorted(tuple(r) for r in ranges.collect())  # a row for each partition
    cut_keys = np.array([r[0] for r in found], dtype=np.int64)
    cut_ids = np.array([r[1] for r in found], dtype=np.int64)
    starts = np.concatenate([[0], np.cumsum([r[2] for r in found])]).astype(np.int64)
    part_of = np.minimum(starts[:-1] * n_parts // max(total, 1), n_parts - 1).astype(np.int32)
    tail = tail_cuts(total, length)

    # 2: the ids move to their range once, in order
    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begin("places")
        # places compare as pairs; equal keys over several ranges fall to the search among their ids
        lo_of = np.searchsorted(cut_keys, cut_keys, "left")
        for b in batches:
            k, i = keys(b.column(2)), b.column(0).to_numpy()
            at = np.searchsorted(cut_keys, k, "right") - 1
            for r in np.flatnonzero((at >= 0) & (cut_keys[np.maximum(at, 0)] == k)):
                lo, hi = lo_of[at[r]], at[r] + 1
                at[r] = lo + np.searchsorted(cut_ids[lo:hi], i[r], "right") - 1
            yield pa.RecordBatch.from_arrays([pa.array(part_of[at]), pa.array(at.astype(np.int32)), pa.array(k), b.column(0), b.column(1), b.column(3)], names=["part", "range", "key", "doc_id", "n", "ids"])

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        line: dict[int, int] = {}
        for b in batches:
            out: list[tuple] = []
            for rng, doc_id, n, raw in zip(*(b.column(c).to_pylist() for c in (1, 3, 4)), b.column(5)):
                view = raw.as_buffer()
                ids = np.frombuffer(view, dtype="<u2" if view.size == 2 * n else "<u4").astype("<u4")
                at = line.setdefault(rng, int(starts[rng]))
                done = 0
                while done < n:
                    place, number, room = at + done, (at + done) // length, length - (at + done) % length
                    offset = place % length
                    if tail and place >= tail[0][0]:
                        start, number = max(c for c in tail if c[0] <= place)
                        after = [c[0] for c in tail if c[0] > place]
                        offset, room = place - start, (after[0] if after else total) - place
                    size = min(n - done, room)
                    out.append((None if doc_id == NULL_ID else doc_id, done, size, zlib.crc32(ids[done : done + size].tobytes()), n, number, offset))
                    done += size
                line[rng] = at + n
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*out)], schema=PIECES)

    placed = rows.select("doc_id", "n", "x", "ids").mapInArrow(place, "part int, range int, key long, doc_id long, n long, ids binary")
    return placed.repartitionById(n_parts, "part").sortWithinPartitions("range", "key", "doc_id", "n").mapInArrow(cut, PIECES_DDL)
