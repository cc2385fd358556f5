"""License notices in documents by conditional compression.

A notice has identifying words (its kind, its version), which must be among the words matched. So wherever a notice stands,
the first of them, its anchor, stands: each occurrence of an anchor makes one candidate block for the templates it is the anchor
of, wide enough for the whole template around it; text without an anchor can hold no notice, and nothing else is left out.
A block is compressed alone and with each template that has all its identifying words there as a raw zstandard dictionary;
templates are ranked by the share of their own size that they save. In that order they are held against the block word by
word, which finds where the notice begins and ends and what differs in its wording, until one is confirmed: enough of its words in order, the
identifying ones among them. Of confirmed notices that overlap, the one with most words stays. Work grows with the number of
anchors, each a bounded block.

Defined cases: null and empty texts hold nothing; texts of any length are searched whole; a document can hold several notices
and repeats of one, each reported; repeated rows report alike; an empty table gives an empty result.
"""

from __future__ import annotations

import difflib
import re
from collections import defaultdict
from collections.abc import Iterator, Sequence

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame

from pairlab.llm.common import begin, id_text
from pairlab.llm.notices import CATALOGUE, Notice
from pairlab.session import ship_package

LEAST_REDUCTION = 0.1
LEAST_COVER = 0.8
LEVEL = 12
WORD = re.compile(r"\w(?:[\w.+]*\w)?")


def words_of(text: str) -> list[tuple[str, int, int]]:
    """Lower-cased words with their places; a version is one word, what hyphens join are several."""
    return [(m.group().lower(), m.start(), m.end()) for m in WORD.finditer(text)]


class Template:
    def __init__(self, notice: Notice, plain: zstandard.ZstdCompressor):
        self.name, self.keys = notice.name, tuple(k.lower() for k in notice.keys)
        self.words = [w for w, _, _ in words_of(notice.text)]
        missing = set(self.keys) - set(self.words)
        if missing:
            raise ValueError(f"{notice.name}: {missing} not in its wording")
        text = " ".join(self.words).encode()
        dictionary = zstandard.ZstdCompressionDict(text, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        dictionary.precompute_compress(level=LEVEL)
        self.primed = zstandard.ZstdCompressor(dict_data=dictionary, write_content_size=False)
        self.size = len(plain.compress(text))
        self.slack = max(2, len(self.words) // 5)
        self.anchors = [i for i, w in enumerate(self.words) if w == self.keys[0]]

    def block(self, at: int, n: int) -> tuple[int, int]:
        """Words around an anchor at ``at`` that can hold the template, wherever in it the anchor stands."""
        return max(0, at - self.anchors[-1] - self.slack), min(n, at + len(self.words) - self.anchors[0] + self.slack)

    def align(self, own: list[str]) -> tuple[int, int, float, list[str], list[str]] | None:
        """Where the template's words stand in a block: begin, end, cover, words missing, words added."""
        match = difflib.SequenceMatcher(None, own, self.words, autojunk=False)
        runs = [m for m in match.get_matching_blocks() if m.size]
        cover = sum(m.size for m in runs) / len(self.words)
        if cover < LEAST_COVER or not set(self.keys) <= {w for m in runs for w in self.words[m.b : m.b + m.size]}:
            return None
        a, b = runs[0].a, runs[-1].a + runs[-1].size
        if b - a > len(self.words) + 2 * self.slack:
            return None
        missing, added = [], []
        for op, i1, i2, j1, j2 in match.get_opcodes():
            if op != "equal":
                missing += self.words[j1:j2]
                added += own[max(a, i1) : min(b, i2)]
        return a, b, cover, missing, added


class Scanner:
    def __init__(self, notices: Sequence[Notice] = CATALOGUE):
        self.plain = zstandard.ZstdCompressor(level=LEVEL, write_content_size=False)
        self.templates = [Template(n, self.plain) for n in notices]
        self.by_anchor: dict[str, list[Template]] = defaultdict(list)
        for t in self.templates:
            self.by_anchor[t.keys[0]].append(t)
        # a longer anchor first, as one can begin another
        self.any_anchor = re.compile("|".join(re.escape(k) for k in sorted(self.by_anchor, key=lambda k: (-len(k), k))) or r"(?!)")

    def ranked(self, own: list[str], templates: list[Template]) -> list[tuple[float, Template]]:
        """Templates by the bytes that they save on the block, as a share of their own compressed size."""
        data = " ".join(own).encode()
        alone = len(self.plain.compress(data))
        return sorted((((alone - len(t.primed.compress(data))) / t.size, t) for t in templates), key=lambda r: (-r[0], -len(r[1].words), r[1].name))

    def scan(self, text: str) -> list[tuple[str, int, int, float, float, list[str], list[str]]]:
        """license, begin, end (code points), reduction, cover, words missing, words added; in text order."""
        if not self.any_anchor.search(text.lower()):
            return []
        words = words_of(text)
        own = [w for w, _, _ in words]
        found = {}
        for at, w in enumerate(own):
            if w in self.by_anchor:
                for a, b, row in self._confirmed(own, at, self.by_anchor[w]):
                    found.setdefault((a, b, row[0]), row)
        chosen, taken = [], bytearray(len(own))
        for (a, b, name), row in sorted(found.items(), key=lambda f: (-f[1][2] * f[1][-1], f[0])):
            if not any(taken[a:b]):
                taken[a:b] = b"\x01" * (b - a)
                chosen.append((name, words[a][1], words[b - 1][2], *row[1:-1]))
        return sorted(chosen, key=lambda c: c[1:3])

    def _confirmed(self, own: list[str], at: int, templates: list[Template]) -> Iterator[tuple[int, int, tuple]]:
        """The first template of the ranking that the block's wording confirms, for each size of block."""
        possible = defaultdict(list)
        for t in templates:
            lo, hi = t.block(at, len(own))
            if set(t.keys) <= set(own[lo:hi]):  # else it can't be confirmed
                possible[lo, hi].append(t)
        for (lo, hi), some in possible.items():
            for reduction, t in self.ranked(own[lo:hi], some):
                if reduction < LEAST_REDUCTION:
                    break
                got = t.align(own[lo:hi])
                if got is not None and lo + got[0] <= at < lo + got[1]:
                    yield lo + got[0], lo + got[1], (t.name, reduction, got[2], got[3], got[4], len(t.words))
                    break


FOUND = pa.schema(
    [("doc_id", pa.int64()), ("license", pa.string()), ("begin", pa.int64()), ("end", pa.int64()), ("reduction", pa.float64()), ("cover", pa.float64()), ("exact", pa.bool_()), ("missing", pa.list_(pa.string())), ("added", pa.list_(pa.string()))]
)


def scan_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", notices: Sequence[Notice] = CATALOGUE) -> DataFrame:
    """One row for each notice of the catalogue ``notices``: doc_id, license, begin, end, reduction, cover, exact, missing, added."""
    ship_package(docs.sparkSession)
    own = tuple(notices)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begin("licenses")
        scanner = Scanner(own)
        for b in batches:
            out = []
            for doc_id, text in zip(b.column(0).to_pylist(), b.column(1)):
                for name, lo, hi, reduction, cover, missing, added in scanner.scan(text.as_py()):
                    out.append((doc_id, name, lo, hi, reduction, cover, not missing and not added, missing, added))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out), FOUND)], schema=FOUND)

    return id_text(docs, id_col, text_col).mapInArrow(run, "doc_id long, license string, begin long, end long, reduction double, cover double, exact boolean, missing array<string>, added array<string>")
