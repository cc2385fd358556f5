"""Byte-level BPE by a tokenization automaton.

``TokenAutomaton`` compiles a merge list into a deterministic automaton over tokens, merge by
merge. Before any merge one state loops on all bytes. The gadget for a merge (u, v) does two
things at that moment of the list: after u the arc v disappears, and beside every arc u that
is followed by v an arc for the new token appears, which enters a state with v's arcs of that
moment. Both are kept in factored form: a token's state is a chain of (token, rank until which
it is the last one), shared with the right part's chain, and its arc is the mirrored chain over
left parts. The arc y leaves the state of x unless some merge of the list joins an end of x and
a beginning of y while both still stood; rows of this transition table are filled on first use.

A pre-split word then has exactly one path from the start state whose labels spell it. It is
found left to right: for every prefix the last arc of its path is the one candidate token
(a suffix of the prefix, from a byte-driven goto table over the vocabulary) that the transition
table allows after the path of the shorter prefix. Decoding emits the labels of the arcs.

Defined cases: null texts are empty and give no tokens; a special token's string in the text is
that token, as in the tokenizers library; words of any length are encoded whole.
"""

from __future__ import annotations

import hashlib
import json
import re
from collections.abc import Iterator
from itertools import chain

import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from pairlab.llm.common import begin, cached, id_text

#: The white space class of the split pattern, and the pattern itself.
WHITE = "\\t-\\r \\x85\\xa0\\u1680\\u2000-\\u200a\\u2028\\u2029\\u202f\\u205f\\u3000"
WORD_PATTERN = rf"'s|'t|'re|'ve|'m|'ll|'d| ?\p{{L}}+| ?\p{{N}}+| ?[^{WHITE}\p{{L}}\p{{N}}]+|[{WHITE}]+(?![^{WHITE}])|[{WHITE}]+"

NEVER = 1 << 60
CACHE_WORDS = 400_000
CACHE_PAIRS = 2_000_000


def byte_symbols() -> list[str]:
    """The printable stand-in of each byte in byte-level vocabularies: printable Latin-1 bytes
    stand for themselves, the others take the code points from 256 on, in order."""
    own = [*range(ord("!"), ord("~") + 1), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = iter(range(256, 512))
    plain = set(own)
    return [chr(b) if b in plain else chr(next(rest)) for b in range(256)]


class TokenAutomaton:
    def __init__(self, vocab: dict[str, int], merges: list[tuple[str, str]], specials: dict[str, int]):
        symbols = byte_symbols()
        of_symbol = {s: b for b, s in enumerate(symbols)}
        self.labels: dict[int, bytes] = {i: bytes(of_symbol[c] for c in t) for t, i in vocab.items() if all(c in of_symbol for c in t)}
        self.labels.update({i: s.encode() for s, i in specials.items()})
        self.specials = specials
        self.split_specials = re.compile("(" + "|".join(re.escape(s) for s in sorted(specials, key=len, reverse=True)) + ")") if specials else None
        self.rank: dict[tuple[int, int], int] = {}
        # chains: (token, rank at which a merge of its own word hides it, the inner chain)
        self.exits: dict[int, tuple] = {}
        self.entries: dict[int, tuple] = {}
        for s in symbols:
            if s in vocab:
                self.exits[vocab[s]] = self.entries[vocab[s]] = (vocab[s], NEVER, None)
        self.allowed: dict[int, bool] = {}
        for r, (left, right) in enumerate(merges):
            self._gadget(vocab[left], vocab[right], vocab[left + right], r)
        self._compile_goto()
        self.words: dict[str, tuple[int, ...]] = {}
        self.find_words = regex.compile(WORD_PATTERN).findall
        self.find_chunks = re.compile(rf" ?[^{WHITE}]+|[{WHITE}]+(?![^{WHITE}])|[{WHITE}]+").findall
        self.text_of = {i: str(i) for i in chain(self.labels, specials.values())}

    @classmethod
    def from_file(cls, path: str) -> TokenAutomaton:
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        merges = [tuple(m) if not isinstance(m, str) else tuple(m.split(" ")) for m in model["merges"]]
        return cls(model["vocab"], merges, {t["content"]: t["id"] for t in spec["added_tokens"]})

    def _gadget(self, u: int, v: int, w: int, r: int) -> None:
        reachable = u in self.exits and v in self.entries and not self._hidden(u, v, r)
        self.rank.setdefault((u, v), r)
        if reachable and w not in self.exits:
            self.exits[w] = (w, NEVER, (r, self.exits[v]))
            self.entries[w] = (w, NEVER, (r, self.entries[u]))

    def _hidden(self, x: int, y: int, before: int) -> bool:
        """Whether a merge of lower rank than ``before`` takes the arc y out of x's state."""
        rank = self.rank
        limit_x, link_x = NEVER, self.exits[x]
        while True:
            a = link_x[0]
            limit_y, link_y = NEVER, self.entries[y]
            while True:
                r = rank.get((a, link_y[0]))
                # at equal rank the left pair of three goes first: the merge on y's side loses
                if r is not None and r < before and r < limit_x and r <= limit_y:
                    return True
                if link_y[2] is None:
                    break
                limit_y, link_y = link_y[2]
            if link_x[2] is None:
                return False
            limit_x, link_x = link_x[2]

    def _compile_goto(self) -> None:
        """Suffix automaton of the vocabulary: byte-driven table, and each node's suffix tokens, longest first."""
        nxt: list[dict[int, int]] = [{}]
        ends: dict[int, int] = {}
        for i, label in self.labels.items():
            if i not in self.exits:
                continue
            node = 0
            for b in label:
                if b not in nxt[node]:
                    nxt[node][b] = len(nxt)
                    nxt.append({})
                node = nxt[node][b]
            ends[node] = i
        fail, queue = [0] * len(nxt), list(nxt[0].values())
        found: list[tuple[tuple[int, int], ...]] = [()] * len(nxt)
        for node in queue:
            own = ((ends[node], len(self.labels[ends[node]])),) if node in ends else ()
            found[node] = own + found[fail[node]]
            for b, child in nxt[node].items():
                back = fail[node]
                while back and b not in nxt[back]:
                    back = fail[back]
                fail[child] = nxt[back].get(b, 0)
                queue.append(child)
        self.trie, self.fail, self.found = nxt, fail, found
        self.goto: dict[int, int] = {}

    def _step(self, node: int, b: int) -> int:
        at = node
        while at and b not in self.trie[at]:
            at = self.fail[at]
        self.goto[node << 8 | b] = to = self.trie[at].get(b, 0)
        return to

    def _follow(self, x: int, y: int) -> bool:
        if len(self.allowed) >= CACHE_PAIRS:
            self.allowed.clear()
        self.allowed[x << 20 | y] = ok = not self._hidden(x, y, NEVER)
        return ok

    def encode_word(self, word: bytes) -> tuple[int, ...]:
        """Labels of the one path that spells ``word``."""
        goto, found, allowed = self.goto, self.found, self.allowed
        node, last, lengths = 0, [-1], [0]
        for i, b in enumerate(word, 1):
            to = goto.get(node << 8 | b)
            node = self._step(node, b) if to is None else to
            for y, n in found[node]:
                x = last[i - n]
                if n == i:
                    break
                ok = allowed.get(x << 20 | y)
                if self._follow(x, y) if ok is None else ok:
                    break
            last.append(y)
            lengths.append(n)
        out, i = [], len(word)
        while i:
            out.append(last[i])
            i -= lengths[i]
        return tuple(out[::-1])

    def _chunk(self, chunk: str) -> tuple[int, ...]:
        ids = tuple(chain.from_iterable(self.encode_word(w.encode()) for w in self.find_words(chunk)))
        if len(chunk) <= 64:
            if len(self.words) >= CACHE_WORDS:
                self.words.clear()
            self.words[chunk] = ids
        return ids

    def encode(self, text: str) -> list[int]:
        known, chunk_ids = self.words.get, self._chunk
        if self.split_specials is not None:
            pieces = self.split_specials.split(text) if any(s in text for s in self.specials) else [text]
        else:
            pieces = [text]
        out: list[int] = []
        for k, piece in enumerate(pieces):
            if k & 1:
                out.append(self.specials[piece])
            else:
                out.extend(chain.from_iterable([known(c) or chunk_ids(c) for c in self.find_chunks(piece)]))
        return out

    def decode(self, ids: list[int]) -> str:
        labels = self.labels
        return b"".join([labels[i] for i in ids]).decode("utf-8", "replace")


_LOADED: dict[str, TokenAutomaton] = {}
cached("bpe", _LOADED.clear)


def automaton(path: str) -> TokenAutomaton:
    """One automaton for each Python worker and vocabulary."""
    if path not in _LOADED:
        _LOADED[path] = TokenAutomaton.from_file(path)
    return _LOADED[path]


def encode_documents(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, ids: the token ids of every whole text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begin("bpe")
        machine = automaton(vocabulary)
        for b in batches:
            for lo in range(0, b.num_rows, 1000):
                part = b.slice(lo, 1000)
                ids = [machine.encode(t) for t in part.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(ids, pa.list_(pa.int32()))], names=["doc_id", "ids"])

    return id_text(docs, id_col, text_col).mapInArrow(run, "doc_id long, ids array<int>")


def round_trip(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of every whole text."""
    schema = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begin("bpe")
        machine = automaton(vocabulary)
        names = machine.text_of
        for b in batches:
            n, ids_sha, text_sha = [], [], []
            for t in b.column(1):
                ids = machine.encode(t.as_py())
                n.append(len(ids))
                ids_sha.append(hashlib.sha256(",".join([names[i] for i in ids]).encode()).hexdigest())
                text_sha.append(hashlib.sha256(machine.decode(ids).encode()).hexdigest())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(ids_sha, pa.string()), pa.array(text_sha, pa.string())], schema=schema)

    return id_text(docs, id_col, text_col).mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
