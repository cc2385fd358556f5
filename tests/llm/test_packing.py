import zlib
from collections import defaultdict

import numpy as np
from pairlab import _tokenizer_assets
from tokenizers import Tokenizer

from pairlab.llm import packing, queries

PATH = _tokenizer_assets.path("word_bpe_49k.json")


def check(pieces, docs, length=4096):
    library = Tokenizer.from_file(PATH)
    of_doc, of_sequence = defaultdict(list), defaultdict(list)
    for p in pieces:
        of_doc[p.doc_id].append(p)
        of_sequence[p.sequence_id].append(p)
    want = defaultdict(list)
    for i, t in docs:
        want[i].append(library.encode(t or "", add_special_tokens=False).ids + [2])
    assert set(of_doc) == set(want)
    for i, texts in want.items():
        assert len({tuple(x) for x in texts}) == 1
        ids, own = texts[0], sorted(of_doc[i], key=lambda p: (p.start, p.sequence_id, p.offset))
        covered = np.zeros(len(ids), int)
        for p in own:
            assert p.doc_tokens == len(ids) and p.ids_crc32 == zlib.crc32(np.array(ids[p.start : p.start + p.length], dtype="<u4").tobytes())
            covered[p.start : p.start + p.length] += 1
        assert (covered == len(texts)).all()
    used = padded = 0
    for own in of_sequence.values():
        at = 0
        for p in sorted(own, key=lambda p: p.offset):
            assert p.offset == at
            at += p.length
        assert 0 < at <= length
        used += at
        padded += at if at & (at - 1) == 0 else length
    assert used == padded  # no padding at all
    assert sorted(of_sequence) == list(range(len(of_sequence)))


def test_query(spark, tiny, rows):
    pieces = queries.QUERIES["op4_packing"](spark, tiny).collect()
    check(pieces, [(r["doc_id"], r["text"]) for r in rows("documents")])


def test_odd_rows(spark, odd_docs, no_docs):
    check(packing.pack(odd_docs, PATH).collect(), [(r.doc_id, r.text) for r in odd_docs.collect()])
    check(packing.pack(odd_docs, PATH, length=64).collect(), [(r.doc_id, r.text) for r in odd_docs.collect()], 64)
    assert packing.pack(no_docs, PATH).count() == 0


def test_hilbert_key_is_a_path():
    grid = np.stack(np.meshgrid(*[np.arange(8)] * 3, indexing="ij"), -1).reshape(-1, 3)
    key = packing.hilbert_key(grid, 3)
    assert sorted(key.tolist()) == list(range(512))
    walk = grid[np.argsort(key)]
    assert (np.abs(np.diff(walk, axis=0)).sum(axis=1) == 1).all()


def test_tail_is_powers_of_two():
    for total in (0, 1, 4095, 4096, 9000):
        cuts = packing.tail_cuts(total, 4096)
        ends = [c[0] for c in cuts[1:]] + [total] if cuts else []
        assert all((b - a[0]) & (b - a[0] - 1) == 0 for a, b in zip(cuts, ends))


def test_new_words_are_encoded_together_as_they_are_alone(monkeypatch):
    import random

    path = _tokenizer_assets.path("word_bpe_49k.json")
    one = packing.WordTokens(path)
    rng = random.Random(4)
    letters = "etaoinshrdluéäßñçªµœжあ가ᾳ"
    words = list({"".join(rng.choice(letters) for _ in range(rng.randint(1, 14))) for _ in range(3000)})
    want = [np.array(e.ids, one.dtype).tobytes() for e in one.bare.encode_batch(words, add_special_tokens=False)]
    assert one._together(words) == want
    assert one._together(["a", "b2c", "d"]) is None  # a piece of several words
    one._learn({*words, "b2c", "it's", "..."})
    assert [one.known[w] for w in words] == want and len(one.known) == len(set(words)) + 3


def test_pieces_met_again_outlive_a_full_cache(monkeypatch):
    monkeypatch.setattr(packing, "CACHE", 4)
    one, asked = packing.WordTokens(PATH), []
    inner = one._together
    monkeypatch.setattr(one, "_together", lambda words: asked.extend(words) or inner(words))
    for text in ("alpha beta gamma", "alpha delta epsilon", "alpha zeta eta", "beta alpha"):
        assert one([text])[0] == np.array([*Tokenizer.from_file(PATH).encode(text, add_special_tokens=False).ids, packing.END], one.dtype).tobytes()
    assert asked.count("alpha") == 1 and asked.count("beta") == 2 and len(one.known) <= 4
