import hashlib
import random

from pairlab import _tokenizer_assets
from tokenizers import Tokenizer

from pairlab.llm import bpe, queries

PATH = _tokenizer_assets.path("byte_bpe_50k.json")


def test_ids_equal_the_library_on_random_strings():
    machine, library, rnd = bpe.automaton(PATH), Tokenizer.from_file(PATH), random.Random(5)
    for k in range(3000):
        text = "".join(rnd.choice("aaabthe  \n\t's1２éß한\u0301 .,ﬁ\x1c\x85\u2028'll") for _ in range(rnd.randint(0, 40))) + "<|endoftext|> x" * (k % 7 == 0)
        assert machine.encode(text) == library.encode(text, add_special_tokens=False).ids
        assert machine.decode(machine.encode(text)) == text


def test_gadgets_on_a_small_merge_list():
    # aaa: the left pair goes first, so (aa, a) is a path and (a, aa) is not
    machine = bpe.TokenAutomaton({"a": 0, "b": 1, "aa": 2, "ab": 3, "aab": 4}, [("a", "a"), ("a", "b"), ("a", "ab")], {})
    assert machine.encode_word(b"aaa") == (2, 0)
    assert machine.encode_word(b"aaaa") == (2, 2)
    assert machine.encode_word(b"ab") == (3,)
    assert machine.encode_word(b"aab") == (2, 1)  # (a, ab) can't be reached: a a merges before


def test_query_against_the_library(spark, tiny, rows):
    library = Tokenizer.from_file(PATH)
    want = {}
    for r in rows("documents"):
        ids = library.encode(r["text"] or "", add_special_tokens=False).ids
        want[r["doc_id"]] = (len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(library.decode(ids, skip_special_tokens=False).encode()).hexdigest())
    got = {r[0]: tuple(r[1:]) for r in queries.QUERIES["op8_bpe_round_trip"](spark, tiny).collect()}
    assert got == want


def test_odd_rows(spark, odd_docs, no_docs):
    got = bpe.round_trip(odd_docs, PATH).collect()
    assert len(got) == 10
    assert {r.n_tokens for r in got if r.doc_id in (3, 4)} == {0}
    assert bpe.round_trip(no_docs, PATH).count() == 0
    assert bpe.encode_documents(odd_docs, PATH).count() == 10
