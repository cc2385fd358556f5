import random

from pyspark.sql import functions as F

from pairlab.llm import line_dedup as L
from pairlab.llm import queries


def brute(docs):
    """(doc_id, text) -> lines that go: equal to an earlier line, whatever its length, or within one word edit of one, both
    of MIN_WORDS words or more. Documents in the order of ids; texts of one id in the order given."""
    lines, seen, gone = [], set(), {}
    for i, t in dict.fromkeys(sorted((d for d in docs if d[0] is not None and d[1] is not None), key=lambda d: d[0])):
        for no, line in enumerate(t.split("\n")):
            words = tuple(L.words_of(line))
            if words:
                near = len(words) >= L.MIN_WORDS and any(abs(len(w) - len(words)) <= 1 and L.within_one_edit(list(w), list(words)) for w in lines)
                if words in seen or near:
                    gone.setdefault((i, t), set()).add(no)
                seen.add(words)
                if len(words) >= L.MIN_WORDS:
                    lines.append(words)
    return gone


def left(text, gone):
    return "\n".join(x for i, x in enumerate(text.split("\n")) if i not in gone)


def check(docs, got):
    """Every row against brute force."""
    want = brute(docs)
    assert len(got) == len(docs)
    assert sorted((r.doc_id, r.text, r.n_removed) for r in got) == sorted((i, left(t, want.get((i, t), ())), len(want.get((i, t), ()))) for i, t in docs)
    return want


def dedup(spark, docs):
    return L.dedup_lines(spark.createDataFrame(docs, "doc_id long, text string")).collect()


def test_query_against_brute_force(spark, tiny, rows):
    docs = [(r["doc_id"], r["text"]) for r in rows("documents")]
    want = check(docs, queries.QUERIES["op2_line_dedup"](spark, tiny).collect())
    texts = dict(docs)
    assert any(len(L.words_of(texts[i].split("\n")[no])) < L.MIN_WORDS for (i, _), lines in want.items() for no in lines)


def test_near_lines_of_every_kind(spark):
    rnd = random.Random(4)
    vocabulary = [f"w{i}" for i in range(12)]
    docs = []
    for i in range(150):
        words = [rnd.choice(vocabulary) for _ in range(rnd.randint(4, 8))]
        docs.append((i, " ".join(words)))
        for _ in range(rnd.randint(0, 3)):
            w = list(words)
            k = rnd.randrange(len(w))
            kind = rnd.randrange(3)
            if kind == 0:
                w[k] = rnd.choice(vocabulary)
            elif kind == 1:
                del w[k]
            else:
                w.insert(k, rnd.choice(vocabulary))
            docs.append((len(docs) * 1000 + i, " ".join(w)))
    assert check(docs, dedup(spark, docs))


def test_random_lines_of_every_length(spark):
    rnd = random.Random(9)
    docs = [(i, "\n".join(" ".join(rnd.choice("abcdefgh") for _ in range(rnd.randint(0, 7))) for _ in range(4))) for i in range(120)]
    assert check(docs, dedup(spark, docs))


def test_equal_lines_of_every_length_go(spark):
    script = "語" * 300
    docs = [(1, f"All rights reserved.\n\nles.\n{script}\none two three four"), (2, f"all  RIGHTS reserved.\n \nles.\nles,\n{script}\none two three five"), (3, "all rights reserved\nLes.")]
    got = {r.doc_id: r for r in dedup(spark, docs)}
    assert got[1].n_removed == 0 and got[1].text == docs[0][1]
    assert got[2].n_removed == 3 and got[2].text == " \nles,\none two three five"
    assert got[3].n_removed == 1 and got[3].text == "all rights reserved"


def test_texts_of_one_id_are_documents_of_their_own(spark):
    docs = [(1, "alpha beta gamma delta epsilon zeta"), (2, "alpha beta gamma delta epsilon zeta"), (2, "one two three four five six")]
    assert sorted((r.doc_id, r.text) for r in dedup(spark, docs)) == [(1, docs[0][1]), (2, ""), (2, docs[2][1])]
    # rows that repeat id and text are one document
    again = [(7, "x y z\nx y z\na b c"), (7, "x y z\nx y z\na b c")]
    assert [(r.text, r.n_removed) for r in dedup(spark, again)] == [("x y z\na b c", 1)] * 2
    check(again, dedup(spark, again))


def test_chains_leave_their_first_line(spark):
    docs = [(1, "a b c d e f\na b c d e x\na b c d y x")]
    assert [r.text for r in dedup(spark, docs)] == ["a b c d e f"]


def test_odd_white_space_and_long_lines(spark):
    blanks = "".join(c for c in map(chr, range(0x3001)) if c.isspace() and c != "\n")
    long = " ".join(f"w{i}" for i in range(40_000))
    docs = [(1, "one two three four five\n" + blanks + "\n" + long), (2, blanks.join(["", "one", "two", "THREE", "four", "five", ""]) + "\n" + long.replace("w777 ", "")), (3, "")]
    got = {r.doc_id: r for r in dedup(spark, docs)}
    assert got[2].text == "" and got[2].n_removed == 2 and got[1].n_removed == 0 and got[1].n_lines == 3 and got[3].n_lines == 1
    big = [(1, "\n".join(f"line number {i} of this very long text" for i in range(30_000))), (2, "\n".join(f"line number {i // 2} of this very long text" for i in range(30_000)))]
    assert {r.doc_id: r.n_removed for r in dedup(spark, big)} == {1: 29_999, 2: 30_000}


def test_odd_rows(spark, odd_docs, no_docs):
    got = L.dedup_lines(odd_docs)
    assert got.columns == [*odd_docs.columns, "n_lines", "n_removed"] and got.count() == 10
    by = {r.doc_id: r for r in got.where(F.col("doc_id") != 5).collect()}
    assert by[1].n_removed == 0 and by[2].n_removed == 2 and by[6].text == "" and by[3].text is None and by[4].text == ""
    assert L.dedup_lines(no_docs).count() == 0
    clash = odd_docs.withColumn("n_lines", F.lit("x")).withColumn("owner", F.lit("y")).withColumn("digest", F.lit(None).cast("int"))
    assert {r.n_removed for r in L.dedup_lines(clash).where("doc_id = 2").collect()} == {2}


def test_one_edit():
    a = "a b c d e".split()
    assert L.within_one_edit(a, a) and L.within_one_edit(a, "a b x d e".split()) and L.within_one_edit(a, "a b c d".split()) and L.within_one_edit("b c d e".split(), a)
    assert not L.within_one_edit(a, "a x c y e".split()) and not L.within_one_edit(a, "b a c d e".split())
