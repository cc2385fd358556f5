import random
import time

import pytest

from pairlab.llm import licenses, queries
from pairlab.llm.notices import CATALOGUE, Notice


def brute(scanner, text):
    """Every template at every place of its anchor word, ranked and held against the wording without any gate."""
    words = licenses.words_of(text)
    own = [w for w, _, _ in words]
    found = {}
    for at in range(len(own)):
        blocks = {}
        for t in scanner.templates:
            if t.keys[0] == own[at]:
                blocks.setdefault(t.block(at, len(own)), []).append(t)
        for lo, hi in blocks:
            for reduction, t in scanner.ranked(own[lo:hi], blocks[lo, hi]):
                got = t.align(own[lo:hi])
                if reduction >= licenses.LEAST_REDUCTION and got is not None and lo + got[0] <= at < lo + got[1]:
                    found.setdefault((lo + got[0], lo + got[1], t.name), (reduction, got, len(t.words)))
                    break
    out, taken = [], set()
    for (a, b, name), (reduction, got, n) in sorted(found.items(), key=lambda f: (-f[1][1][2] * f[1][2], f[0])):
        if not taken & set(range(a, b)):
            taken |= set(range(a, b))
            out.append((name, words[a][1], words[b - 1][2], reduction, *got[2:]))
    return sorted(out, key=lambda c: c[1:3])


def test_query_against_brute_force(spark, tiny, rows):
    scanner = licenses.Scanner()
    want = {(r["doc_id"], *map(str, found)) for r in rows("documents") for found in brute(scanner, r["text"] or "")}
    got = queries.QUERIES["op6_licenses"](spark, tiny).collect()
    assert {(r.doc_id, *map(str, (r.license, r.begin, r.end, r.reduction, r.cover, r.missing, r.added))) for r in got} == want
    # and every notice of the catalogue that stands there word for word, or one that holds it
    spans = {(r.doc_id, r.license): (r.begin, r.end) for r in got if r.exact}
    planted = [(r["doc_id"], n.name) for r in rows("documents") for n in CATALOGUE if n.text in (r["text"] or "")]
    assert planted and set(planted) <= set(spans)


def test_every_notice_is_told_from_the_others():
    scanner = licenses.Scanner()
    for n in CATALOGUE:
        text = f"some words before this {n.text} and more words that follow it"
        got = scanner.scan(text)
        assert [(g[0], g[5], g[6]) for g in got] == [(n.name, [], [])], n.name
        assert text[got[0][1] : got[0][2]] == n.text.rstrip(".").rstrip(":")


def test_notices_with_other_words_and_neighbours():
    rnd = random.Random(2)
    scanner = licenses.Scanner()
    for _ in range(40):
        parts = []
        for n in rnd.sample(CATALOGUE, 4):
            words = n.text.split()
            for _ in range(len(words) // 8):
                words[rnd.randrange(len(words))] = rnd.choice(["other", "license", "gnu", "software", "cc", "version"])
            parts += ["filler " * rnd.randint(0, 5), " ".join(words)]
        text = " ".join(parts)
        assert [tuple(map(str, x)) for x in scanner.scan(text)] == [tuple(map(str, x)) for x in brute(scanner, text)]


def test_wording_differences_and_places():
    s = licenses.Scanner()
    text = "word " * 900 + "This work is licensed under the GNU Lesser General Public License, version 3. " + "more " * 900 + "\nReleased under the MIT License.\nReleased under the MIT License."
    assert [(g[0], g[6]) for g in s.scan(text)] == [("LGPL-3", []), ("MIT", []), ("MIT", [])]
    grant = licenses.CATALOGUE[2].text.replace("free of charge", "without charge")
    assert [(g[0], g[5], g[6]) for g in s.scan("x " * 50 + grant + " y" * 50)] == [("MIT-grant", ["free", "of"], ["without"])]
    for plain in ("a license to kill is not a notice", "", "mit der lizenz", "license " * 50, "CC BY 5.0", "the GNU project and its general public"):
        assert s.scan(plain) == [], plain
    assert [g[0] for g in s.scan("Licensed under CC BY-SA 4.0.")] == ["CC-BY-SA-4.0"]


def test_own_catalogue(spark):
    own = (Notice("house", ("house", "rules"), "Use it by the house rules only."),)
    docs = spark.createDataFrame([(1, "Use it by the house rules only! Released under the MIT License.")], "doc_id long, text string")
    assert [(r.license, r.exact) for r in licenses.scan_documents(docs, notices=own).collect()] == [("house", True)]
    assert licenses.scan_documents(docs, notices=()).count() == 0
    with pytest.raises(ValueError):
        licenses.Scanner((Notice("x", ("absent",), "some words"),))


def test_a_megabyte_of_notices_in_linear_time():
    s = licenses.Scanner()
    text = "Released under the MIT License. " * 4_000
    seconds = []
    for times in (1, 4):
        began = time.process_time()
        assert len(s.scan(text * times)) == 4_000 * times
        seconds.append(time.process_time() - began)
    assert seconds[1] < 10 * seconds[0] + 1


def test_odd_rows(spark, odd_docs, no_docs):
    assert licenses.scan_documents(odd_docs).count() == 0 and licenses.scan_documents(no_docs).count() == 0
