import re

import numpy as np
import xxhash

from pairlab.llm import queries, simhash


def brute_print(text):
    text = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    if not words:
        return 0
    shingles = [" ".join(words[i : i + 4]) for i in range(len(words) - 3)] or [" ".join(words)]
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(v >> b & 1 for v in h) > len(h))


def brute(docs):
    prints = [(i, brute_print(t)) for i, t in docs]
    root = list(range(len(prints)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(prints)):
        for j in range(i):
            if (prints[i][1] ^ prints[j][1]).bit_count() <= 4:
                root[find(i)] = find(j)
    least = {}
    for i, (d, _) in enumerate(prints):
        if d is not None:
            least[find(i)] = min(least.get(find(i), d), d)
    return sorted((str(d), f"{p:016x}", least.get(find(i))) for i, (d, p) in enumerate(prints))


def test_query_against_brute_force(spark, tiny, rows):
    got = queries.QUERIES["op5_simhash"](spark, tiny).collect()
    assert sorted((str(r.doc_id), r.fingerprint, r.component_id) for r in got) == brute([(r["doc_id"], r["text"]) for r in rows("documents")])


def test_odd_rows(spark, odd_docs, no_docs):
    got = simhash.near_duplicates(odd_docs).collect()
    assert sorted((str(r.doc_id), r.fingerprint, r.component_id) for r in got) == brute([(r.doc_id, r.text) for r in odd_docs.collect()])
    assert simhash.near_duplicates(no_docs).count() == 0


def test_anchors_cover_and_meet():
    rng = np.random.default_rng(1)
    x = rng.integers(0, 2**32, 500, dtype=np.uint64).astype(np.uint32)
    a = simhash.anchors(x)
    assert np.bitwise_count(a ^ x[:, None]).max() == 2
    assert np.bitwise_count(a ^ x[:, None]).min(axis=1).max() <= 1
    for i in range(500):
        y = int(x[i])
        for b in rng.choice(32, rng.integers(0, 3), replace=False):
            y ^= 1 << int(b)
        assert set(a[i].tolist()) & set(simhash.anchors(np.array([y], np.uint32))[0].tolist())


def test_hot_anchors_are_dealt_and_chains_close(spark, monkeypatch):
    monkeypatch.setattr(simhash, "BLOCK", 8)
    rng = np.random.default_rng(2)
    base = int(rng.integers(0, 2**62))
    prints = {base}
    for _ in range(300):  # a cloud around one fingerprint, and chains away from it
        p = base
        for b in rng.choice(64, rng.integers(1, 4), replace=False):
            p ^= 1 << int(b)
        prints.add(p)
    p = base
    for b in range(40):
        p ^= 1 << b
        prints.add(p)
    prints |= {int(v) for v in rng.integers(0, 2**62, 50)}
    signed = np.array(sorted(prints), dtype=np.uint64).view(np.int64).tolist()
    nodes = spark.createDataFrame([(v,) for v in signed], "fp long")
    roots = {r.node: r.root for r in simhash.components(simhash.links(nodes)).collect()}
    group = {v: roots.get(v, v) for v in signed}
    want = list(range(len(signed)))
    for i, v in enumerate(signed):
        for j in range(i):
            if ((v ^ signed[j]) & (2**64 - 1)).bit_count() <= 4 and want[i] != want[j]:
                old = want[i]
                want = [want[j] if w == old else w for w in want]
    assert len(set(group.values())) == len(set(want))
    assert all((group[signed[i]] == group[signed[j]]) == (want[i] == want[j]) for i in range(0, len(signed), 7) for j in range(len(signed)))


def test_one_of_each_group_stays(spark, odd_docs, no_docs):
    long = " ".join(f"word{i}" for i in range(400))
    data = [(4, long, "a"), (2, long, "b"), (2, long, "b"), (2, "other text of the same id altogether", "c"), (None, long, "d"), (None, "nobody has this one but rows without an id", "e"), (None, "nobody has this one but rows without an id", "f"), (9, "other  TEXT of the same id altogether", "g"), (5, None, "h"), (6, "", "i")]
    docs = spark.createDataFrame(data, "doc_id long, text string, fp string")
    got = simhash.one_of_each(docs)
    assert got.columns == docs.columns
    assert sorted((str(r.doc_id), r.text) for r in got.collect()) == [("2", data[3][1]), ("2", long), ("5", None), ("None", data[5][1])]
    assert simhash.one_of_each(no_docs).count() == 0
    kept = [r.doc_id for r in simhash.one_of_each(odd_docs).collect()]
    assert len(kept) == len(set(kept)) and 5 in kept
