import hashlib

from pairlab.llm import fingerprints, queries


def brute(docs):
    order = sorted(docs, key=lambda d: (d[0] is not None, d[0] or 0, d[1] or ""), reverse=True)
    out = []
    for k, (i, t) in enumerate(order):
        t, after = t or "", order[(k + 1) % len(order)][1] or ""
        n = len(t) // 3
        e = t[: len(t) - n] + after[:n]
        fold = fingerprints.canonical
        out.append((str(i), len(t), hashlib.sha256(e.encode()).hexdigest(), fingerprints.digest(fold(t)), fingerprints.digest(fold(e)), float(fold(t) == fold(e)), float(fold(t) == fold(after))))
    return sorted(out)


def as_rows(df):
    return sorted((str(r.doc_id), r.n_chars, r.edited_sha256, r.fingerprint, r.edited_fingerprint, r.near_edited, r.near_next) for r in df.collect())


def test_query_against_brute_force(spark, tiny, rows):
    assert as_rows(queries.QUERIES["op3_fingerprints"](spark, tiny)) == brute([(r["doc_id"], r["text"]) for r in rows("documents")])


def test_odd_rows(spark, odd_docs, no_docs):
    assert as_rows(fingerprints.fingerprint_documents(odd_docs)) == brute([(r.doc_id, r.text) for r in odd_docs.collect()])
    assert fingerprints.fingerprint_documents(no_docs).count() == 0
    one = odd_docs.where("doc_id = 1")
    assert as_rows(fingerprints.fingerprint_documents(one)) == brute([(r.doc_id, r.text) for r in one.collect()])


def test_canonical_form():
    same = ["Straße  ﬁn\n", "STRASSE fin", " strasse\tFIN"]
    assert len({fingerprints.canonical(t) for t in same}) == 1
    assert fingerprints.canonical("e\u0301") == fingerprints.canonical("\u00e9")


def test_groups_and_a_forced_collision(spark, odd_docs, monkeypatch):
    got = {r.doc_id: (r.class_id, r.copies) for r in fingerprints.exact_groups(odd_docs.where("doc_id IS NOT NULL")).collect()}
    assert got[6] == (1, 2) and got[5] == (5, 2) and got[2] == (2, 1) and got[4] == (3, 3)
    short = as_rows(fingerprints.fingerprint_documents(odd_docs))
    monkeypatch.setattr(fingerprints, "_confirm", lambda docs, rows: spark.range(1))  # as if two forms had one digest
    long = as_rows(fingerprints.fingerprint_documents(odd_docs))
    assert [(*r[:3], r[3][:32], r[4][:32], *r[5:]) for r in long] == short and {len(x) for r in long for x in r[3:5]} == {96}
    assert {r[3] for r in long if r[1] == 0} == {fingerprints.digest(b"") + hashlib.sha256(b"").hexdigest()}
