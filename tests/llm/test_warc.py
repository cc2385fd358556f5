import base64
import glob
import gzip
import hashlib
import tracemalloc

import pytest

from pairlab.llm import queries, warc


def brute(pages):
    best = {}
    for i, h in pages:
        k = (h or "").encode()
        if i is not None:
            best[k] = max(best.get(k, i), i)
    out = []
    for i, h in pages:
        k = (h or "").encode()
        own = k not in best or best[k] == i
        out.append((str(i), len(k), base64.b32encode(hashlib.sha1(k).digest()).decode(), "response" if own else "revisit", None if own else best[k]))
    return sorted(out, key=str)


def as_rows(df):
    return sorted(((str(r.page_id), r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in df.collect()), key=str)


def test_query_against_brute_force(spark, tiny, rows):
    assert as_rows(queries.QUERIES["op7_warc"](spark, tiny)) == brute([(r["page_id"], r["html"]) for r in rows("pages")])


def test_odd_rows_and_chunks(spark, tmp_path):
    big = "<p>é%d</p>" * 60_000
    data = [(1, "http://a/\r\nX: y", big), (2, None, big), (3, "u", None), (4, "u", ""), (4, "u", ""), (None, "u", "x\r\n\r\nWARC/1.0\r\n"), (None, None, "lone"), (9, "u", "x\r\n\r\nWARC/1.0\r\n")]
    pages = spark.createDataFrame([(*r, 0) for r in data], "page_id long, url string, html string, n_bytes int")
    assert as_rows(warc.round_trip(pages, f"file://{tmp_path}/a")) == brute([(i, h) for i, _, h in data])
    chunks = warc.read_chunks(warc.archive(pages, f"file://{tmp_path}/b")).where("page_id = 2").orderBy("chunk_no").collect()
    assert len(chunks) > 5 and max(len(c.chunk) for c in chunks) <= 2 * warc.CHUNK and b"".join(c.chunk for c in chunks) == big.encode()
    assert {len(c.chunk) for c in chunks[:-1]} == {warc.CHUNK}
    assert [c.last for c in chunks] == [False] * (len(chunks) - 1) + [True]
    seen = b""
    for c in chunks:
        seen += c.chunk
        assert c.bytes_so_far == len(seen) and c.digest_so_far == base64.b32encode(hashlib.sha1(seen).digest()).decode()
    text = b"".join(gzip.open(f).read() for f in glob.glob(f"{tmp_path}/b/*.warc.gz"))
    assert text.count(b"WARC-Type: revisit") == 3 and b"\r\nX: y" not in text
    assert warc.round_trip(pages.where("page_id < 0")).count() == 0
    whole = warc.round_trip(pages, f"file://{tmp_path}/c").collect()
    assert all(r.complete for r in whole) and {r.n_chunks for r in whole} == {1, len(chunks)}


def test_query_reads_chunk_rows(spark, tiny):
    df = queries.QUERIES["op7_warc"](spark, tiny)
    assert {"n_chunks", "complete"} <= set(df.columns) and df.where("NOT complete").isEmpty()
    assert "chunk" in df._jdf.queryExecution().executedPlan().toString()


def test_long_payloads_take_bounded_memory(tmp_path):
    block, times = bytes(range(256)) * 256, 200 * 16  # 200 MB in chunks
    digest = hashlib.sha1()
    for _ in range(times):
        digest.update(block)
    n = len(block) * times
    tracemalloc.start()
    archive = warc.Archive(f"file://{tmp_path}")
    warc.write_chunks(((7, "u", digest.hexdigest(), n, "response", None, i, block) for i in range(times)), archive)
    archive.close()
    with open(archive.done[0][0].removeprefix("file://"), "rb") as f:
        rows = total = 0
        for head, http, parts in warc.read_records(f):
            for row in warc.record_chunks(head, http, parts):
                rows, total = rows + 1, total + len(row[-1])
                assert len(row[-1]) <= warc.CHUNK and row[1] == rows - 1
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert total == n and row[-2] == base64.b32encode(digest.digest()).decode() and row[2] and peak < 4 << 20


def test_wrong_digests_are_refused(tmp_path):
    archive = warc.Archive(f"file://{tmp_path}")
    with pytest.raises(ValueError):
        warc.write_chunks(iter([(1, "u", "0" * 40, 3, "response", None, 0, b"abc")]), archive)
