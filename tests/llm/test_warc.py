import base64
import gzip
import hashlib
import io

import pytest
from progagg.llm import warc

ROWS = [(5, "http://a/é\r\nx", "<p>same</p>"), (2, "http://b", "<p>same</p>"), (3, None, ""), (4, "u", None), (7, "u", "ü" * 1_500_000), (None, "u", "<p>same</p>"), (2, "http://b", "<p>same</p>"), (9, "u", "tiny")]


def brute(min_bytes):
    first = {}
    for i, _, h in ROWS:
        if i is not None:
            first[h or ""] = min(i, first.get(h or "", i))
    out = []
    for i, _, h in ROWS:
        data = (h or "").encode()
        lead = first.get(h or "")
        again = i is not None and lead != i and len(data) >= min_bytes
        out.append((i, len(data), base64.b32encode(hashlib.sha1(data).digest()).decode(), "revisit" if again else "response", lead if again else None))
    return sorted(out, key=str)


@pytest.mark.parametrize("min_bytes", [0, 1])
def test_archives_give_back_records(spark, min_bytes):
    pages = spark.createDataFrame([(*r, 1) for r in ROWS], "page_id long, url string, html string, refers_to int")
    chunks = warc.read_archives(*warc.write_archives(pages, min_bytes))
    assert sorted([tuple(r) for r in warc.record_digests(chunks).collect()], key=str) == brute(min_bytes)
    long = sorted(chunks.where("page_id = 7").collect(), key=lambda r: r.chunk_no)
    assert len(long) == 3 and b"".join(r.chunk for r in long).decode() == "ü" * 1_500_000
    assert [r.is_last for r in long] == [False, False, True] and long[0].bytes_so_far == warc.CHUNK_BYTES
    assert chunks.where("page_id = 5").head().url == "http://a/é\r\nx"
    assert warc.read_archives(*warc.write_archives(pages.limit(0))).count() == 0


def test_broken_archives_are_refused():
    out = io.BytesIO()
    warc._record(out, 1, None, b"payload", None)
    plain = gzip.decompress(out.getvalue())
    assert list(warc.record_chunks(io.BytesIO(plain)))[0][-1] == b"payload"
    for bad in (plain.replace(b"payload", b"Payload"), plain[:-9], b"junk\r\n\r\n"):
        with pytest.raises((ValueError, TypeError)):
            list(warc.record_chunks(io.BytesIO(bad)))


def test_query(spark, sf):
    from progagg.llm.queries import queries

    pages = {r.page_id: (r.html or "").encode() for r in spark.read.parquet(f"{sf}/pages.parquet").collect()}
    rows = queries()["op8_warc_chunks"](spark, sf).collect()
    assert {r.page_id: (r.payload_bytes, r.payload_digest) for r in rows} == {k: (len(v), base64.b32encode(hashlib.sha1(v).digest()).decode()) for k, v in pages.items()}


def test_ids_that_repeat_keep_each_payload(spark):
    rows = [(1, "u", "shared"), (2, "u", "shared"), (2, "u", "own"), (0, "u", "early"), (2, "u", "early")]
    chunks = warc.read_archives(*warc.write_archives(spark.createDataFrame(rows, "page_id long, url string, html string")))
    got = sorted((r.page_id, r.record_type, r.refers_to or 0, bytes(r.chunk)) for r in chunks.collect())
    assert got == [(0, "response", 0, b"early"), (1, "response", 0, b"shared"), (2, "response", 0, b"own"), (2, "revisit", 0, b""), (2, "revisit", 1, b"")]


def test_repeated_ids_and_payloads_make_a_record_a_row(spark):
    rows = [(0, "u", "A"), (1, "u", "B"), (2, "u", "A"), (2, "u", "B"), (2, "u", "A2")]
    chunks = warc.read_archives(*warc.write_archives(spark.createDataFrame(rows, "page_id long, url string, html string")))
    got = sorted((r.page_id, r.record_type, -1 if r.refers_to is None else r.refers_to, bytes(r.chunk)) for r in chunks.collect())
    assert got == [(0, "response", -1, b"A"), (1, "response", -1, b"B"), (2, "response", -1, b"A2"), (2, "revisit", 0, b""), (2, "revisit", 1, b"")]


def test_query_makes_the_chunks(spark, sf, monkeypatch):
    from progagg.llm.queries import queries

    seen, real = [], warc.read_archives
    monkeypatch.setattr(warc, "read_archives", lambda *a, **b: seen.append(real(*a, **b)) or seen[-1])
    queries()["op8_warc_chunks"](spark, sf)
    assert seen[0].where("record_type = 'response' and chunk is null").count() == 0
