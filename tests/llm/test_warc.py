"""Round trips, SQL-free brute force, broken archives, odd rows."""

import io

import pytest

from gramlens.llm.common import Workspace
from gramlens.llm.warc import ArchiveWriter, digest_of, make_dictionary, read_archives, read_bytes, record_bytes, round_trip, write_archives


def archive(records, dictionary=b""):
    out = io.BytesIO()
    w = ArchiveWriter(out, dictionary)
    for r in records:
        w.add(r)
    return out.getvalue()


def test_one_frame_per_record_with_dictionary():
    samples = [f"<html><body><p>paragraph number {i} of page {i * 7}</p></body></html>".encode() * 20 for i in range(300)]
    dictionary = make_dictionary(samples)
    assert dictionary
    records = [record_bytes(i, f"http://a.example/{i}\r\nX: y", s, digest_of(s), None) for i, s in enumerate(samples)]
    got = read_bytes(archive(records, dictionary))
    assert [r["payload"] for r in got] == samples and got[1]["url"] == "http://a.example/1%0D%0AX:%20y"
    assert read_bytes(archive([])) == []


@pytest.mark.parametrize("harm", [lambda d: d[8:], lambda d: d[:-3], lambda d: d[:60] + bytes([d[60] ^ 255]) + d[61:], lambda d: d[:6]])
def test_broken_archives_are_refused(harm):
    data = archive([record_bytes(1, None, b"x" * 500, digest_of(b"x" * 500), None)])
    with pytest.raises(ValueError):
        read_bytes(harm(data))


@pytest.mark.parametrize("record", [b"HTTP/1.1\r\n\r\n", record_bytes(1, None, b"abc", digest_of(b"abd"), None), record_bytes(1, None, b"abc", digest_of(b"abc"), None)[:-1], record_bytes(1, None, b"abc", digest_of(b"abc"), None).replace(b"Payload-Length: 3", b"Payload-Length: 4")])
def test_invalid_records_are_refused(record):
    with pytest.raises(ValueError):
        read_bytes(archive([record]))


def expected(rows, least=0):
    data = [(i, (h or "").encode()) for i, _, h in rows]
    most = {}
    for i, p in data:
        if i is not None:
            most[p] = max(most.get(p, i), i)
    return sorted((str(i), len(p), digest_of(p), "response" if i is None or len(p) < least or most[p] == i else "revisit", None if i is None or len(p) < least or most[p] == i else most[p]) for i, p in data)


@pytest.mark.parametrize("least", [0, 4])
def test_rows(spark, least):
    rows = [(1, "u", "same text"), (2, None, "same text"), (9, "u", "same text"), (9, "u", "same text"), (3, "u", None), (4, "u", ""), (5, "u", "é"), (None, "u", "same text"), (6, "x", "é" * 60_000), (7, "x", "ab"), (8, "x", "ab")]
    pages = spark.createDataFrame([(*r, "z") for r in rows], "page_id long, url string, html string, payload string")
    got = sorted((str(r.page_id), r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in round_trip(pages, least).collect())
    assert got == expected(rows, least)
    assert round_trip(pages.limit(0)).count() == 0


def test_table(spark, sf):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    rows = [(r.page_id, r.url, r.html) for r in pages.collect()]
    space = Workspace(spark, "test")
    manifest = write_archives(pages, space, archive_bytes=20_000)
    assert manifest.count() > 1
    back = {r.page_id: bytes(r.payload).decode() for r in read_archives(manifest).filter("record_type = 'response'").collect()}
    assert back == {i: h for i, _, h in rows if i in back} and len(back) == len({h for *_, h in rows})
