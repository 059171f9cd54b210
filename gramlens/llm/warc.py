"""Zstandard-compressed WARC archives with a shared dictionary, written and read back.

An archive begins with a skippable frame that holds the dictionary; then each record is one frame compressed with
it. The reader loads the dictionary from that leading frame, decodes one frame per record and validates headers,
lengths and digests; anything malformed raises ValueError with the archive's name.

Records with equal payloads of at least `least` bytes are written once as a response, by the row with the largest
id; the others revisit it. Rows that tie for the largest id are all responses. Rows with a null id are responses
and nothing revisits them. A null payload is empty. An empty table gives no archive and no rows. Other columns of
the input are ignored.

Archives are cut at `archive_bytes`; names are unique to the attempt of a task, and only archives listed in the
manifest, which Spark commits, are read. So a lost executor leaves unread files, never wrong rows.
"""

from __future__ import annotations

import base64
import hashlib
import io
import re
import struct
import uuid
from collections.abc import Iterator

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, functions as F

from gramlens.llm.common import Workspace
from gramlens.llm.native import HOT_SHARE

SKIPPABLE = 0x184D2A5D
_ZSTD = b"\x28\xb5\x2f\xfd"
#: Bounds of the dictionary and of the sample that it is made from.
DICT_BYTES, SAMPLE_ROWS, SAMPLE_CHARS = 64 << 10, 400, 8 << 10
ARCHIVE_BYTES = 16 << 20
_DATE = "2000-01-01T00:00:00Z"


def digest_of(payload: bytes) -> str:
    """Bare upper-case base32 SHA-1."""
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def make_dictionary(samples: list[bytes]) -> bytes:
    """A trained dictionary, or an empty one where there is too little to train on."""
    try:
        return zstandard.train_dictionary(DICT_BYTES, samples).as_bytes()
    except zstandard.ZstdError:
        return b""


def open_fs(where: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(where) if "://" in where or where.startswith("file:") else (fs.LocalFileSystem(), where)


def record_bytes(page: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None) -> bytes:
    """One WARC record; with refers_to a revisit, which has no block."""
    head = [("WARC-Type", "response" if refers_to is None else "revisit"), ("WARC-Record-ID", f"<urn:page:{'none' if page is None else page}>"), ("WARC-Date", _DATE)]
    if url:
        head.append(("WARC-Target-URI", re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m.group()):02X}", url)))
    head += [("WARC-Payload-Digest", f"sha1:{digest}"), ("WARC-Payload-Length", str(len(payload)))]
    if refers_to is None:
        block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload) + payload
        head.append(("Content-Type", "application/http; msgtype=response"))
    else:
        block = b""
        head += [("WARC-Refers-To", f"<urn:page:{refers_to}>"), ("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")]
    head.append(("Content-Length", str(len(block))))
    return "\r\n".join(["WARC/1.1", *(f"{k}: {v}" for k, v in head), "", ""]).encode() + block + b"\r\n\r\n"


class ArchiveWriter:
    """Frames behind a leading dictionary frame, to a stream."""

    def __init__(self, out, dictionary: bytes):
        self.out, self.bytes, self.records = out, 0, 0
        body = zstandard.ZstdCompressor(level=9).compress(dictionary) if dictionary else b""
        self._put(struct.pack("<II", SKIPPABLE, len(body)) + body)
        given = {"dict_data": zstandard.ZstdCompressionDict(dictionary)} if dictionary else {}
        self.frames = zstandard.ZstdCompressor(level=3, write_checksum=True, **given)

    def _put(self, data: bytes) -> None:
        self.out.write(data)
        self.bytes += len(data)

    def add(self, record: bytes) -> None:
        self._put(self.frames.compress(record))
        self.records += 1


def read_frames(stream, chunk: int = 1 << 20) -> Iterator[bytes]:
    """The contents of each frame behind the dictionary frame; holds one frame and one chunk at a time."""
    lead = stream.read(8)
    if len(lead) != 8 or struct.unpack("<II", lead)[0] != SKIPPABLE:
        raise ValueError("no leading dictionary frame")
    size = struct.unpack("<II", lead)[1]
    body = stream.read(size)
    if len(body) != size:
        raise ValueError("dictionary cut short")
    if body.startswith(_ZSTD):
        body = zstandard.ZstdDecompressor().decompressobj().decompress(body)
    given = {"dict_data": zstandard.ZstdCompressionDict(body)} if body else {}
    decoder = zstandard.ZstdDecompressor(**given)
    rest = b""
    while rest := rest or stream.read(chunk):
        frame, parts = decoder.decompressobj(), []
        while not frame.eof:
            if not rest and not (rest := stream.read(chunk)):
                raise ValueError("frame cut short")
            try:
                parts.append(frame.decompress(rest))
            except zstandard.ZstdError as e:
                raise ValueError(f"broken frame: {e}") from e
            rest = frame.unused_data if frame.eof else b""
        yield b"".join(parts)


def _headers(data: bytes) -> tuple[str, dict[str, str], bytes]:
    head, gap, body = data.partition(b"\r\n\r\n")
    if not gap:
        raise ValueError("header doesn't end")
    first, *lines = head.decode("utf-8").split("\r\n")
    fields = {}
    for line in lines:
        name, colon, value = line.partition(":")
        if not colon or not name.strip() or name.lower() in fields:
            raise ValueError(f"bad header line {line[:80]!r}")
        fields[name.lower()] = value.strip()
    return first, fields, body


_PAGE = re.compile(r"<urn:page:(none|-?[0-9]+)>")


def parse_record(data: bytes) -> dict:
    """A record's fields, after its version, headers, lengths and digest have been validated."""
    version, head, rest = _headers(data)
    if not version.startswith("WARC/1."):
        raise ValueError(f"not a WARC record: {version[:40]!r}")
    length = head.get("content-length", "")
    if not length.isdigit() or len(rest) != int(length) + 4 or not rest.endswith(b"\r\n\r\n"):
        raise ValueError("Content-Length doesn't fit the block")
    kind, ident = head.get("warc-type"), _PAGE.fullmatch(head.get("warc-record-id", ""))
    digest = head.get("warc-payload-digest", "")
    size = head.get("warc-payload-length", "")
    if kind not in ("response", "revisit") or not ident or not digest.startswith("sha1:") or not size.isdigit():
        raise ValueError(f"headers missing or wrong in {head}")
    page = lambda m: None if m.group(1) == "none" else int(m.group(1))
    out = {"page_id": page(ident), "payload_bytes": int(size), "payload_digest": digest[5:], "record_type": kind, "refers_to": None, "url": head.get("warc-target-uri"), "payload": None}
    if kind == "response":
        _, inner, payload = _headers(rest[:-4])
        if inner.get("content-length") != str(len(payload)) or len(payload) != int(size) or digest_of(payload) != digest[5:]:
            raise ValueError("payload doesn't fit its length or digest")
        return out | {"payload": payload}
    refers = _PAGE.fullmatch(head.get("warc-refers-to", ""))
    if not refers:
        raise ValueError("revisit without WARC-Refers-To")
    return out | {"refers_to": page(refers)}


def write_archives(pages: DataFrame, space: Workspace, least: int = 0, archive_bytes: int = ARCHIVE_BYTES,
                   page_id: str = "page_id", url: str = "url", payload: str = "html") -> DataFrame:
    """Write all rows to archives in the workspace; the manifest (path, n_records, n_bytes) is what counts."""
    rows = pages.select(F.col(page_id).cast("bigint").alias("page_id"), F.col(url).cast("string").alias("url"),
                        F.coalesce(F.col(payload).cast("string"), F.lit("")).cast("binary").alias("payload")).withColumn("sha", F.unhex(F.sha1("payload")))
    # Sums by digest are combined before the shuffle, so a payload that a third of all rows share costs no more than a rare one.
    counted = rows.groupBy("sha").agg(F.max("page_id").alias("keeper"), F.count("*").alias("n"), F.count("page_id").alias("named"), F.first(F.octet_length("payload")).alias("size"))
    digests = space.keep(counted, "digests")
    dictionary = make_dictionary(_sample(rows, digests))
    root = f"{space.root}/archives"

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, base = open_fs(root)
        fs.create_dir(base, recursive=True)
        writer = name = None
        done = []

        def close():
            writer.out.close()
            done.append((f"{root}/{name}", writer.records, writer.bytes))

        for batch in batches:
            ids, urls, keepers, payloads = (batch.column(c) for c in ("page_id", "url", "keeper", "payload"))
            for i in range(batch.num_rows):
                if writer is None:
                    name = f"{uuid.uuid4().hex}.warc.zst"
                    writer = ArchiveWriter(fs.open_output_stream(f"{base}/{name}", compression=None), dictionary)
                page, keeper, data = ids[i].as_py(), keepers[i].as_py(), payloads[i].as_py()
                writer.add(record_bytes(page, urls[i].as_py(), data, digest_of(data), keeper if keeper is not None and page is not None and page != keeper else None))
                if writer.bytes >= archive_bytes:
                    close()
                    writer = None
        if writer is not None:
            close()
        if done:
            yield pa.RecordBatch.from_arrays([pa.array([d[k] for d in done]) for k in range(3)], names=["path", "n_records", "n_bytes"])

    # Payloads that stand alone join nothing; of the others, hot ones are told by a broadcast and not shuffled.
    again = digests.filter((F.col("named") > 1) & (F.col("size") >= least)).select("sha", "n", "keeper")
    total = digests.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    hot = F.col("n") > total / HOT_SHARE
    few = F.broadcast(again.filter(hot).select("sha", F.col("keeper").alias("most")))
    marked = rows.join(few, "sha", "left")
    rest = marked.filter("most is null").drop("most").join(again.filter(~hot).select("sha", F.col("keeper").alias("most")), "sha", "left")
    marked = marked.filter("most is not null").unionByName(rest).select("page_id", "url", "payload", F.col("most").alias("keeper"))
    return space.keep(marked.mapInArrow(write, "path string, n_records bigint, n_bytes bigint"), "manifest")


def _sample(rows: DataFrame, digests: DataFrame) -> list[bytes]:
    """The openings of SAMPLE_ROWS different payloads, those with the smallest hashes; what reaches the driver doesn't grow with the table.

    Digests below a share that holds twice the wanted number are sorted; then one row of each chosen payload is read.
    """
    share = min(1.0, 2 * SAMPLE_ROWS / max(1, digests.count()))
    h = F.xxhash64("sha")
    chosen = digests.filter((F.shiftrightunsigned(h, 1) / F.lit(float(1 << 63))) < share).select("sha", "keeper").orderBy(h, "sha").limit(SAMPLE_ROWS)
    same = F.col("page_id").eqNullSafe(F.col("keeper")) & (F.col("sha") == F.col("chosen"))
    found = rows.join(F.broadcast(chosen.select(F.col("sha").alias("chosen"), "keeper")), same).dropDuplicates(["sha"]).select("sha", F.expr(f"substring(payload, 1, {SAMPLE_CHARS})").alias("head"))
    return [bytes(r.head) for r in sorted(found.collect(), key=lambda r: bytes(r.sha))]


RECORDS = "page_id bigint, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint, url string, payload binary"


def read_archives(manifest: DataFrame, with_payload: bool = True) -> DataFrame:
    """The records of the archives in a manifest, one task reading whole archives of bounded size."""
    names = [f.split()[0] for f in RECORDS.split(", ")]
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.binary()]

    def batch_of(rows: list[dict]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([r[n] for r in rows], k) for n, k in zip(names, kinds)], names=names)

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, expected in zip(batch.column("path").to_pylist(), batch.column("n_records").to_pylist()):
                fs, where = open_fs(path)
                rows, held, seen = [], 0, 0
                with fs.open_input_stream(where, compression=None) as stream:
                    try:
                        for frame in read_frames(stream):
                            record = parse_record(frame)
                            if not with_payload:
                                record["payload"] = None
                            rows.append(record)
                            held += len(frame) if with_payload else 200
                            seen += 1
                            if held > 4 << 20:
                                yield batch_of(rows)
                                rows, held = [], 0
                    except ValueError as e:
                        raise ValueError(f"{path}, record {seen}: {e}") from e
                if seen != expected:
                    raise ValueError(f"{path}: {seen} records, the manifest has {expected}")
                if rows:
                    yield batch_of(rows)

    spread = manifest.repartition(manifest.sparkSession.sparkContext.defaultParallelism, "path")
    return spread.mapInArrow(read, RECORDS)


def round_trip(pages: DataFrame, least: int = 0) -> DataFrame:
    """Write the pages to archives and read them back: one row per page, without payloads."""
    space = Workspace(pages.sparkSession, "warc")
    return read_archives(write_archives(pages, space, least), with_payload=False).drop("payload", "url")


def read_bytes(data: bytes) -> list[dict]:
    """All records of one archive held in memory."""
    return [parse_record(f) for f in read_frames(io.BytesIO(data), 64)]
