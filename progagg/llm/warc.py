"""WARC archives of pages, read back as a table of record chunks with running digests."""

from __future__ import annotations

import base64
import gzip
import hashlib
import io
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from progagg.llm.common import open_fs, read_tasks, scratch, small_batches
from progagg.llm.shingles import arrow_buffers

CHUNK_BYTES = 1 << 20
GZIP_LEVEL = 5
RECORD_DATE = "1970-01-01T00:00:00Z"  # a fixed date: archives of equal tables are equal
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
INDEX_SCHEMA = "file string, n_records long"
CHUNK_SCHEMA = "page_id long, record_type string, refers_to long, url string, chunk_no long, is_last boolean, bytes_so_far long, digest_so_far string, chunk binary"


def payload_digest(sha1) -> str:
    """Bare upper-case base32 of a SHA-1 state."""
    return base64.b32encode(sha1.digest()).decode()


def _payload_keys() -> list:
    payload = F.encode(F.coalesce("html", F.lit("")), "UTF-8")
    return [F.sha2(payload, 256).alias("sha"), F.octet_length(payload).alias("n")]


def revisits(pages: DataFrame, min_bytes: int = 0) -> DataFrame:
    """(page_id, sha, n, refers_to) of every row whose payload another row with a smaller id has.

    Payloads are matched by SHA-256 and length; only these travel. Payloads
    under ``min_bytes`` never match; rows with a null id are always responses.
    """
    keyed = pages.where("page_id is not null").select("page_id", *_payload_keys()).where(F.col("n") >= min_bytes)
    shared = keyed.groupBy("sha", "n").agg(F.min("page_id").alias("refers_to"), F.count(F.lit(1)).alias("copies")).where("copies > 1")
    return keyed.join(shared, ["sha", "n"]).where("page_id > refers_to").select("page_id", "sha", "n", "refers_to").distinct()


def _record(out, page_id: int | None, url: str | None, payload, refers_to: int | None) -> None:
    """One gzip member: record header, HTTP header and, for a response, the payload chunk by chunk; ``payload`` is any buffer of bytes, never copied whole."""
    payload = memoryview(payload)
    name = "null" if page_id is None else str(page_id)
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    kept = payload if refers_to is None else payload[:0]
    head = [
        "WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: <urn:x-page:{name}>", f"WARC-Date: {RECORD_DATE}",
        f"WARC-Payload-Digest: sha1:{payload_digest(hashlib.sha1(payload))}", "Content-Type: application/http; msgtype=response", f"Content-Length: {len(http) + len(kept)}",
    ]
    if url is not None:
        head.append("WARC-Target-URI: " + "".join(c if 32 < ord(c) < 127 and c != "%" else "".join(f"%{b:02X}" for b in c.encode()) for c in url))
    if refers_to is not None:
        head += [f"WARC-Profile: {REVISIT_PROFILE}", f"WARC-Refers-To: <urn:x-page:{refers_to}>"]
    z = zlib.compressobj(GZIP_LEVEL, zlib.DEFLATED, 31)
    out.write(z.compress("\r\n".join(head).encode() + b"\r\n\r\n" + http))
    for at in range(0, len(kept), CHUNK_BYTES):
        out.write(z.compress(kept[at : at + CHUNK_BYTES]))
    out.write(z.compress(b"\r\n\r\n") + z.flush())


def write_archives(pages: DataFrame, min_bytes: int = 0, folder: str | None = None) -> tuple[str, DataFrame]:
    """Write one record per row; (folder, index of the committed files).

    Null html is an empty payload, null url leaves the header out. Rows that
    repeat an id and payload give records of the same kind; an id may repeat
    with other payloads. A task writes under
    a name of its own; only files that the committed index lists count.
    """
    spark = pages.sparkSession
    folder = folder or scratch(spark, "warc")
    rows = pages.select("page_id", "url", F.coalesce("html", F.lit("")).alias("html"), *_payload_keys()).join(revisits(pages, min_bytes), ["page_id", "sha", "n"], "left")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, root = open_fs(folder)
        name, out, n = f"pages-{uuid.uuid4().hex}.warc.gz", None, 0
        for b in batches:
            offsets, data = arrow_buffers(b.column("html"))
            spans = zip(offsets[:-1].tolist(), offsets[1:].tolist())
            for page_id, url, refers_to, (lo, hi) in zip(*[b.column(c).to_pylist() for c in ("page_id", "url", "refers_to")], spans):
                if out is None:
                    fs.create_dir(root, recursive=True)
                    out = fs.open_output_stream(f"{root}/.{name}")
                _record(out, page_id, url, data[lo:hi], refers_to)
                n += 1
        if out is not None:
            out.close()
            fs.move(f"{root}/.{name}", f"{root}/{name}")
            yield pa.RecordBatch.from_pydict({"file": [name], "n_records": [n]})

    with small_batches(spark):
        rows.mapInArrow(run, INDEX_SCHEMA).write.parquet(f"{folder}/index")
    return folder, spark.read.schema(INDEX_SCHEMA).parquet(f"{folder}/index")


def _header(stream) -> tuple[str, dict[str, str]] | None:
    first = stream.readline()
    if not first:
        return None
    fields = {}
    while (line := stream.readline().rstrip(b"\r\n")):
        key, _, value = line.partition(b": ")
        fields[key.decode().lower()] = value.decode()
    return first.decode().strip(), fields


def _page(urn: str | None) -> int | None:
    name = (urn or "").removeprefix("<urn:x-page:").removesuffix(">")
    return int(name) if name not in ("", "null") else None


def record_chunks(stream) -> Iterator[tuple]:
    """Chunk rows of every record of one archive; holds one chunk at a time.

    Each row carries the length and digest of the payload up to its end, so
    the last row of a record has those of the whole payload. A revisit has one
    row without bytes; its length and digest are those that it states.
    """
    from urllib.parse import unquote

    while (head := _header(stream)) is not None:
        version, fields = head
        if not version.startswith("WARC/"):
            raise ValueError(f"not a record: {version[:40]!r}")
        at = stream.tell()
        _, http = _header(stream)
        left = int(fields["content-length"]) - (stream.tell() - at)
        url = fields.get("warc-target-uri")
        common = (_page(fields["warc-record-id"]), fields["warc-type"], _page(fields.get("warc-refers-to")), None if url is None else unquote(url))
        stated = fields["warc-payload-digest"].removeprefix("sha1:")
        if fields["warc-type"] == "revisit":
            yield (*common, 0, True, int(http["content-length"]), stated, b"")
        else:
            sha, done, k = hashlib.sha1(), 0, 0
            while True:
                part = stream.read(min(CHUNK_BYTES, left - done))
                done += len(part)
                sha.update(part)
                last = done == left
                if not part and not last:
                    raise ValueError("the archive ends inside a record")
                digest = payload_digest(sha)
                if last and (digest != stated or done != int(http["content-length"])):
                    raise ValueError("a payload differs from its digest or length")
                yield (*common, k, last, done, digest, part)
                k += 1
                if last:
                    break
        if stream.read(4) != b"\r\n\r\n":
            raise ValueError("a record has no end")


def read_archives(folder: str, index: DataFrame, with_chunks: bool = True) -> DataFrame:
    """The record table: one row per record and chunk. Without ``with_chunks`` the bytes stay out of the rows."""
    kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.bool_(), pa.int64(), pa.string(), pa.binary()]
    names = [c.split(" ")[0] for c in CHUNK_SCHEMA.split(", ")]

    def frame(rows: list[tuple]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, root = open_fs(folder)
        for b in batches:
            for name in b.column("file").to_pylist():
                with fs.open_input_stream(f"{root}/{name}") as raw, gzip.GzipFile(fileobj=raw) as plain, io.BufferedReader(plain, CHUNK_BYTES) as stream:
                    rows, held = [], 0
                    for row in record_chunks(stream):
                        rows.append(row if with_chunks else (*row[:-1], None))
                        held += len(rows[-1][-1] or b"") + 200
                        if held > 8 * CHUNK_BYTES:
                            yield frame(rows)
                            rows, held = [], 0
                    if rows:
                        yield frame(rows)

    return index.repartition(read_tasks(index), F.col("file")).mapInArrow(run, CHUNK_SCHEMA)


def record_digests(chunks: DataFrame) -> DataFrame:
    """Per record, from its last chunk: page_id, payload_bytes, payload_digest, record_type, refers_to."""
    return chunks.where("is_last").select("page_id", F.col("bytes_so_far").alias("payload_bytes"), F.col("digest_so_far").alias("payload_digest"), "record_type", "refers_to")
