"""WARC archives as a chunked record table.

Writing: one gzip member per record; a payload goes through the compressor in bounded slices.
Reading: rows of (record identifier, chunk number) with the digest so far, made while the member is
inflated, so neither side ever holds a whole record beside the row it came from.
"""

from __future__ import annotations

import hashlib
import re
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearkeys import scratch

CHUNK_BYTES = 1 << 20
REVISIT_BYTES = 100
# Fixed values of the archive format.
VERSION = "WARC/1.1"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
HTTP = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"
DATE = "2024-01-01T00:00:00Z"

CHUNKS = (
    "archive string, record_offset long, record_id string, record_type string, target_uri string, refers_to string, "
    "header_digest string, header_bytes long, chunk_no long, chunk_bytes long, bytes_so_far long, digest_so_far string, last boolean, data binary"
)


def _filesystem(uri: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(re.sub(r"^s3[an]://", "s3://", uri))


def _header(fields: dict[str, str | None], length: int) -> bytes:
    lines = [VERSION, *(f"{k}: {v}" for k, v in fields.items() if v is not None), f"Content-Length: {length}"]
    return ("\r\n".join(lines) + "\r\n\r\n").encode()


def _line_safe(url: str | None) -> str | None:
    return None if url is None else url.replace("%", "%25").replace("\r", "%0D").replace("\n", "%0A")


def record_uri(page: object) -> str:
    return f"<urn:page:{'none' if page is None else page}>"


def write_record(out, page: object, url: str | None, payload: memoryview, digest: str, refers_to: object = None, *, level: int = 1) -> int:
    """Append one record as its own gzip member; returns the compressed size."""
    revisit = refers_to is not None
    fields = {
        "WARC-Type": "revisit" if revisit else "response", "WARC-Record-ID": record_uri(page), "WARC-Date": DATE,
        "WARC-Target-URI": _line_safe(url), "WARC-Payload-Digest": f"sha256:{digest}", "WARC-Payload-Length": str(len(payload)),
        "WARC-Refers-To": record_uri(refers_to) if revisit else None, "WARC-Profile": PROFILE if revisit else None,
        "Content-Type": "application/http;msgtype=response",
    }
    zip_, size = zlib.compressobj(level, zlib.DEFLATED, 31), 0
    body = payload[:0] if revisit else payload

    def parts() -> Iterator[bytes]:
        yield zip_.compress(_header(fields, len(HTTP) + len(body)) + HTTP)
        for i in range(0, len(body), CHUNK_BYTES):
            yield zip_.compress(body[i : i + CHUNK_BYTES])
        yield zip_.compress(b"\r\n\r\n")
        yield zip_.flush()

    for part in parts():
        out.write(part)
        size += len(part)
    return size


def write_archives(
    pages: DataFrame, folder: str, *, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html", shared_bytes: int = REVISIT_BYTES
) -> DataFrame:
    """Write every row as a record under ``folder`` (a shared path); returns the manifest table.

    Rows with equal payloads of at least ``shared_bytes`` bytes refer to the one with the least id, which
    is a response (so are repeated rows of that very id); others are all responses.  A null payload
    is empty, a null url leaves its header out, a null id is written as ``none`` and is never referred
    to.  Each task writes a file of its own name and lists it in the manifest only when it is complete,
    so files of failed attempts are never read.  An empty table gives an empty manifest; other columns are
    not read, whatever their names.
    """
    payload = F.coalesce(F.col(payload_col).cast("binary"), F.lit(b""))
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).alias("url"), payload.alias("payload"))
    rows = rows.withColumn("digest", F.sha2("payload", 256))
    known = rows.filter((F.octet_length("payload") >= shared_bytes) & F.col("page_id").isNotNull()).select("page_id", "digest")
    first = known.groupBy("digest").agg(F.min("page_id").alias("first_id"), F.count("*").alias("n")).filter("n > 1").drop("n")
    refers = known.join(first, "digest").filter("page_id <> first_id").distinct()
    full = rows.join(refers, ["page_id", "digest"], "left")

    def run(batches):
        fs, base = _filesystem(folder)
        fs.create_dir(base, recursive=True)
        name = f"part-{uuid.uuid4().hex}.warc.gz"
        out, count, size = None, 0, 0
        for batch in batches:
            if out is None and batch.num_rows:
                out = fs.open_output_stream(f"{base}/{name}", compression=None)
            data = batch.column("payload")
            for i, (page, url, digest, ref) in enumerate(zip(*(batch.column(c).to_pylist() for c in ("page_id", "url", "digest", "first_id")))):
                size += write_record(out, page, url, memoryview(data[i].as_buffer()), digest, ref)
                count += 1
        if out is not None:
            out.close()
            yield pa.RecordBatch.from_pylist([{"archive": f"{folder}/{name}", "records": count, "bytes": size}])

    made = full.select("page_id", "url", "payload", "digest", "first_id").mapInArrow(run, "archive string, records long, bytes long")
    return scratch.table(made, "manifest")


def _line(buffer: bytearray) -> int:
    return buffer.find(b"\r\n\r\n")


def read_archive(stream, name: str, *, chunk_bytes: int = CHUNK_BYTES, data: bool = True) -> Iterator[dict]:
    """Chunk rows of one archive; holds one chunk and one read block at a time."""
    raw, offset = b"", 0

    def more() -> bytes:
        nonlocal raw
        if not raw:
            raw = stream.read(CHUNK_BYTES)
        return raw

    while more():
        start, zip_ = offset, zlib.decompressobj(31)

        def inflate(most: int) -> bytes:
            nonlocal raw, offset
            while not zip_.eof:
                if not zip_.unconsumed_tail and not more():
                    raise EOFError(f"{name}: record at {start} is cut short")
                block = zip_.unconsumed_tail or raw
                if not zip_.unconsumed_tail:
                    offset += len(raw)
                    raw = b""
                got = zip_.decompress(block, most)
                if zip_.eof:
                    raw = zip_.unused_data
                    offset -= len(raw)
                if got:
                    return got
            return b""

        head = bytearray()
        while (end := _line(head)) < 0:
            block = inflate(4096)
            if not block:
                raise ValueError(f"{name}: no header at {start}")
            head += block
        lines = head[:end].decode().split("\r\n")
        if not lines[0].startswith("WARC/"):
            raise ValueError(f"{name}: no record at {start}")
        fields = {k.lower(): v for k, _, v in (x.partition(": ") for x in lines[1:])}
        left = int(fields["content-length"])
        pending = head[end + 4 :]
        while (at := _line(pending)) < 0:
            pending += inflate(4096)
        left -= at + 4
        del pending[: at + 4]
        sha, total, number = hashlib.sha256(), 0, 0
        base = {
            "archive": name, "record_offset": start, "record_id": fields["warc-record-id"], "record_type": fields["warc-type"],
            "target_uri": fields.get("warc-target-uri"), "refers_to": fields.get("warc-refers-to"),
            "header_digest": fields["warc-payload-digest"].partition(":")[2], "header_bytes": int(fields["warc-payload-length"]),
        }
        while True:
            want = min(chunk_bytes, left)
            while len(pending) < want:
                block = inflate(want - len(pending))
                if not block:
                    raise EOFError(f"{name}: payload at {start} is cut short")
                pending += block
            part = bytes(pending[:want])
            del pending[:want]
            sha.update(part)
            total += want
            left -= want
            yield base | {
                "chunk_no": number, "chunk_bytes": want, "bytes_so_far": total, "digest_so_far": sha.hexdigest(), "last": left == 0, "data": part if data else None,
            }
            number += 1
            if left == 0:
                break
        while inflate(4096):
            pass


def read_chunks(manifest: DataFrame, *, chunk_bytes: int = CHUNK_BYTES, data: bool = True) -> DataFrame:
    """The chunked record table of all archives in ``manifest``, one task an archive; ``data=False`` leaves the bytes out.

    A null or empty payload is one chunk of no bytes, a long one many; repeated records give repeated rows; an
    empty manifest gives no rows; other columns of the manifest are not read.
    """
    names = [f.split()[0] for f in CHUNKS.split(", ")]
    fields = manifest.sparkSession.createDataFrame([], CHUNKS).schema
    types = {"string": pa.string(), "bigint": pa.int64(), "boolean": pa.bool_(), "binary": pa.binary()}
    schema = pa.schema([(n, types[fields[n].dataType.simpleString()]) for n in names])

    def run(batches):
        for batch in batches:
            for archive in batch.column("archive").to_pylist():
                fs, path = _filesystem(archive)
                with fs.open_input_stream(path, compression=None) as stream:
                    rows, held = [], 0
                    for row in read_archive(stream, archive, chunk_bytes=chunk_bytes, data=data):
                        rows.append(row)
                        held += row["chunk_bytes"] if data else 0
                        if held >= 8 * CHUNK_BYTES or len(rows) >= 4096:
                            yield pa.RecordBatch.from_pylist(rows, schema)
                            rows, held = [], 0
                    if rows:
                        yield pa.RecordBatch.from_pylist(rows, schema)

    # a fixed number of ranges, which adaptive execution does not put together however small the manifest is
    names = manifest.select("archive").filter("archive is not null")
    return names.repartitionByRange(max(1, names.count()), "archive").mapInArrow(run, CHUNKS)


def payload_table(chunks: DataFrame) -> DataFrame:
    """One row per record: its full length and digest; stops the job where bytes and header disagree.

    Only the last chunk of a record is needed; ids that are no numbers are null; repeated records stay
    repeated; an empty table gives an empty result; other columns are not read.
    """
    ends = chunks.filter("last")
    page = F.expr("try_cast(regexp_extract({}, ':([^:>]*)>$', 1) as bigint)".format("record_id"))
    refers = F.expr("try_cast(regexp_extract(refers_to, ':([^:>]*)>$', 1) as bigint)")
    good = (F.col("record_type") == "revisit") | ((F.col("digest_so_far") == F.col("header_digest")) & (F.col("bytes_so_far") == F.col("header_bytes")))
    return ends.select(
        page.alias("page_id"), F.col("header_bytes").alias("payload_bytes"),
        F.when(good, F.col("header_digest")).otherwise(F.raise_error(F.concat(F.lit("damaged record "), F.col("record_id")))).alias("payload_digest"),
        "record_type", refers.alias("refers_to"),
    )
