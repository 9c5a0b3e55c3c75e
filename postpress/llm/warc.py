"""WARC archives: a writer with revisit records and a sequential reader.

The reader treats an archive as a run of gzip members, one record each: members are inflated by pieces,
records are framed by their Content-Length, and payload digests are verified. Payloads of at least
`min_revisit_bytes` that occur again become revisit records that name the record with the largest id.

Null payloads are empty; rows with a null id are written too and sort before all others. Equal rows are
separate records. An empty table gives no archive and no rows; other columns of the input are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import re
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import column, fresh_path, materialise, open_fs, text_column, write_file

#: Bytes of an archive after which the writer begins another.
ARCHIVE_BYTES = 64 << 20
#: Parts that the rows of one digest are dealt into.
SALTS = 16
MANIFEST = "folder string, file string, records long, bytes long"
RECORDS = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, url string"
#: A fixed date, so that equal tables give equal archives.
DATE = "2020-01-01T00:00:00Z"


class DigestError(ValueError):
    """A payload doesn't have the digest that its record states."""


def _b32(hexa: str) -> str:
    return base64.b32encode(bytes.fromhex(hexa)).decode()


def member(page_id, url: str, payload: bytes, digest: str, refers_to) -> bytes:
    """One record as a gzip member of its own. A revisit has an HTTP head and no payload."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    kind = "response" if refers_to is None else "revisit"
    block = http + (payload if refers_to is None else b"")
    lines = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:page:{page_id}>", f"WARC-Date: {DATE}", f"WARC-Target-URI: {url}", f"WARC-Payload-Digest: sha1:{_b32(digest)}"]
    if refers_to is not None:
        lines += [f"WARC-Refers-To: <urn:page:{refers_to}>", "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"]
    lines += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    record = "\r\n".join(lines).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"
    deflate = zlib.compressobj(4, zlib.DEFLATED, 31)
    return deflate.compress(record) + deflate.flush()


def read_members(stream, piece: int = 1 << 20, step: int = 1 << 14) -> Iterator[bytes]:
    """Inflate one gzip member after another, from pieces of the file.

    A piece is fed in steps: what is left of a step behind a member's end is copied, never what is left of the piece.
    """
    inflate, got = zlib.decompressobj(31), []
    while data := stream.read(piece):
        at, view = 0, memoryview(data)
        while at < len(data):
            part = view[at : at + step]
            got.append(inflate.decompress(part))
            at += len(part)
            if inflate.eof:
                at -= len(inflate.unused_data)
                yield b"".join(got)
                inflate, got = zlib.decompressobj(31), []
    if got:
        raise EOFError("the archive ends inside a record")


_LENGTH = re.compile(rb"content-length:[ \t]*(\d+)", re.I)


def parse(record: bytes) -> tuple[dict[str, str], bytes, bytes]:
    """Headers, HTTP head and payload of a record, cut by its Content-Length."""
    head, _, body = record.partition(b"\r\n\r\n")
    lines = head.decode("utf-8").split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError(f"not a WARC record: {lines[0][:40]!r}")
    headers = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
    size = int(headers["content-length"])
    if len(body) < size or body[size : size + 4] != b"\r\n\r\n":
        raise ValueError("the record's length doesn't fit its Content-Length")
    http, _, payload = body[:size].partition(b"\r\n\r\n")
    return headers, http, payload


def verified(record: bytes) -> dict:
    """Fields of a record whose payload digest holds (a revisit states the digest of the payload it refers to)."""
    headers, http, payload = parse(record)
    stated = headers["warc-payload-digest"].removeprefix("sha1:")
    digest = base64.b32decode(stated).hex()
    kind = headers["warc-type"]
    if kind == "response" and hashlib.sha1(payload).hexdigest() != digest:
        raise DigestError(headers["warc-record-id"])
    number = lambda k: None if headers[k][10:-1] == "None" else int(headers[k][10:-1])
    size = _LENGTH.search(http)
    return {
        "page_id": number("warc-record-id"),
        "payload_bytes": len(payload) if kind == "response" or not size else int(size[1]),
        "payload_digest": digest,
        "record_type": kind,
        "refers_to": number("warc-refers-to") if "warc-refers-to" in headers else None,
        "url": headers["warc-target-uri"],
    }


def plan_revisits(pages: DataFrame, id_col: str, payload_col: str, min_revisit_bytes: int = 1000) -> DataFrame:
    """(id, row key, digest, bytes, refers_to): only digests move, never payloads.

    Each digest's largest id is found by an aggregate with partial sums; a hot digest costs one row per task.
    """
    facts = pages.select(F.col(id_col).cast("long").alias("page_id"), F.sha1(F.coalesce(F.col(payload_col), F.lit("")).cast("binary")).alias("digest"), F.octet_length(F.coalesce(F.col(payload_col), F.lit(""))).cast("long").alias("n"))
    groups = facts.where(F.col("n") >= min_revisit_bytes).groupBy("digest").agg(F.max("page_id").alias("keep"), F.count("*").alias("copies")).where("copies > 1")
    return groups.select("digest", "keep")


def write_archives(pages: DataFrame, folder: str, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html", min_revisit_bytes: int = 1000) -> DataFrame:
    """Write archives under `folder`; the manifest (one row per finished archive) is in the shared folder.

    Files of failed or repeated attempts have names that no manifest holds, so that they are never read.
    """
    repeated = plan_revisits(pages, id_col, payload_col, min_revisit_bytes)
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.coalesce(F.col(url_col).cast("string"), F.lit("")).alias("url"), F.coalesce(F.col(payload_col), F.lit("")).alias("html"), F.sha1(F.coalesce(F.col(payload_col), F.lit("")).cast("binary")).alias("digest"))
    # a hot digest's rows are dealt over SALTS tasks; the narrow side is repeated for each of them
    repeated = repeated.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    rows = rows.withColumn("salt", F.pmod(F.xxhash64("page_id", "url"), F.lit(SALTS)).cast("int")).join(repeated, ["digest", "salt"], "left")

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts: list[bytes] = []
        size = number = 0

        def close():
            nonlocal parts, size, number
            name = write_file(folder, f"part-{number:05d}.warc.gz", parts)
            found = pa.RecordBatch.from_pydict({"folder": [folder], "file": [name], "records": [len(parts)], "bytes": [size]})
            parts, size, number = [], 0, number + 1
            return found

        for batch in batches:
            ids, urls = column(batch, "page_id").to_pylist(), column(batch, "url").to_pylist()
            digests, keep = column(batch, "digest").to_pylist(), column(batch, "keep").to_pylist()
            for i, payload in enumerate(text_column(batch, "html")):
                refers = keep[i] if keep[i] is not None and keep[i] != ids[i] else None
                parts.append(member(ids[i], re.sub(r"[\r\n]+", " ", urls[i]), payload.as_buffer().to_pybytes(), digests[i], refers))
                size += len(parts[-1])
                if size >= ARCHIVE_BYTES:
                    yield close()
        if parts:
            yield close()

    return materialise(rows.mapInArrow(write, MANIFEST), "warc-manifest")


def read_archives(manifest: DataFrame, with_payload: bool = False) -> DataFrame:
    """Records of the archives in a manifest, digests verified; one archive is read by one task, record by record."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for folder, name in zip(column(batch, "folder").to_pylist(), column(batch, "file").to_pylist(), strict=True):
                fs, base = open_fs(folder)
                with fs.open_input_stream(f"{base}/{name}", compression=None) as stream:
                    rows, size = [], 0
                    for record in read_members(stream):
                        row = verified(record)
                        if with_payload:
                            row["payload"] = parse(record)[2]
                            size += len(row["payload"])
                        rows.append(row)
                        if len(rows) >= 5000 or size > 16 << 20:
                            yield _rows(rows, with_payload)
                            rows, size = [], 0
                    if rows:
                        yield _rows(rows, with_payload)

    tasks = max(1, min(manifest.count(), 20_000))  # a manifest has a row per archive of 64 MB
    return manifest.repartition(tasks, "file").mapInArrow(read, RECORDS + (", payload binary" if with_payload else ""))


def _rows(rows: list[dict], with_payload: bool) -> pa.RecordBatch:
    kinds = [("page_id", pa.int64()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64()), ("url", pa.string())]
    if with_payload:
        kinds.append(("payload", pa.binary()))
    return pa.RecordBatch.from_pylist(rows, schema=pa.schema(kinds))


def round_trip(pages: DataFrame) -> DataFrame:
    """Write all pages, read the archives again."""
    return read_archives(write_archives(pages, fresh_path(pages.sparkSession, "warc")))
