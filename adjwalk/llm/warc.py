"""Operator 2: WARC archives written and read as a chunked record table.

Writing. Payload sizes and SHA-1 digests are expressions of the scan. Of equal payloads of at
least `revisit_from` bytes the one with the largest id is a response and the others are revisit
records, which hold the HTTP head and no payload. Each task streams its records into one archive
in the shared folder, a gzip member a record, payloads in chunks through hash and compressor, and
reports where its segments lie. An archive counts only through that report, which is written as a
table; a repeated task writes another file under another name.

Reading. Segments are dealt to tasks, and members are inflated a chunk at a time into rows
(record, chunk number, bytes, digest so far): no record is ever whole in memory. The digest so far
of the last chunk is that of the payload and is compared with the record's head.

Edge cases: a null or empty payload is a response of 0 bytes (one chunk row); a null url leaves
its field out; control characters in urls are percent-encoded; a null id is below all others, so
such a record revisits one that has an id; rows with one id and payload are records of their own
and of one type; rows with one id and different payloads are judged each by its payload; an empty table gives no archive and no rows; extra columns are left out.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from adjwalk.llm.tables import cut, shared_folder, table, width

REVISIT_FROM, CHUNK, SEGMENT = 1000, 1 << 16, 4 << 20
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
DATE = "1970-01-01T00:00:00Z"  # the tables have no time of retrieval


def plan_records(pages: DataFrame, revisit_from: int = REVISIT_FROM) -> DataFrame:
    """pages(page_id, url, html) -> with size, digest and refers_to (null for responses)."""
    html = F.coalesce("html", F.lit(""))
    full = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", html.alias("html"), F.octet_length(html).cast("long").alias("size"), F.sha1(html.cast("binary")).alias("digest"))
    heads = full.where(F.col("size") >= revisit_from).select("page_id", "digest")
    # Copies meet by digest as two short columns, pre-aggregated; payloads move once, by id and digest.
    last = heads.groupBy("digest").agg(F.max("page_id").alias("refers_to"), F.count(F.lit(1)).alias("n")).where("n > 1 and refers_to is not null").drop("n")
    others = heads.distinct().join(last, "digest").where("page_id is null or page_id <> refers_to")
    revisits = others.select(F.col("page_id").alias("__id"), F.col("digest").alias("__digest"), "refers_to")
    return full.join(revisits, F.col("page_id").eqNullSafe(F.col("__id")) & (F.col("digest") == F.col("__digest")), "left").drop("__id", "__digest")


def _uri(url: str) -> str:
    return "".join(c if c > " " and c != "\x7f" else "".join(f"%{b:02X}" for b in c.encode()) for c in url)


def _head(page_id, url, size: int, digest: str, refers_to) -> tuple[bytes, bytes]:
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {size}\r\n\r\n".encode()
    lines = ["WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: <urn:page:{'' if page_id is None else page_id}>", f"WARC-Date: {DATE}", f"WARC-Payload-Digest: sha1:{base64.b32encode(bytes.fromhex(digest)).decode()}"]
    if url is not None:
        lines.append(f"WARC-Target-URI: {_uri(url)}")
    if refers_to is not None:
        lines += [f"WARC-Refers-To: <urn:page:{refers_to}>", f"WARC-Profile: {PROFILE}"]
    lines += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(http) + (size if refers_to is None else 0)}"]
    return ("\r\n".join(lines) + "\r\n\r\n").encode(), http


def _write(folder: str, chunk: int, segment: int):
    def run(batches):
        out, name, rows = None, None, []
        at = begun = records = 0
        for batch in batches:
            html = batch.column(2).cast(pa.large_string()).cast(pa.large_binary())
            _, offsets, data = html.buffers()
            bounds = memoryview(offsets).cast("q")[html.offset : html.offset + len(html) + 1]
            raw = memoryview(data) if data is not None else memoryview(b"")
            ids, urls, sizes, digests, refers = (batch.column(k).to_pylist() for k in (0, 1, 3, 4, 5))
            for k in range(len(batch)):
                if out is None:
                    system, root = pafs.FileSystem.from_uri(folder)
                    system.create_dir(root, recursive=True)
                    name = f"part-{uuid.uuid4().hex}.warc.gz"
                    out = system.open_output_stream(f"{root}/{name}", compression=None)
                member = zlib.compressobj(1, zlib.DEFLATED, 31)
                head, http = _head(ids[k], urls[k], sizes[k], digests[k], refers[k])
                parts = [member.compress(head), member.compress(http)]
                if refers[k] is None:
                    for lo in range(bounds[k], bounds[k + 1], chunk):
                        if piece := member.compress(raw[lo : min(lo + chunk, bounds[k + 1])]):
                            parts.append(piece)
                        if sum(map(len, parts)) > chunk:
                            at += sum(map(len, parts))
                            out.write(b"".join(parts))
                            parts = []
                parts += [member.compress(b"\r\n\r\n"), member.flush()]
                at += sum(map(len, parts))
                out.write(b"".join(parts))
                records += 1
                if at - begun >= segment:
                    rows.append((name, begun, at - begun, records))
                    begun, records = at, 0
        if out is not None:
            out.close()
            if records:
                rows.append((name, begun, at - begun, records))
            yield pa.RecordBatch.from_pylist([dict(zip(("archive", "start", "length", "records"), r)) for r in rows], schema=pa.schema([("archive", pa.string()), ("start", pa.int64()), ("length", pa.int64()), ("records", pa.int64())]))

    return run


def write_archives(pages: DataFrame, folder: str, revisit_from: int = REVISIT_FROM, chunk: int = CHUNK, segment: int = SEGMENT) -> DataFrame:
    """Write pages as WARC files into folder; returns the table (archive, start, length, records) of segments."""
    planned = plan_records(pages, revisit_from).select("page_id", "url", "html", "size", "digest", "refers_to")
    return cut(planned.mapInArrow(_write(folder, chunk, segment), "archive string, start long, length long, records long"), "segments")


class _Member:
    """Bytes of the gzip members of one segment, read and inflated in bounded pieces."""

    def __init__(self, stream, left: int, chunk: int):
        self.stream, self.left, self.chunk, self.raw, self.text, self.gzip = stream, left, chunk, b"", b"", None

    def more(self) -> bool:
        """Add inflated bytes of the current member; False at its end."""
        while True:
            if self.gzip.eof:
                return False
            if not self.raw:
                self.raw = self.stream.read(min(self.chunk, self.left))
                self.left -= len(self.raw)
                if not self.raw:
                    raise EOFError("an archive ends inside a record")
            made = self.gzip.decompress(self.raw, self.chunk)
            self.raw = self.gzip.unused_data if self.gzip.eof else self.gzip.unconsumed_tail
            if made:
                self.text += made
                return True

    def open(self) -> bool:
        if not self.raw and not self.left:
            return False
        self.gzip, self.text = zlib.decompressobj(31), b""
        return True

    def head(self) -> dict[str, str]:
        while (end := self.text.find(b"\r\n\r\n")) < 0:
            if not self.more():
                raise EOFError("a record without a head")
        lines, self.text = self.text[:end].decode("utf-8", "replace").split("\r\n"), self.text[end + 4 :]
        return {"": lines[0]} | {k.strip().lower(): v.strip() for k, _, v in (line.partition(":") for line in lines[1:])}

    def take(self, size: int):
        """Pieces of the next `size` bytes."""
        while size:
            if not self.text and not self.more():
                raise EOFError("a record is shorter than its head says")
            piece, self.text = self.text[:size], self.text[size:]
            size -= len(piece)
            yield piece

    def close(self) -> None:
        while self.more():
            self.text = b""


def _page(urn: str | None) -> int | None:
    number = (urn or "").removeprefix("<urn:page:").removesuffix(">")
    return int(number) if number else None


FIELDS = [("record", pa.string()), ("page_id", pa.int64()), ("record_type", pa.string()), ("refers_to", pa.int64()), ("chunk_no", pa.int64()), ("n_bytes", pa.int64()), ("body", pa.binary()), ("digest_so_far", pa.string()), ("last", pa.bool_()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string())]
CHUNKS = "record string, page_id long, record_type string, refers_to long, chunk_no long, n_bytes long, body binary, digest_so_far string, last boolean, payload_bytes long, payload_digest string"


def _read(folder: str, chunk: int, bodies: bool):
    schema = pa.schema(FIELDS)

    def rows_of(name: str, start: int, length: int):
        system, root = pafs.FileSystem.from_uri(folder)
        with system.open_input_file(f"{root}/{name}") as stream:
            stream.seek(start)
            member = _Member(stream, length, chunk)
            count = 0
            while member.open():
                count += 1
                warc = member.head()
                http = member.head()
                size, kind = int(http["content-length"]), warc["warc-type"]
                digest = base64.b32decode(warc["warc-payload-digest"].removeprefix("sha1:")).hex()
                same = (f"{name}:{start}:{count}", _page(warc["warc-record-id"]), kind, _page(warc.get("warc-refers-to")))
                sha, number, done, held = hashlib.sha1(), 0, 0, b""
                if kind == "revisit":
                    yield (*same, 0, 0, None, None, True, size, digest)
                else:
                    for piece in member.take(size):
                        held += piece
                        if len(held) >= chunk and done + len(held) < size:
                            sha.update(held)
                            yield (*same, number, len(held), held if bodies else None, sha.hexdigest(), False, size, digest)
                            done, number, held = done + len(held), number + 1, b""
                    sha.update(held)
                    if sha.hexdigest() != digest:
                        raise ValueError(f"page {same[1]}: the payload's digest is not that of its head")
                    yield (*same, number, len(held), held if bodies else None, sha.hexdigest(), True, size, digest)
                member.close()

    def run(batches):
        for batch in batches:
            for segment in batch.to_pylist():
                held, size = [], 0
                for row in rows_of(segment["archive"], segment["start"], segment["length"]):
                    held.append(row)
                    size += row[5] if bodies else 200
                    if size > 32 * chunk:
                        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*held), schema)], schema=schema)
                        held, size = [], 0
                if held:
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*held), schema)], schema=schema)

    return run


def read_archives(segments: DataFrame, folder: str, chunk: int = CHUNK, bodies: bool = True) -> DataFrame:
    """The chunked record table of the archives: one row a chunk; bodies=False leaves the bytes out."""
    dealt = segments.repartition(width(segments.sparkSession), "archive", "start")
    return dealt.select("archive", "start", "length").mapInArrow(_read(folder, chunk, bodies), CHUNKS)


def digest_records(chunks: DataFrame) -> DataFrame:
    """One row a record: payload size and digest from its chunks (of a revisit, from its head)."""
    last = F.col("last")
    return (
        chunks.groupBy("record", "page_id", "record_type", "refers_to")
        .agg(F.sum("n_bytes").alias("read"), F.max(F.when(last, F.col("digest_so_far"))).alias("computed"), F.max("payload_bytes").alias("stated"), F.max("payload_digest").alias("digest"))
        .select("page_id", F.when(F.col("record_type") == "revisit", F.col("stated")).otherwise(F.col("read")).alias("payload_bytes"), F.coalesce("computed", "digest").alias("payload_digest"), "record_type", "refers_to")
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = shared_folder(spark, "warc")
    if "://" not in folder and not folder.startswith("file:"):
        folder = f"file://{folder}"
    segments = write_archives(table(spark, sf_dir, "pages"), folder)
    return digest_records(read_archives(segments, folder, bodies=False))


ORACLE = r"""
WITH p AS (
  SELECT page_id, CAST(strlen(coalesce(html, '')) AS BIGINT) AS payload_bytes, sha1(coalesce(html, '')) AS payload_digest FROM pages
), m AS (
  SELECT *, max(page_id) OVER (PARTITION BY payload_digest) AS newest FROM p
)
SELECT page_id, payload_bytes, payload_digest,
       CASE WHEN payload_bytes >= 1000 AND page_id <> newest THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN payload_bytes >= 1000 AND page_id <> newest THEN newest END AS refers_to
FROM m
"""
