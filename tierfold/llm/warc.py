"""WARC archives of web pages: written with payload deduplication, read back record by record.

Writing: every page becomes a record in a gzip member of its own. Of pages with equal payloads of at
least ``REVISIT_BYTES`` bytes, the one with the smallest page_id is a response, the others are revisits
that carry no payload but its digest, its length and the response's id. Each task writes one archive
under a name of its own attempt, moves it into place when it is complete and lists it in a manifest,
so a lost or repeated task leaves no half archive that anyone reads.

Reading is sequential: bytes are inflated incrementally, one gzip member per record, the record's
block is framed by its Content-Length, and the digest of every response's payload is verified as it
passes; memory holds no whole record.

Null html counts as empty. Empty and short payloads are responses. Rows that repeat the smallest
page_id of a payload are all responses; null ids are revisits of a payload that also has an id, else
responses. Extra columns are ignored; an empty table gives no archive and no row.
"""

from __future__ import annotations

import hashlib
import uuid
import zlib
from collections.abc import Iterator
from typing import BinaryIO

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tierfold.llm import common

REVISIT_BYTES = 100
CHUNK = 1 << 18
#: Compressed bytes inflated at a time: what stands behind a member's end is copied once, and is short.
STEP = 1 << 12
HEADER_BYTES = 1 << 20
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
DATE = "2024-01-01T00:00:00Z"  # pages carry no fetch time
RECORDS = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long"


class DamagedArchive(ValueError):
    """The bytes break off, are framed wrongly or don't match their digest."""


def record_bytes(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None, size: int) -> bytes:
    """One record, as a gzip member."""
    revisit = refers_to is not None
    head = [
        "WARC/1.1",
        f"WARC-Type: {'revisit' if revisit else 'response'}",
        f"WARC-Record-ID: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{page_id}')}>",
        f"WARC-Date: {DATE}",
        f"WARC-Target-URI: {''.join(c for c in url or '' if c not in chr(13) + chr(10))}",
        f"WARC-Payload-Digest: sha256:{digest}",
        f"X-Page-ID: {'' if page_id is None else page_id}",
        f"X-Payload-Length: {size}",
    ]
    if revisit:
        head += [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{refers_to}')}>", f"X-Refers-To-Page: {refers_to}"]
        payload = b""
    head += ["Content-Type: text/html; charset=utf-8", f"Content-Length: {len(payload)}"]
    raw = "\r\n".join(head).encode("utf-8", "replace") + b"\r\n\r\n" + payload + b"\r\n\r\n"
    squeeze = zlib.compressobj(6, zlib.DEFLATED, 31)
    return squeeze.compress(raw) + squeeze.flush()


class Member:
    """One gzip member of a stream, inflated piece by piece; no piece is larger than ``CHUNK``."""

    def __init__(self, feed: Feed):
        self.feed, self.inflate = feed, zlib.decompressobj(31)
        self.held = b""

    def piece(self) -> bytes:
        """The next bytes of the content; none at its end."""
        while not self.inflate.eof:
            raw = self.inflate.unconsumed_tail or self.feed.take()
            if not raw:
                raise DamagedArchive("the archive ends within a member")
            try:
                out = self.inflate.decompress(raw, CHUNK)
            except zlib.error as e:
                raise DamagedArchive(f"not a gzip member: {e}") from e
            if self.inflate.eof:
                self.feed.back(len(self.inflate.unused_data))
            if out:
                return out
        return b""

    def until(self, mark: bytes, limit: int) -> bytes:
        """What stands before ``mark``, which must come within ``limit`` bytes."""
        while (at := self.held.find(mark)) < 0:
            more = self.piece() if len(self.held) <= limit else b""
            if not more:
                raise DamagedArchive("no WARC header")
            self.held += more
        out, self.held = self.held[:at], self.held[at + len(mark) :]
        return out

    def exactly(self, size: int) -> Iterator[bytes]:
        """The next ``size`` bytes, in pieces."""
        while size:
            data, self.held = self.held or self.piece(), b""
            if not data:
                raise DamagedArchive("the block does not end where Content-Length says")
            yield data[:size]
            size, self.held = size - len(data[:size]), data[size:]

    def rest(self, limit: int) -> bytes:
        """All that is left, at most a little more than ``limit`` bytes."""
        while len(self.held) <= limit and (more := self.piece()):
            self.held += more
        return self.held


class Feed:
    """Compressed bytes of a source in small pieces, of which a reader can give back what it did not need."""

    def __init__(self, source: BinaryIO):
        self.source, self.chunk, self.at = source, memoryview(b""), 0

    def take(self) -> memoryview:
        if self.at >= len(self.chunk):
            self.chunk, self.at = memoryview(self.source.read(CHUNK)), 0
        out = self.chunk[self.at : self.at + STEP]
        self.at += len(out)
        return out

    def back(self, size: int) -> None:
        self.at -= size

    def ended(self) -> bool:
        more = len(self.take())
        self.at -= more
        return not more


def members(source: BinaryIO) -> Iterator[Member]:
    """The gzip members in turn; each must be read to its end before the next."""
    feed = Feed(source)
    while not feed.ended():
        yield Member(feed)


def header_fields(head: bytes) -> dict[str, str]:
    """A record's headers by lower-case name."""
    lines = head.decode("utf-8").split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise DamagedArchive("no WARC header")
    return {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}


def records(source: BinaryIO) -> Iterator[tuple[dict[str, str], Iterator[bytes]]]:
    """Headers and block of each record; the block comes in pieces and must be read before the next record.

    Memory holds a header and a few chunks, however large the records inflate.
    """
    for member in members(source):
        fields = header_fields(member.until(b"\r\n\r\n", HEADER_BYTES))
        length = fields.get("content-length", "")
        if not length.isdigit():
            raise DamagedArchive("no Content-Length")
        yield fields, member.exactly(int(length))
        if member.rest(4) != b"\r\n\r\n":
            raise DamagedArchive("the block does not end where Content-Length says")


def read_archive(source: BinaryIO) -> Iterator[tuple[int | None, int, str, str, int | None]]:
    """(page id, payload bytes, digest, type, refers to) of each record, digests verified as the payload passes."""
    for fields, block in records(source):
        kind, digest = fields["warc-type"], fields["warc-payload-digest"].removeprefix("sha256:")
        size, seen = 0, hashlib.sha256()
        for piece in block:
            size += len(piece)
            seen.update(piece)
        if kind == "response":
            if seen.hexdigest() != digest or size != int(fields["x-payload-length"]):
                raise DamagedArchive(f"the payload of page {fields['x-page-id']} does not match its digest")
        else:
            size = int(fields["x-payload-length"])
        refers = fields.get("x-refers-to-page")
        yield int(fields["x-page-id"]) if fields["x-page-id"] else None, size, digest, kind, int(refers) if refers else None


# --- on Spark -------------------------------------------------------------------


def file_system(uri: str):
    """(file system, path) of a shared folder's URI, for use on executors."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri if "://" in uri else "file://" + uri.removeprefix("file:"))


def marked(pages: DataFrame) -> DataFrame:
    """Pages with payload, digest and, for revisits, the id of the response they refer to."""
    html = F.coalesce(F.col("html"), F.lit(""))
    base = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), html.alias("html"), F.sha2(html.cast("binary"), 256).alias("digest"))
    # only payloads that occur more than once are joined; counts are combined before they are shuffled
    again = base.where(F.octet_length("html") >= REVISIT_BYTES).groupBy("digest").agg(F.min("page_id").alias("first_id"), F.count("*").alias("n")).where("n > 1").select(F.col("digest").alias("again"), "first_id")
    joined = base.join(again, F.col("digest") == F.col("again"), "left")
    refers = F.when(F.col("first_id").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first_id")), F.col("first_id"))
    return joined.select("page_id", "url", "html", "digest", refers.alias("refers_to"))


def write_archives(pages: DataFrame, folder: str) -> DataFrame:
    """Write the pages' archives into a shared folder; the manifest lists (path, records)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        batches = common.slices(batches, "html")
        first = next(batches, None)
        if first is None:
            return
        system, root = file_system(folder)
        system.create_dir(root, recursive=True)
        name, n = f"part-{uuid.uuid4().hex}.warc.gz", 0
        with system.open_output_stream(f"{root}/.{name}.tmp", compression=None) as out:
            batch = first
            while batch is not None:
                for page_id, url, html, digest, refers_to in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                    payload = html.encode("utf-8")
                    out.write(record_bytes(page_id, url, payload, digest, refers_to, len(payload)))
                    n += 1
                batch = next(batches, None)
        system.move(f"{root}/.{name}.tmp", f"{root}/{name}")
        yield pa.RecordBatch.from_arrays([pa.array([f"{folder}/{name}"]), pa.array([n], pa.int64())], ["path", "records"])

    common.bound_batches(pages.sparkSession)
    return common.written(marked(pages).mapInArrow(common.lean(run), "path string, records long"), "manifest")


def read_archives(manifest: DataFrame) -> DataFrame:
    """A row per record of the archives that the manifest lists."""
    names = [x.split()[0] for x in RECORDS.split(", ")]
    kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, records in zip(batch.column("path").to_pylist(), batch.column("records").to_pylist(), strict=True):
                system, at = file_system(path)
                rows, n = [], 0
                with system.open_input_stream(at, compression=None) as raw:
                    for row in read_archive(raw):
                        rows.append(row)
                        n += 1
                        if len(rows) >= 4096:
                            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], names)
                            rows = []
                if n != records:
                    raise DamagedArchive(f"{path} has {n} records; the manifest says {records}")
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], names)

    # a task for each archive: the manifest is a row per archive, so this shuffle is tiny
    n = max(1, manifest.count())
    return manifest.repartitionByRange(min(n, 100_000), "path").mapInArrow(common.lean(run), RECORDS)


def op2_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All pages written as archives in the shared folder and read back."""
    pages = common.table(spark, sf_dir, "pages", "page_id", "url", "html")
    return read_archives(write_archives(pages, common.fresh_path(spark, "warc")))


OP2_SQL = """
WITH p AS (
  SELECT page_id, coalesce(html, '') AS html FROM pages
), d AS (
  SELECT page_id, CAST(octet_length(encode(html)) AS BIGINT) AS payload_bytes, sha256(html) AS payload_digest FROM p
), f AS (
  SELECT *, min(page_id) OVER (PARTITION BY payload_digest) AS first_id FROM d
)
SELECT page_id, payload_bytes, payload_digest,
       CASE WHEN payload_bytes >= 100 AND page_id <> first_id THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN payload_bytes >= 100 AND page_id <> first_id THEN first_id END AS refers_to
FROM f
"""
