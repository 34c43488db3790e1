"""WARC archives: a writer that marks repeated payloads, and a reader that splits files at any byte.

Archives are files of gzip members, one for each record.  A task of the reader gets a byte range.  It looks for the
gzip magic in it, and takes a place as a member only if what decompresses there begins as a WARC record; it owns the
records whose members start inside its range and reads the last one on past the range's end.  So ranges need no
index, and each record is read once.  (An archive whose payloads are binary could hold a whole record, packed and then
stored without compression, in another range than its outer record begins in; the magic is no valid UTF-8, so text
payloads cannot.)

The writer gives, of records with equal payloads, the one with the largest id as ``response`` and the others as
``revisit`` with a reference to it and no payload.  Files are written under a name of their own for each attempt;
only files that the finished write reports are read, so an attempt that is lost leaves nothing behind that counts.
"""

from __future__ import annotations

import base64
import hashlib
import os
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wedgeworks.llm.common import cut, parallelism, shared_dir

MAGIC = b"\x1f\x8b\x08"
VERSION = b"WARC/1.1\r\n"
END = b"\r\n\r\n"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
#: Size of the ranges that tasks of the reader get.
SPLIT = 8 << 20
BLOCK = 1 << 20
#: Bytes that are looked at together.
PART = 64 << 10


def opened(path: str) -> tuple[fs.FileSystem, str]:
    """The file system of a path, which may be a URI, and the path in it."""
    return fs.FileSystem.from_uri(path if "://" in path or path.startswith("file:") else "file://" + path)


def qualified(spark: SparkSession, path: str) -> str:
    """A path with its file system, which is Spark's default one where the path names none."""
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    whole = target.getFileSystem(spark._jsc.hadoopConfiguration()).makeQualified(target).toString()
    return whole.replace("file:/", "file:///", 1) if whole.startswith("file:/") and not whole.startswith("file://") else whole


def base32(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def named(page_id: int | None, copy: int) -> str:
    return f"<urn:page:{'none' if page_id is None else page_id}:{copy}>"


def record(page_id: int | None, copy: int, url: str | None, payload: bytes, first: tuple[int | None, int] | None) -> bytes:
    """A gzip member with one record.  Line ends in a url are percent-encoded; the payload is stored as it is."""
    body = b"" if first else payload
    target = (url or "urn:none").replace("%", "%25").replace("\r", "%0D").replace("\n", "%0A")
    head = [
        f"WARC-Type: {'revisit' if first else 'response'}",
        f"WARC-Record-ID: {named(page_id, copy)}",
        "WARC-Date: 1970-01-01T00:00:00Z",
        f"WARC-Target-URI: {target}",
        f"WARC-Payload-Digest: sha1:{base32(payload)}",
        "Content-Type: application/octet-stream",
        f"Content-Length: {len(body)}",
    ]
    if first:
        head += [f"WARC-Refers-To: {named(*first)}", f"WARC-Profile: {PROFILE}"]
    raw = VERSION + "\r\n".join(head).encode() + END + body + END
    packer = zlib.compressobj(6, zlib.DEFLATED, 31)
    return packer.compress(raw) + packer.flush()


def parsed(raw: bytes) -> tuple[dict[str, str], bytes]:
    """Headers and block of a record; the block is as long as its header says, whatever it holds."""
    head, _, rest = raw.partition(END)
    lines = head.decode("utf-8").split("\r\n")
    headers = {k.lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
    size = int(headers["content-length"])
    if len(rest) < size:
        raise ValueError("record is cut short")
    return headers, rest[:size]


class Source:
    """Bytes of an open file, fetched in blocks as they are asked for."""

    def __init__(self, file: pa.NativeFile, size: int):
        self.file, self.size = file, size
        self.at, self.data, self.fetched = 0, b"", 0

    def get(self, begin: int, n: int) -> bytes:
        """Up to ``n`` bytes from ``begin`` on.  What was fetched before and lies behind ``begin`` is kept, not fetched again."""
        end = min(begin + n, self.size)
        have = self.at + len(self.data)
        if begin < self.at or begin > have:
            self.at, self.data, have = begin, b"", begin
        if end > have:
            self.file.seek(have)
            self.data = self.data[begin - self.at :] + self.file.read(min(max(end - have, BLOCK), self.size - have))
            self.at = begin
            self.fetched += self.at + len(self.data) - have
        return self.data[begin - self.at : end - self.at]


def member(source: Source, begin: int) -> tuple[bytes, int] | None:
    """The record in the member at ``begin`` and where the member ends; None if no record is there."""
    unpacker = zlib.decompressobj(31)
    out, at = bytearray(), begin
    try:
        while not unpacker.eof:
            block = source.get(at, PART)
            if not block:
                return None
            out += unpacker.decompress(block)
            at += len(block)
            if len(out) >= len(VERSION) and not out.startswith(VERSION):
                return None
    except zlib.error:
        return None
    return (bytes(out), at - len(unpacker.unused_data)) if out.startswith(VERSION) else None


def records_in(source: Source, begin: int, end: int) -> Iterator[tuple[int, bytes]]:
    """(place, record) of the members that start in the range."""
    at = begin
    while at < end:
        block = source.get(at, PART)
        found = block.find(MAGIC)
        if found < 0:
            at += max(1, len(block) - len(MAGIC) + 1)
            continue
        at += found
        if at >= end:
            return
        hit = member(source, at)
        if hit is None:
            at += 1
        else:
            yield at, hit[0]
            at = hit[1]


def write(pages: DataFrame, folder: str) -> DataFrame:
    """Write a record for each row of (page_id, copy, url, payload, first_id, first_copy); the files: path, size."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, root = opened(folder)
        out, path = None, None
        for batch in batches:
            for page_id, copy, url, payload, first_id, first_copy in zip(*(c.to_pylist() for c in batch.columns)):
                if out is None:
                    path = f"{root}/{uuid.uuid4().hex}.warc.gz"
                    out = system.open_output_stream(path, compression=None)
                first = None if (page_id, copy) == (first_id, first_copy) else (first_id, first_copy)
                out.write(record(page_id, copy, url, payload.encode(), first))
        if out is not None:
            out.close()
            size = system.get_file_info(path).size
            whole = f"{folder}/{os.path.basename(path)}"
            yield pa.RecordBatch.from_arrays([pa.array([whole]), pa.array([size], pa.int64())], ["path", "size"])

    system, root = opened(folder)
    system.create_dir(root, recursive=True)
    given = pages.select("page_id", "copy", "url", "payload", "first_id", "first_copy")
    return cut(given.mapInArrow(run, "path string, size long"))


RECORD = "page_id long, copy long, record_type string, payload_digest string, refers_id long, refers_copy long, url string, payload binary"


def ids_of(name: str | None) -> tuple[int | None, int | None]:
    if not name:
        return None, None
    _, _, page_id, copy = name.strip("<>").split(":")
    return None if page_id == "none" else int(page_id), int(copy)


def read(files: DataFrame, split: int = SPLIT) -> DataFrame:
    """The records of archives (path, size); ranges of ``split`` bytes are read independently."""
    starts = F.sequence(F.lit(0).cast("long"), F.greatest(F.col("size") - 1, F.lit(0)), F.lit(split).cast("long"))
    ranges = files.select("path", "size", F.explode(starts).alias("begin")).repartition(parallelism(files.sparkSession), "path", "begin")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, size, begin in zip(*(c.to_pylist() for c in batch.columns)):
                system, inner = opened(path)
                with system.open_input_file(inner) as file:
                    rows, held = [], 0
                    for _, raw in records_in(Source(file, size), begin, min(begin + split, size)):
                        headers, body = parsed(raw)
                        rows.append((*ids_of(headers["warc-record-id"]), headers["warc-type"], headers["warc-payload-digest"].removeprefix("sha1:"), *ids_of(headers.get("warc-refers-to")), headers["warc-target-uri"].replace("%0A", "\n").replace("%0D", "\r").replace("%25", "%"), body))
                        held += len(body)
                        if held > 8 << 20:
                            yield as_batch(rows)
                            rows, held = [], 0
                    yield as_batch(rows)

    return ranges.mapInArrow(run, RECORD)


def as_batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.binary())
    cols = list(zip(*rows)) if rows else [()] * len(kinds)
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], [x.split()[0] for x in RECORD.split(", ")])


def with_firsts(pages: DataFrame, least: int) -> DataFrame:
    """Adds copy, payload and the id of the response to (page_id, url, html).

    Rows with one page_id are told apart by ``copy``, so of rows that repeat the last is the response.
    """
    given = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", F.coalesce("html", F.lit("")).alias("payload"))
    given = given.withColumn("copy", F.pmod(F.xxhash64("payload", "url"), F.lit(1 << 40)))
    keys = cut(given.select("page_id", "copy", F.sha1(F.encode("payload", "utf-8")).alias("sha"), F.octet_length("payload").alias("size")))
    last = keys.groupBy("sha", "size").agg(F.max(F.struct("page_id", "copy")).alias("first"))
    firsts = keys.join(last, ["sha", "size"])
    own = F.when(F.col("size") >= least, F.col("first")).otherwise(F.struct("page_id", "copy"))
    firsts = firsts.select(F.col("page_id").alias("p"), F.col("copy").alias("c"), own.alias("f")).select("p", "c", F.col("f.page_id").alias("first_id"), F.col("f.copy").alias("first_copy")).distinct()
    return given.join(firsts, F.col("page_id").eqNullSafe(F.col("p")) & (F.col("copy") == F.col("c"))).drop("p", "c")


def round_trip(pages: DataFrame, least: int = 0) -> DataFrame:
    """Write all pages as archives in the shared folder and read them back.

    page_id, payload_bytes, payload_digest, record_type, refers_to of each record.  Null html counts as empty; rows
    that repeat entirely are records of one name and alike; an empty table gives no rows; other columns are ignored.
    What a revisit lacks, its payload's size, comes from the response that it names.
    """
    spark = pages.sparkSession
    folder = qualified(spark, f"{shared_dir(spark)}/warc-{uuid.uuid4().hex}")
    files = write(with_firsts(pages, least), folder)
    found = read(files)
    slim = found.select("page_id", "copy", "record_type", "payload_digest", "refers_id", "refers_copy", F.octet_length("payload").cast("long").alias("size"))
    slim = cut(slim)
    system, root = opened(folder)
    system.delete_dir(root)
    responses = slim.where("record_type = 'response'").select(F.col("page_id").alias("p"), F.col("copy").alias("c"), F.col("size").alias("whole")).distinct()
    same = F.coalesce("refers_id", "page_id").eqNullSafe(F.col("p")) & (F.coalesce("refers_copy", "copy") == F.col("c"))
    joined = slim.join(responses, same, "left")
    return joined.select("page_id", F.coalesce("whole", "size").alias("payload_bytes"), "payload_digest", "record_type", F.col("refers_id").alias("refers_to"))


SQL = """
WITH p AS (SELECT page_id, coalesce(html, '') AS t FROM pages),
d AS (SELECT page_id, t, sha1(t) || '0' AS hex, max(page_id) OVER (PARTITION BY t) AS last FROM p),
letters AS (
  SELECT page_id, string_agg(substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + CAST((
    (instr('0123456789abcdef', substr(hex, CAST(5 * k // 4 + 1 AS INT), 1)) - 1) * 16
    + instr('0123456789abcdef', substr(hex, CAST(5 * k // 4 + 2 AS INT), 1)) - 1
  ) // CAST(power(2, 3 - (5 * k) % 4) AS INT) % 32 AS INT), 1), '' ORDER BY k) AS payload_digest
  FROM d, (SELECT unnest(range(32)) AS k) GROUP BY page_id)
SELECT page_id, strlen(t) AS payload_bytes, payload_digest,
  CASE WHEN page_id = last THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN page_id = last THEN NULL ELSE last END AS refers_to
FROM d JOIN letters USING (page_id)
"""
