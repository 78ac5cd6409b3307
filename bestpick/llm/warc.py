"""WARC archives: a writer with revisit records, and a reader that salvages what it can from damaged files.

Writing.  Each row becomes a record in a gzip member of its own.  Of records with equal payloads of at least ``least``
bytes the one with the smallest id is the response, the others revisit it and carry no payload; smaller payloads are all
responses.  Equal payloads are found by digest, without the payloads, with map-side minima; a payload with more than one in
``HOT`` of all rows (so there are fewer than ``HOT`` of them) is joined by broadcast, the others by key.  Payloads are
shuffled once at most, to the revisits of their ids, and not at all where Spark finds the revisits small enough to
broadcast.  Files are written by Spark's text writer in bundles of members (the line end that it adds is the zero byte that
ends a gzip member of under 16 MiB; after longer ones an empty member stands), so they lie wherever the cluster's file system
is, and a task that runs again writes its files again.

Reading.  A file's records are checked in order: version line, headers, length, the two line ends after the block, and the
block's digest.  After a failed check the reader searches for the next version line at a line start (in compressed files
for the next gzip member), goes on from there, and logs the gap as quarantined with its offsets and reason.  Records
after the damage are read as if nothing had happened.

Defined cases: null payloads count as empty; null URLs are written as an empty target; line ends inside a URL are percent-
encoded; rows without id are written and read back without one and never merge with others; rows that repeat an id and
payload give one response each (a record never revisits its own id); other columns are ignored.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import re
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bestpick.llm import common as C

_VERSION = b"WARC/1.1\r\n"
#: Bytes of a bundle of gzip members, and bundles of a file.
BUNDLE, BUNDLES = 2 << 20, 8
HOT = 10_000


def digest_of(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record(page: int | None, url: str | None, payload: bytes, refers_to: int | None) -> bytes:
    """One record; a revisit keeps the length and digest of the payload that it leaves out."""
    target = re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", url or "")
    head = [f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Target-URI: {target}", f"WARC-Payload-Digest: sha1:{digest_of(payload)}", f"X-Payload-Length: {len(payload)}"]
    if page is not None:
        head.append(f"WARC-Record-ID: <urn:page:{page}>")
    if refers_to is not None:
        head.append(f"WARC-Refers-To: <urn:page:{refers_to}>")
        head.append("WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")
    block = payload if refers_to is None else b""
    head += [f"WARC-Block-Digest: sha1:{digest_of(block)}", f"Content-Length: {len(block)}"]
    return _VERSION + "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


# ------------------------------------------------------------------ writing


def revisits(rows: DataFrame, least: int = 0) -> DataFrame:
    """(revisit_id, refers_to) for the rows of ``rows(page_id, payload)`` that revisit another."""
    own = rows.select("page_id", F.sha1("payload").alias("sha"), F.octet_length("payload").alias("n")).filter((F.col("n") >= least) & F.col("page_id").isNotNull())
    first = own.groupBy("sha", "n").agg(F.min("page_id").alias("first"), F.count(F.lit(1)).alias("copies")).filter("copies > 1")
    scratch = C.Scratch(rows.sparkSession)
    own, first = scratch.write(own, "digests"), scratch.write(first, "first")
    hot = first.filter(F.col("copies") > rows.count() // HOT)
    rest = own.join(F.broadcast(hot.select("sha", "n")), ["sha", "n"], "left_anti").join(first, ["sha", "n"])
    both = own.join(F.broadcast(hot), ["sha", "n"]).select("page_id", "first").union(rest.select("page_id", "first"))
    found = scratch.write(both.filter("page_id > first").select(F.col("page_id").alias("revisit_id"), F.col("first").alias("refers_to")).distinct(), "revisits")
    scratch.drop("digests")
    scratch.drop("first")
    return found


def plan(pages: DataFrame, least: int = 0) -> DataFrame:
    """``pages(page_id, url, payload)`` with ``refers_to`` for the rows that revisit another."""
    found = revisits(pages, least)
    known = pages.filter("page_id is not null").join(found, F.col("page_id") == F.col("revisit_id"), "left").drop("revisit_id")
    return known.union(pages.filter("page_id is null").withColumn("refers_to", F.lit(None).cast("long")))


_EMPTY_MEMBER = gzip.compress(b"", mtime=0)


def member(data: bytes, level: int = 4) -> bytes:
    """A gzip member whose last byte is 0, followed by an empty one where its length does not give that."""
    out = gzip.compress(data, level, mtime=0)
    return out if out[-1] == 0 else out + _EMPTY_MEMBER


def write(pages: DataFrame, path: str, least: int = 0, bundle: int = BUNDLE) -> None:
    """Compressed WARC files of about ``BUNDLES`` bundles each under ``path``; needs page_id, url and html."""
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce("html", F.lit("")).cast("binary").alias("payload"))

    def records(batches) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for batch in batches:
            for page, url, payload, refers_to in zip(batch.column("page_id"), batch.column("url"), batch.column("payload"), batch.column("refers_to"), strict=True):
                held.append(member(record(page.as_py(), url.as_py(), payload.as_py(), refers_to.as_py())))
                size += len(held[-1])
                if size >= bundle:
                    yield pa.RecordBatch.from_arrays([pa.array([b"".join(held)[:-1]], pa.binary())], ["record"])
                    held, size = [], 0
        if held:
            yield pa.RecordBatch.from_arrays([pa.array([b"".join(held)[:-1]], pa.binary())], ["record"])

    made = C.in_arrow(plan(rows, least), records, "record binary").select(F.col("record").cast("string").alias("value"))
    with C.shuffles_removed(pages.sparkSession):
        made.write.mode("overwrite").option("lineSep", "\0").option("maxRecordsPerFile", BUNDLES).text(path)


# ------------------------------------------------------------------ salvage reading

_START = re.compile(rb"(?:^|\n)(WARC/1\.[01]\r\n)")


def _one(data: bytes, at: int) -> tuple[dict | None, int, str]:
    """Record at a place, the place after it, and the failed check if there is one."""
    if not re.match(rb"WARC/1\.[01]\r\n", data[at : at + 10]):
        return None, at, "no version line"
    stop = data.find(b"\r\n\r\n", at)
    if stop < 0:
        return None, at, "headers without end"
    head = {}
    for line in data[at:stop].split(b"\r\n")[1:]:
        name, colon, value = line.partition(b":")
        if not colon:
            return None, at, "malformed header"
        head[name.strip().lower().decode("latin-1")] = value.strip().decode("utf-8", "replace")
    if not head.get("content-length", "").isdigit():
        return None, at, "no length"
    start, end = stop + 4, stop + 4 + int(head["content-length"])
    if data[end : end + 4] != b"\r\n\r\n":
        return None, at, "no record end"
    block, told = data[start:end], head.get("warc-block-digest", "")
    if told and told != f"sha1:{digest_of(block)}":
        return None, at, "block digest"
    return {"head": head, "block": block}, end + 4, ""


def salvage(data: bytes, base: int = 0) -> Iterator[dict]:
    """Records and gaps of plain archive bytes, in order: {"head", "block"} or {"gap", "end", "reason"}."""
    at = 0
    while at < len(data):
        got, end, reason = _one(data, at)
        if got:
            yield got | {"offset": base + at}
            at = end
            continue
        found = _START.search(data, at + 1)
        end = found.start(1) if found else len(data)
        yield {"gap": base + at, "end": base + end, "reason": reason}
        at = end


_MAGIC = b"\x1f\x8b\x08"


def _member(data: bytes, at: int) -> tuple[bytes, int] | None:
    """Plain bytes of the gzip member at a place and the place after it; its checks are zlib's."""
    if data[at : at + 3] != _MAGIC:
        return None
    opened, plain, view = zlib.decompressobj(31), [], memoryview(data)
    while not opened.eof:
        if at >= len(data):
            return None
        try:
            plain.append(opened.decompress(view[at : at + 65536]))
        except zlib.error:
            return None
        at = min(at + 65536, len(data))
    return b"".join(plain), at - len(opened.unused_data)


def salvage_file(data: bytes) -> Iterator[dict]:
    """Plain archives, or archives of gzip members; a damaged member is a gap up to the next one that can be opened."""
    if data[:2] != b"\x1f\x8b" and not (data[:5] != b"WARC/" and _MAGIC in data[:65536]):
        yield from salvage(data)
        return
    at = 0
    while at < len(data):
        gap, got = at, None
        while at >= 0 and not (got := _member(data, at)):
            at = data.find(_MAGIC, at + 1)
        if at != gap:
            yield {"gap": gap, "end": at if at >= 0 else len(data), "reason": "gzip member"}
        if not got:
            return
        plain, end = got
        for x in salvage(plain):
            yield x | ({"offset": at} if "head" in x else {"gap": at, "end": end})
        at = end


_READ = "file string, offset long, gap_end long, reason string, record_id long, record_type string, target_uri string, payload_digest string, payload_bytes long, refers_to long, payload binary"


def read(spark: SparkSession, path: str, payload: bool = True) -> DataFrame:
    """One row for each record, and one for each gap (``reason`` is then set).  A file is read by one task."""

    def page(text: str) -> int | None:
        m = re.fullmatch(r"<urn:page:(-?\d+)>", text)
        return int(m[1]) if m else None

    def rows(batches) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([(n, {"long": pa.int64(), "string": pa.string(), "binary": pa.binary()}[k]) for n, k in (x.split() for x in _READ.split(", "))])
        for batch in batches:
            for file, data in zip(batch.column("path").to_pylist(), batch.column("content"), strict=True):
                held = []
                for x in salvage_file(data.as_buffer().to_pybytes()):
                    if "reason" in x:
                        held.append({"file": file, "offset": x["gap"], "gap_end": x["end"], "reason": x["reason"]})
                    else:
                        h = x["head"]
                        revisit = h.get("warc-type") == "revisit"
                        n = int(h.get("x-payload-length", "")) if revisit and h.get("x-payload-length", "").isdigit() else len(x["block"])
                        told = h.get("warc-payload-digest", "").removeprefix("sha1:") if revisit else digest_of(x["block"])
                        held.append({"file": file, "offset": x["offset"], "record_id": page(h.get("warc-record-id", "")), "record_type": h.get("warc-type"), "target_uri": h.get("warc-target-uri"), "payload_digest": told, "payload_bytes": n, "refers_to": page(h.get("warc-refers-to", "")), "payload": x["block"] if payload else None})
                    if len(held) >= 500:
                        yield pa.RecordBatch.from_pylist(held, schema=schema)
                        held = []
                if held:
                    yield pa.RecordBatch.from_pylist(held, schema=schema)

    C.prepare(spark)
    files = spark.read.format("binaryFile").option("recursiveFileLookup", "true").load(path).select("path", "content")
    return C.in_arrow(files, rows, _READ)


def op7_warc(spark, sf_dir: str) -> DataFrame:
    scratch = C.Scratch(spark)
    path = f"{scratch.root}/archives"
    write(spark.read.parquet(f"{sf_dir}/pages.parquet"), path)
    return read(spark, path, payload=False).filter("reason is null").select(F.col("record_id").alias("page_id"), "payload_bytes", "payload_digest", "record_type", "refers_to")
