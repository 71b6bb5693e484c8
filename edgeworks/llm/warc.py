"""WARC archives: a writer with revisit records, and a splittable reader of gzip members.

A task of the reader gets a byte range. It looks for the gzip magic, takes a place as a record only if the
member's first bytes decode to a WARC header, and owns the records that start inside its range.
"""

from __future__ import annotations

import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgeworks.llm._files import filesystem
from edgeworks.plans.session import fresh_dir, reliable

# Fixed values of the formats.
MAGIC = b"\x1f\x8b\x08"
VERSION = b"WARC/1."
END = b"\r\n"

DATE = "1970-01-01T00:00:00Z"  # the pages have no time of capture
RECORDS = (
    "path string, at long, record_type string, record_id string, target_uri string, refers_to string, "
    "payload_digest string, payload_length long, page_id long, payload binary"
)


def with_revisits(pages: DataFrame, least: int = 100) -> DataFrame:
    """``page_id, url, payload, digest, first``: ``first`` is the smallest page_id with an equal payload of ``least`` bytes or more.

    Rows that tie for the smallest page_id are all responses. The digests are combined before the shuffle;
    the join back is one that Spark can split where one payload is frequent.
    """
    rows = pages.select("page_id", "url", F.coalesce(F.col("html").cast("string"), F.lit("")).cast("binary").alias("payload"))
    rows = rows.withColumn("digest", F.sha2("payload", 256))
    firsts = (
        rows.filter(F.octet_length("payload") >= least)
        .groupBy("digest").agg(F.min("page_id").alias("first"), F.count(F.lit(1)).alias("n"))
        .filter("n > 1").select("digest", "first")
    )
    return rows.join(firsts, "digest", "left")


def _record_id(page_id: int | None) -> str:
    """The id of a page's record, by which others refer to it; a record without a page has one that is drawn."""
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, str(page_id)) if page_id is not None else uuid.uuid4()}>"


def _record(row: dict, date: str = DATE) -> bytes:
    revisit = row["first"] is not None and row["first"] != row["page_id"]
    payload = b"" if revisit else row["payload"]
    head = [("WARC-Type", "revisit" if revisit else "response"), ("WARC-Record-ID", _record_id(row["page_id"])), ("WARC-Date", date), ("WARC-Payload-Digest", f"sha256:{row['digest']}"), ("X-Payload-Length", str(len(row["payload"])))]
    if row["page_id"] is not None:
        head.append(("X-Page-ID", str(row["page_id"])))
    if row["url"]:
        head.append(("WARC-Target-URI", " ".join(row["url"].split())))
    if revisit:
        head += [("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"), ("WARC-Refers-To", _record_id(row["first"])), ("X-Refers-To-Page-ID", str(row["first"]))]
    head += [("Content-Type", "text/html"), ("Content-Length", str(len(payload)))]
    return b"WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in head).encode() + END + payload + END + END


def write_archives(rows: DataFrame, folder: str, level: int = 1) -> DataFrame:
    """One archive per task, a gzip member per record; gives ``path, bytes, records`` of the files that count.

    A task that runs again writes under another name, so files of lost attempts are never listed.
    """

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, base = filesystem(folder)
        store.create_dir(base, recursive=True)
        name, out, size, n = f"part-{uuid.uuid4().hex}.warc.gz", None, 0, 0
        for batch in batches:
            for row in batch.to_pylist():
                out = out or store.open_output_stream(f"{base}/{name}", compression=None)
                press = zlib.compressobj(level, zlib.DEFLATED, 31)
                member = press.compress(_record(row)) + press.flush()
                out.write(member)
                size, n = size + len(member), n + 1
        if out:
            out.close()
            yield pa.RecordBatch.from_pydict({"path": [f"{folder}/{name}"], "bytes": [size], "records": [n]})

    return reliable(rows.select("page_id", "url", "payload", "digest", "first").mapInArrow(write, "path string, bytes long, records long"))


def _members(read, start: int, end: int, chunk: int = 1 << 20) -> Iterator[tuple[int, bytes]]:
    """Offset and content of each WARC member that starts in [start, end). ``read(at, n)`` gives up to n bytes."""
    at, window, base = start, read(start, chunk), start
    while at < end:
        k = window.find(MAGIC, at - base)
        if k < 0:
            at = max(at, base + len(window) - len(MAGIC) + 1)
            nxt = read(at, chunk)
            if len(nxt) < len(MAGIC):
                return
            base, window = at, nxt
            if window.find(MAGIC) < 0 and len(window) < chunk:
                return
            continue
        at = base + k
        if at >= end:
            return
        unzip, parts, size, pos, ok = zlib.decompressobj(31), [], 0, at, True
        data = window[k:]
        try:
            while not unzip.eof:
                if not data:
                    data = read(pos, chunk)
                    if not data:
                        ok = False
                        break
                got = unzip.decompress(data)
                pos += len(data)
                data = b""
                parts.append(got)
                size += len(got)
                if size >= len(VERSION) and not b"".join(parts[:8])[: len(VERSION)].startswith(VERSION):
                    ok = False
                    break
        except zlib.error:
            ok = False
        if not ok or size < len(VERSION):
            at += 1
            continue
        yield at, b"".join(parts)
        at = pos - len(unzip.unused_data)
        if at >= base + len(window) or at < base:
            base, window = at, read(at, chunk)


def _parsed(path: str, at: int, content: bytes) -> tuple:
    head, _, body = content.partition(END + END)
    fields = {}
    for line in head.split(END)[1:]:
        name, _, value = line.partition(b":")
        fields[name.strip().lower().decode("latin-1")] = value.strip().decode("utf-8", "replace")
    length = int(fields.get("content-length", "0"))
    number = lambda x: int(x) if x and x.lstrip("-").isdigit() else None
    refers = fields.get("x-refers-to-page-id")
    digest = fields.get("warc-payload-digest", "").rpartition(":")[2] or None
    return path, at, fields.get("warc-type"), fields.get("warc-record-id"), fields.get("warc-target-uri"), refers, digest, number(fields.get("x-payload-length")), number(fields.get("x-page-id")), body[:length]


def read_archives(files: DataFrame, split_bytes: int = 32 << 20) -> DataFrame:
    """The records of ``files`` (``path, bytes``), read in byte ranges. No file is read whole by one task unless it is one range."""
    parts = files.filter("bytes > 0").select("path", F.explode(F.sequence(F.lit(0).cast("long"), F.col("bytes") - 1, F.lit(split_bytes).cast("long"))).alias("start"))
    parts = parts.withColumn("end", F.col("start") + split_bytes)
    n = max(1, parts.count())
    names = [f.split()[0] for f in RECORDS.split(", ")]

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.string(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.binary()]
        schema = pa.schema(list(zip(names, kinds, strict=True)))
        for batch in batches:
            for part in batch.to_pylist():
                store, path = filesystem(part["path"])
                with store.open_input_file(path) as f:
                    total, rows, size = f.size(), [], 0
                    read = lambda at, n: f.read_at(max(0, min(n, total - at)), at) if at < total else b""  # noqa: B023, E731
                    for at, content in _members(read, part["start"], part["end"]):
                        rows.append(_parsed(part["path"], at, content))
                        size += len(content)
                        if size > 8 << 20:
                            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], schema=schema)
                            rows, size = [], 0
                    if rows:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], schema=schema)

    return parts.repartition(n, "path", "start").mapInArrow(scan, RECORDS)


def round_trip(spark: SparkSession, pages: DataFrame, split_bytes: int = 32 << 20) -> DataFrame:
    """Write ``pages`` as archives, read them back, and give the digest of each record.

    Null html is an empty payload; a null page_id stays null; repeated rows give repeated records. Digest and
    length of a response are taken from the payload that was read, those of a revisit from its header.
    """
    files = write_archives(with_revisits(pages), fresh_dir(spark, "warc"))
    own = F.col("record_type") == "response"
    return read_archives(files, split_bytes).select(
        "page_id",
        F.when(own, F.octet_length("payload").cast("long")).otherwise(F.col("payload_length")).alias("payload_bytes"),
        F.when(own, F.sha2("payload", 256)).otherwise(F.col("payload_digest")).alias("payload_digest"),
        "record_type",
        F.col("refers_to").cast("long").alias("refers_to"),
    )


ORACLE = """
    WITH p AS (SELECT page_id, coalesce(html, '') AS h, octet_length(encode(coalesce(html, ''))) AS n FROM pages),
    q AS (SELECT *, CASE WHEN n >= 100 THEN min(page_id) OVER (PARTITION BY h) END AS first FROM p)
    SELECT page_id, CAST(n AS BIGINT) AS payload_bytes, sha256(h) AS payload_digest,
      CASE WHEN first IS NOT NULL AND first <> page_id THEN 'revisit' ELSE 'response' END AS record_type,
      CASE WHEN first <> page_id THEN first END AS refers_to FROM q"""
