"""Web archive records: writing, reading, and assembling the records of a capture.

Archives are plain WARC 1.1 files inside one gzip stream each. They are written
and read with Spark's own file sources, so any file system that Spark knows
will do, and a lost task leaves no half file. A record is the text between two
separators for the writer (every record ends with CR LF CR LF); the reader goes
by ``Content-Length`` alone, so payloads may hold anything.
"""

from __future__ import annotations

import re
import zlib

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_CRLF = "\r\n"
_END = "\r\n\r\n"
LINK_HEADER = "warc-concurrent-to"
READ_SCHEMA = "record_id string, record_type string, target_uri string, refers_to string, concurrent_to array<string>, headers map<string,string>, payload binary"
_ARROW = pa.schema(
    [
        ("record_id", pa.string()),
        ("record_type", pa.string()),
        ("target_uri", pa.string()),
        ("refers_to", pa.string()),
        ("concurrent_to", pa.list_(pa.string())),
        ("headers", pa.map_(pa.string(), pa.string())),
        ("payload", pa.binary()),
    ]
)


def _clean(value: Column) -> Column:
    """Header values hold no line ends and no control characters."""
    return F.regexp_replace(F.coalesce(value.cast("string"), F.lit("")), r"[\x00-\x1F\x7F]+", " ")


def record(kind: str, record_id: Column, headers: list[tuple[str, Column | str]], block: Column) -> Column:
    """The text of one record without its closing separator; ``block`` is binary."""
    lines = [F.lit(f"WARC/1.1{_CRLF}WARC-Type: {kind}{_CRLF}WARC-Record-ID: <"), record_id, F.lit(f">{_CRLF}")]
    for name, value in headers:
        lines += [F.lit(f"{name}: "), F.lit(value) if isinstance(value, str) else value, F.lit(_CRLF)]
    lines += [F.lit("Content-Length: "), F.octet_length(block).cast("string"), F.lit(_END)]
    return F.concat(F.concat(*lines).cast("binary"), block).cast("string")


def mark_revisits(pages: DataFrame, key: str, payload: str, least_bytes: int = 100, tie: str | None = None) -> DataFrame:
    """Adds ``digest`` (SHA-256 in hex), ``size`` and ``first``: the smallest key with an equal payload.

    ``first`` is null for a payload that is alone or shorter than ``least_bytes``,
    and for the row with the smallest key itself. ``tie`` decides between rows of
    the same key; ``first`` then is a struct of key and tie.
    """
    own = F.struct(key, tie) if tie else F.col(key)
    told = pages.withColumn("digest", F.sha2(F.col(payload), 256)).withColumn("size", F.octet_length(payload).cast("bigint"))
    repeated = told.where(F.col("size") >= least_bytes).groupBy("digest").agg(F.min(own).alias("first"), F.count("*").alias("n")).where("n > 1").select("digest", "first")
    return told.join(repeated, "digest", "left").withColumn("first", F.when((F.col("first") < own) & (F.col("size") >= least_bytes), F.col("first")))


def capture_records(pages: DataFrame, key: str = "page_id", url: str = "url", html: str = "html", date: str = "2024-01-01T00:00:00Z") -> DataFrame:
    """Three records for each page: request, response or revisit, and metadata.

    The request and the metadata name the response in ``WARC-Concurrent-To``. A
    revisit has an empty body, and names the record with the equal payload.
    Null html is an empty payload, a null url an empty target. Rows with a null
    key are left out. Where keys repeat, record ids hold a hash of url and payload
    beside the key: rows that repeat a key with another url or payload are captures
    of their own, rows equal in all three are one capture, written as often as it comes.
    """
    rows = pages.select(F.col(key).cast("bigint").alias("k"), _clean(F.col(url)).alias("uri"), F.coalesce(F.col(html).cast("string").cast("binary"), F.lit(b"")).alias("body")).where("k is not null")
    unique = rows.groupBy("k").agg(F.count("*").alias("n")).where("n > 1").isEmpty()
    tie = F.lit("") if unique else F.concat(F.hex(F.xxhash64("uri", "body")), F.lit(":"))
    told = mark_revisits(rows.withColumn("tie", tie), "k", "body", tie="tie")

    def name(kind: str, k: str = "k", tie: str = "tie") -> Column:
        return F.concat(F.lit(f"urn:capture:{kind}:"), F.col(tie), F.col(k).cast("string"))

    def angled(c: Column) -> Column:
        return F.concat(F.lit("<"), c, F.lit(">"))

    target = ("WARC-Target-URI", F.col("uri"))
    when = ("WARC-Date", date)
    digest = ("WARC-Payload-Digest", F.concat(F.lit("sha256:"), F.col("digest")))
    http = F.concat(F.lit(f"HTTP/1.1 200 OK{_CRLF}Content-Type: text/html; charset=utf-8{_CRLF}Content-Length: "), F.col("size").cast("string"), F.lit(_END)).cast("binary")
    get = F.concat(F.lit("GET "), F.col("uri"), F.lit(f" HTTP/1.1{_END}")).cast("binary")
    response = record("response", name("response"), [target, when, digest, ("Content-Type", "application/http; msgtype=response")], F.concat(http, F.col("body")))
    revisit = record(
        "revisit",
        name("response"),
        [target, when, digest, ("WARC-Refers-To", angled(name("response", "first.k", "first.tie"))), ("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"), ("Content-Type", "application/http; msgtype=response")],
        http,
    )
    request = record("request", name("request"), [target, when, ("WARC-Concurrent-To", angled(name("response"))), ("Content-Type", "application/http; msgtype=request")], get)
    facts = F.concat(F.lit("page: "), F.col("k").cast("string"), F.lit(_CRLF)).cast("binary")
    metadata = record("metadata", name("metadata"), [target, when, ("WARC-Concurrent-To", angled(name("response"))), ("Content-Type", "application/warc-fields")], facts)
    return told.select(F.explode(F.array(request, F.when(F.col("first").isNull(), response).otherwise(revisit), metadata)).alias("value"))


def records_per_file(pages: DataFrame, html: str = "html", file_mb: int = 64, most: int = 6000) -> int:
    """How many records of these pages fill a file of about ``file_mb``; three come of each page."""
    mean = pages.agg(F.avg(F.octet_length(html))).first()[0] or 0.0
    return max(3, min(most, int(3 * (file_mb << 20) / (mean + 1500))))


def write_archives(records: DataFrame, path: str, records_per_file: int = 6000) -> None:
    """Writes ``records(value)`` as gzip archives; a file holds at most ``records_per_file`` records."""
    records.write.mode("overwrite").option("lineSep", _END).option("compression", "gzip").option("maxRecordsPerFile", records_per_file).text(path)


_HEAD_END = re.compile(rb"\r?\n\r?\n")


def parse_archive(data: bytes):
    """``(headers, block)`` of each record; header names in lower case, repeated ones in a list.

    A truncated or malformed tail ends the file's records.
    """
    at = 0
    while True:
        at = data.find(b"WARC/", at)
        head = _HEAD_END.search(data, at) if at >= 0 else None
        if not head:
            return
        headers: dict[str, list[str]] = {}
        last = None
        for line in data[at : head.start()].decode("utf-8", "replace").split("\n")[1:]:
            line = line.rstrip("\r")
            if line[:1] in " \t" and last:
                headers[last][-1] += " " + line.strip()
                continue
            field, colon, value = line.partition(":")
            if colon:
                last = field.strip().lower()
                headers.setdefault(last, []).append(value.strip())
        size = (headers.get("content-length") or [""])[0]
        if not size.isdigit() or head.end() + int(size) > len(data):
            return
        at = head.end() + int(size)
        yield headers, data[head.end() : at]


def _inflate(data: bytes) -> bytes:
    """All gzip members of ``data``; plain data as it is."""
    if data[:2] != b"\x1f\x8b":
        return data
    out = []
    while data[:2] == b"\x1f\x8b":
        member = zlib.decompressobj(31)
        out.append(member.decompress(data))
        data = member.unused_data
    return b"".join(out)


def http_payload(headers: dict[str, list[str]], block: bytes) -> bytes:
    """The block without the HTTP head, for records that carry HTTP."""
    if (headers.get("content-type") or [""])[0].startswith("application/http"):
        head = _HEAD_END.search(block)
        return block[head.end() :] if head else b""
    return block


def _bare(value: str | None) -> str | None:
    return value.strip("<> ") if value else None


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """Every record of the archives below ``path``; see ``READ_SCHEMA``."""

    def run(parts):
        for part in parts:
            for at in range(part.num_rows):
                rows, size = [], 0
                for headers, block in parse_archive(_inflate(part.column(0)[at].as_py())):
                    payload = http_payload(headers, block)
                    one = {k: v[-1] for k, v in headers.items()}
                    rows.append((_bare(one.get("warc-record-id")), one.get("warc-type"), _bare(one.get("warc-target-uri")), _bare(one.get("warc-refers-to")), [_bare(x) for x in headers.get(LINK_HEADER, [])], list(one.items()), payload))
                    size += len(payload)
                    if size > 1 << 22:
                        yield _columns(rows)
                        rows, size = [], 0
                if rows:
                    yield _columns(rows)

    files = spark.read.format("binaryFile").option("recursiveFileLookup", "true").option("pathGlobFilter", "*.gz").load(path).select("content")
    return files.mapInArrow(run, READ_SCHEMA)


def _columns(rows: list[tuple]):
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), _ARROW)], schema=_ARROW)


def assemble(records: DataFrame, keep: list[str] | None = None) -> DataFrame:
    """One nested row for each capture: ``(capture_id, response, requests, metadata)``.

    A capture is anchored at its response, revisit or resource record. Requests and
    metadata belong to the anchor that they name in ``concurrent_to``, or that
    names them; or, in a second step, to the anchor of a record that they name
    or that names them. Records that reach no anchor are left out; a record
    named twice counts once, and so does a record that is there twice. ``keep``
    limits the nested columns.
    """
    fields = keep or [c for c in records.columns if c not in ("concurrent_to",)]
    whole = F.struct(*fields)
    anchors = records.where(F.col("record_type").isin("response", "revisit", "resource")).dropDuplicates(["record_id"])
    others = records.where(F.col("record_type").isin("request", "metadata")).dropDuplicates(["record_id"])
    ids = others.select("record_id", "concurrent_to")
    names = ids.select("record_id", F.explode("concurrent_to").alias("other"))
    of_anchor = anchors.select(F.col("record_id").alias("anchor"))
    named = names.join(of_anchor, F.col("other") == F.col("anchor"), "left_semi").select("record_id", F.col("other").alias("anchor"))
    naming = anchors.select(F.col("record_id").alias("anchor"), F.explode("concurrent_to").alias("record_id")).select("record_id", "anchor")
    direct = named.unionByName(naming).groupBy("record_id").agg(F.min("anchor").alias("anchor"))
    # records whose only links lead to other requests or metadata
    far = names.join(of_anchor, F.col("other") == F.col("anchor"), "left_anti").select("record_id", "other")
    links = far.unionByName(far.select(F.col("other").alias("record_id"), F.col("record_id").alias("other")))
    second = links.join(direct.select(F.col("record_id").alias("other"), "anchor"), "other").groupBy("record_id").agg(F.min("anchor").alias("anchor2"))
    placed = others.join(direct, "record_id", "left").join(second, "record_id", "left").select("record_type", F.coalesce("anchor", "anchor2").alias("anchor"), whole.alias("body")).where("anchor is not null")
    grouped = placed.groupBy("anchor").agg(F.collect_list(F.when(F.col("record_type") == "request", F.col("body"))).alias("requests"), F.collect_list(F.when(F.col("record_type") == "metadata", F.col("body"))).alias("metadata"))
    base = anchors.select(F.col("record_id").alias("capture_id"), whole.alias("response"))
    empty = F.array().cast(grouped.schema["requests"].dataType)
    return base.join(grouped, F.col("capture_id") == F.col("anchor"), "left").select("capture_id", "response", F.coalesce("requests", empty).alias("requests"), F.coalesce("metadata", empty).alias("metadata"))
