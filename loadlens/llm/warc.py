"""WARC archives: writing captures, reading records, and assembling transactions.

Each page becomes three records that name one another through WARC-Concurrent-To: a request, a
response (or a revisit of an equal payload), and metadata. Every record is a gzip member of its own, as
readers of such archives expect. Spark's text writer writes them, one a row, so they can go to any store that Spark
writes to; a member ends with a zero byte (the high byte of its length, as no member holds 16 MB or more: longer
records are several members), and that byte is the line separator. Files are renamed to ``.warc.gz``. They hold about
``FILE_BYTES`` before compression, by the mean size of a record, as the reader takes the compressed bytes of a file at a time;
it unpacks and cuts them by Content-Length record by record, and reads plain and otherwise gzipped archives too.

Assembly joins request, response and metadata records on the identifier of the response and gives one
nested row per capture; a revisit takes payload size from the record that it refers to. Large payload
groups only meet in joins of narrow rows, which adaptive execution can split.

Null html is an empty payload. Null urls are written as an empty target and read back as null. Of equal
payloads the smallest page_id is the response, null ids last; repeated rows of that id and payload are
responses each. Payloads under ``least_bytes`` are never revisits. Extra columns are ignored, an empty
table gives an archive without records.
"""

from __future__ import annotations

import base64
import hashlib
import re
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .work import cut, map_arrow, new_path, tidy

ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
RECORD_END = "\r\n\r\n"
#: bytes of a file before compression, about; bytes of a gzip member at most; bytes unpacked at once
FILE_BYTES, MEMBER_BYTES, PIECE_BYTES = 64 << 20, 8 << 20, 1 << 20
RECORD = "file string, record_id string, record_type string, concurrent_to string, refers_to string, target_uri string, date string, payload_digest string, payload_bytes long, sound boolean, fields string, payload binary"


def base32(digest: Column) -> Column:
    """Bare upper-case base32 of a SHA-1 in hexadecimal, in built-in functions: eight groups of 20 bits."""
    out = []
    for g in range(8):
        value = F.conv(F.substring(digest, 5 * g + 1, 5), 16, 10).cast("int")
        out += [F.substring(F.lit(ALPHABET), F.shiftright(value, s).bitwiseAND(F.lit(31)) + 1, F.lit(1)) for s in (15, 10, 5, 0)]
    return F.concat(*out)


def _uuid(kind: str, *parts: str) -> Column:
    h = F.md5(F.concat_ws("|", F.lit(kind), *[F.coalesce(F.col(p).cast("string"), F.lit("null")) for p in parts]))
    return F.concat(F.lit("<urn:uuid:"), F.concat_ws("-", *[F.substring(h, a, n) for a, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12))]), F.lit(">"))


def roles(pages: DataFrame, least_bytes: int = 0) -> DataFrame:
    """pages (page_id, url, html) with digest (hexadecimal), bytes, first (page_id of the response), response and copy."""
    body = F.coalesce(F.col("html"), F.lit("")).cast("binary")
    # keys without nulls, so that the join and the numbering of copies share one exchange of the payloads
    key = [F.coalesce("page_id", F.lit(0)).alias("k"), F.col("page_id").isNull().alias("none")]
    base = pages.select(F.col("page_id"), F.col("url"), F.col("html"), *key, F.sha1(body).alias("digest"), F.length(body).cast("long").alias("bytes"))
    thin = base.select(F.col("k").alias("_k"), F.col("none").alias("_none"), F.col("page_id").alias("_id"), F.col("digest").alias("_digest"))
    # a digest made anew, so that both sides of the next join are dealt and a very common one can be split
    first = thin.groupBy("_digest").agg(F.min("_id").alias("first")).select(F.substring("_digest", 1, 40).alias("_digest"), "first")
    role = thin.distinct().join(first, "_digest").drop("_id")
    same = (base["k"] == role["_k"]) & (base["none"] == role["_none"]) & (base["digest"] == role["_digest"])
    out = base.join(role, same).drop("_k", "_none", "_digest")
    copy = F.row_number().over(Window.partitionBy("k", "none", "digest").orderBy("url"))
    out = out.withColumn("response", F.col("page_id").eqNullSafe(F.col("first")) | (F.col("bytes") < least_bytes))
    return out.withColumn("copy", copy)


def _record(kind: str, record_id: Column, content_type: str, block: Column, *headers: Column) -> Column:
    length = F.octet_length(block).cast("string")
    head = F.concat_ws("\r\n", F.lit("WARC/1.1"), F.lit(f"WARC-Type: {kind}"), F.concat(F.lit("WARC-Record-ID: "), record_id), *headers, F.lit(f"Content-Type: {content_type}"), F.concat(F.lit("Content-Length: "), length))
    return F.concat(head, F.lit("\r\n\r\n"), block)


def records(pages: DataFrame, date: str = "2024-01-01T00:00:00Z", least_bytes: int = 0) -> DataFrame:
    """One string column: the records of all pages, three for each."""
    p = roles(pages, least_bytes)
    named = p.withColumns({
        "main": _uuid("main", "page_id", "digest", "copy"),
        "request": _uuid("request", "page_id", "digest", "copy"),
        "meta": _uuid("metadata", "page_id", "digest", "copy"),
    })
    named = named.withColumn("copy", F.lit(1)).withColumn("origin", _uuid("main", "first", "digest", "copy"))
    uri = F.regexp_replace(F.coalesce("url", F.lit("")), r"[\r\n]", "")
    common = [F.concat(F.lit("WARC-Target-URI: "), uri), F.lit(f"WARC-Date: {date}")]
    concurrent = lambda c: F.concat(F.lit("WARC-Concurrent-To: "), F.col(c))
    digest = F.concat(F.lit("WARC-Payload-Digest: sha1:"), base32(F.col("digest")))
    path = F.regexp_extract(uri, r"^[A-Za-z][A-Za-z0-9+.-]*://[^/]*(/.*)?$", 1)
    host = F.regexp_extract(uri, r"^[A-Za-z][A-Za-z0-9+.-]*://([^/]*)", 1)
    asked = F.concat(F.lit("GET "), F.when(path == "", "/").otherwise(path), F.lit(" HTTP/1.1\r\nHost: "), host, F.lit("\r\n\r\n"))
    status = F.concat(F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "), F.col("bytes").cast("string"), F.lit("\r\n\r\n"))
    request = _record("request", F.col("request"), "application/http; msgtype=request", asked, *common, concurrent("main"))
    response = _record("response", F.col("main"), "application/http; msgtype=response", F.concat(status, F.coalesce("html", F.lit(""))), *common, digest)
    revisit = _record("revisit", F.col("main"), "application/http; msgtype=response", status, *common, digest, F.concat(F.lit("WARC-Refers-To: "), F.col("origin")), F.lit("WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"))
    fields = F.concat(F.lit("page-id: "), F.coalesce(F.col("page_id").cast("string"), F.lit("")), F.lit("\r\n"))
    metadata = _record("metadata", F.col("meta"), "application/warc-fields", fields, *common, concurrent("main"))
    return named.select(F.explode(F.array(request, F.when(F.col("response"), response).otherwise(revisit), metadata)).alias("value"))


def _members(record: bytes, level: int = 5) -> bytes:
    """A record with its end as gzip members."""
    out = []
    for at in range(0, len(record), MEMBER_BYTES):
        pack = zlib.compressobj(level, zlib.DEFLATED, 31)
        out += [pack.compress(record[at : at + MEMBER_BYTES]), pack.flush()]
    return b"".join(out)


def write_archives(pages: DataFrame, path: str, records_per_file: int | None = None, least_bytes: int = 0) -> None:
    """Write the pages as WARC files under path."""
    spark = pages.sparkSession
    if records_per_file is None:
        mean = pages.agg(F.avg(F.octet_length("html"))).first()[0] or 0.0
        records_per_file = max(3, int(3 * FILE_BYTES / (mean + 2000)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        end = RECORD_END.encode()
        for batch in batches:
            held: list[bytes] = []
            size = 0
            for x in batch.column(0):
                held.append(_members(x.as_py() + end)[:-1])
                size += len(held[-1])
                if size > PIECE_BYTES:
                    yield pa.RecordBatch.from_arrays([pa.array(held, pa.binary())], names=["value"])
                    held, size = [], 0
            yield pa.RecordBatch.from_arrays([pa.array(held, pa.binary())], names=["value"])

    packed = map_arrow(records(pages, least_bytes=least_bytes).select(F.col("value").cast("binary")), run, "value binary")
    packed.select(F.col("value").cast("string")).write.option("lineSep", "\0").option("maxRecordsPerFile", records_per_file).text(path)
    hadoop = spark._jvm.org.apache.hadoop.fs
    folder = hadoop.Path(path)
    store = folder.getFileSystem(spark._jsc.hadoopConfiguration())
    for status in store.listStatus(folder):
        name = status.getPath().getName()
        if name.startswith("part-") and name.endswith(".txt"):
            store.rename(status.getPath(), hadoop.Path(folder, name.removesuffix(".txt") + ".warc.gz"))


def _unpacked(raw: bytes) -> Iterator[bytes]:
    """Pieces of an archive whose members are gzipped, or plain; what a broken member still gives is kept."""
    if raw[:2] != b"\x1f\x8b":
        yield from (raw[at : at + PIECE_BYTES] for at in range(0, len(raw), PIECE_BYTES))
        return
    view, at = memoryview(raw), 0
    while raw[at : at + 2] == b"\x1f\x8b":
        member = zlib.decompressobj(31)
        while not member.eof and at < len(raw):
            piece = view[at : at + (1 << 16)]
            try:
                got = member.decompress(piece)
            except zlib.error:
                return
            at += len(piece) - len(member.unused_data)
            if got:
                yield got


def _parsed(pieces: Iterator[bytes]) -> Iterator[tuple]:
    """(headers with lower-case names, block, whether the block is whole) of each record of an archive; one record is held at a time."""
    held, more = bytearray(), True

    def filled(size: int) -> bool:
        nonlocal more
        while more and len(held) < size:
            got = next(pieces, None)
            if got is None:
                more = False
            else:
                held.extend(got)
        return len(held) >= size

    def found(mark: bytes, start: int) -> int:
        while (at := held.find(mark, start)) < 0:
            start = max(start, len(held) - len(mark))
            if not filled(len(held) + 1):
                return -1
        return at

    while True:
        while filled(1) and held[0] in b"\r\n":
            del held[: len(held) - len(held.lstrip(b"\r\n"))]
        if not held:
            return
        filled(5)
        stop = found(b"\r\n\r\n", 0) if held.startswith(b"WARC/") else -1
        if stop < 0:
            yield {}, b"", False
            at = found(b"\r\nWARC/1.", 1)
            if at < 0:
                return
            del held[:at]
            continue
        fields: dict[str, str] = {}
        for line in bytes(held[:stop]).split(b"\r\n")[1:]:
            name, _, value = line.partition(b":")
            fields[name.strip().lower().decode("utf-8", "replace")] = value.strip().decode("utf-8", "replace")
        size = int(fields["content-length"]) if re.fullmatch("[0-9]+", fields.get("content-length", "")) else 0
        whole = filled(stop + 4 + size)
        yield fields, bytes(held[stop + 4 : stop + 4 + size]), whole
        del held[: stop + 4 + size]


def read_records(spark: SparkSession, path: str, payloads: bool = True) -> DataFrame:
    """One row per record; payload_digest and payload_bytes are those of the payload that was read (null without one)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.string()] * 8 + [pa.int64(), pa.bool_(), pa.string(), pa.binary()]
        names = [part.split()[0] for part in RECORD.split(", ")]
        for batch in batches:
            for file, content in zip(batch.column(0), batch.column(1), strict=True):
                rows: list[tuple] = []
                held = 0

                def out(rows: list[tuple]) -> pa.RecordBatch:
                    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)

                for h, block, sound in _parsed(_unpacked(content.as_py())):
                    kind = h.get("warc-type")
                    body, digest, size = None, h.get("warc-payload-digest", "").removeprefix("sha1:") or None, None
                    if kind == "response":
                        _, mark, body = block.partition(b"\r\n\r\n") if block.startswith(b"HTTP/") else (b"", b"\r\n", block)
                        size, digest = len(body), base64.b32encode(hashlib.sha1(body).digest()).decode()
                    text = block.decode("utf-8", "replace") if kind in ("metadata", "warcinfo", "request") else None
                    rows.append((file.as_py(), h.get("warc-record-id"), kind, h.get("warc-concurrent-to"), h.get("warc-refers-to"), h.get("warc-target-uri") or None, h.get("warc-date"), digest, size, sound, text, body if payloads else None))
                    held += len(body or b"") * payloads
                    if len(rows) >= 2000 or held > 8 << 20:
                        yield out(rows)
                        rows, held = [], 0
                if rows:
                    yield out(rows)

    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.warc*").load(path).select("path", "content")
    return files.mapInArrow(tidy(run), RECORD)


def captures(read: DataFrame) -> DataFrame:
    """A row per capture: capture_id, target_uri, date, and request, response and metadata as structs."""
    main = read.where(F.col("record_type").isin("response", "revisit"))
    capture = main.select(F.col("record_id").alias("capture_id"), "target_uri", "date", F.struct("record_id", "record_type", "refers_to", "payload_digest", "payload_bytes", "payload", "sound").alias("response"))
    side = lambda kind: read.where(F.col("record_type") == kind).select(F.col("concurrent_to").alias("capture_id"), F.struct("record_id", "fields", "sound").alias(kind))
    return capture.join(side("request"), "capture_id", "left").join(side("metadata"), "capture_id", "left")


def transactions(read: DataFrame) -> DataFrame:
    """captures with payload_bytes, payload_digest and origin (payload_bytes and metadata of the response that a revisit refers to)."""
    whole = captures(read)
    known = whole.where("response.record_type = 'response'").select(F.col("capture_id").alias("_origin"), F.struct(F.col("response.payload_bytes").alias("payload_bytes"), F.col("metadata").alias("metadata")).alias("origin"))
    return whole.join(known, F.col("response.refers_to") == F.col("_origin"), "left").drop("_origin").withColumn("payload_bytes", F.coalesce("response.payload_bytes", "origin.payload_bytes")).withColumn("payload_digest", F.col("response.payload_digest"))


def page_id_of(metadata: str) -> Column:
    return F.regexp_extract(F.col(f"{metadata}.fields"), r"(?m)^page-id: (-?\d+)", 1).try_cast("long")


def round_trip(pages: DataFrame, path: str | None = None, least_bytes: int = 0) -> DataFrame:
    """Write pages, read them back and assemble them without payloads: a row per page."""
    spark = pages.sparkSession
    path = path or new_path(spark, "warc")
    write_archives(pages, path, least_bytes=least_bytes)
    read = read_records(spark, path, payloads=False)
    # of a request only its identifiers are joined here, and of no record its address or date
    slim = read.withColumn("fields", F.when(F.col("record_type") == "metadata", F.col("fields"))).withColumns({"target_uri": F.lit(None).cast("string"), "date": F.lit(None).cast("string")})
    found = captures(cut(slim, "warc-records"))
    each = found.select("capture_id", page_id_of("metadata").alias("page_id"), "response.record_type", "response.refers_to", "response.payload_bytes", "response.payload_digest")
    first = each.where("record_type = 'response'").select(F.col("capture_id").alias("_origin"), F.col("page_id").alias("_first"), F.col("payload_bytes").alias("_bytes"))
    # responses refer to nothing: a key of their own each, so that they do not meet in one task
    asked = each.withColumn("_key", F.coalesce("refers_to", F.concat(F.lit("none "), "capture_id"))).drop("refers_to")
    out = asked.join(first, F.col("_key") == F.col("_origin"), "left")
    return out.select("page_id", F.coalesce("payload_bytes", "_bytes").alias("payload_bytes"), "payload_digest", "record_type", F.col("_first").alias("refers_to"))
