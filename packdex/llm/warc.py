"""WARC archives: writing captures, reading records back, and assembling transactions.

Each capture is written as a request, a response or revisit, and a metadata record; request and metadata point to the
response by WARC-Concurrent-To. The writer is Spark's own text sink, whose line separator is the end of a record, so
that archives go to any file system that Spark writes to and are committed as Spark commits files.
"""

from __future__ import annotations

import base64
import hashlib
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

CRLF = "\r\n"
END = CRLF + CRLF
#: Captures of an archive file, and bytes of their payloads, at most; a larger payload has a file of its own.
FILE_CAPTURES = 4_000
FILE_BYTES = 256 << 20
#: Parts into which the captures of one payload are dealt when they look up its first capture.
SALTS = 16
DATE = "2000-01-01T00:00:00Z"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"

_BASE32 = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"


def base32_of_hex(digest: Column, hex_digits: int = 40) -> Column:
    """Base32 of a hexadecimal digest of a multiple of 5 digits: each 5 digits are 20 bits, or 4 letters."""
    letters = []
    for at in range(1, hex_digits, 5):
        bits = F.conv(F.substring(digest, at, 5), 16, 10).cast("int")
        letters += [F.substring(F.lit(_BASE32), F.shiftright(bits, s).bitwiseAND(F.lit(31)) + 1, F.lit(1)) for s in (15, 10, 5, 0)]
    return F.concat(*letters)


def _record_id(kind: str, key: Column) -> Column:
    h = F.md5(F.concat(F.lit(f"{kind}:"), F.coalesce(key.cast("string"), F.lit(""))))
    return F.concat(F.lit("<urn:uuid:"), F.concat_ws("-", *(F.substring(h, a, n) for a, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12)))), F.lit(">"))


def _record(kind: Column | str, headers: list[tuple[str, Column]], content_type: Column | str, block: Column) -> Column:
    """A record up to its end mark; a header whose value is null is left out."""
    text = lambda x: F.lit(x) if isinstance(x, str) else x
    lines = [F.concat(F.lit("WARC-Type: "), text(kind)), *(F.concat(F.lit(f"{name}: "), value) for name, value in headers)]
    lines += [F.concat(F.lit("Content-Type: "), text(content_type)), F.concat(F.lit("Content-Length: "), F.octet_length(block).cast("string"))]
    return F.concat(F.lit("WARC/1.1" + CRLF), F.concat_ws(CRLF, *lines), F.lit(END), block)


def digested(pages: DataFrame, id_col: str = "page_id", payload_col: str = "html", least_bytes: int = 0) -> DataFrame:
    """``pages`` with __bytes, __sha1 and __first: the smallest id of the captures of an equal payload.

    Captures look up the first of their payload by digest, length and a salt from their own id, so that those of one
    payload are dealt over several tasks; payloads that occur once meet only their own row.
    """
    payload = F.coalesce(F.col(payload_col), F.lit(""))
    salt = F.pmod(F.xxhash64(id_col), F.lit(SALTS))
    rows = pages.withColumns({"__payload": payload, "__bytes": F.octet_length(payload).cast("bigint"), "__sha1": F.sha1(payload.cast("binary")), "__salt": salt})
    if least_bytes < 0:
        raise ValueError("least_bytes is negative")
    groups = rows.select(id_col, "__sha1", "__bytes", "__salt").groupBy("__sha1", "__bytes").agg(F.min(id_col).alias("__first"), F.count("*").alias("__n"))
    firsts = groups.filter(f"__n > 1 and __bytes >= {least_bytes}").withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1)))).select("__sha1", "__bytes", F.col("__salt").cast("bigint").alias("__salt"), "__first")
    ids = rows.select(id_col, "__sha1", "__bytes", "__salt").join(firsts, ["__sha1", "__bytes", "__salt"]).filter(F.col(id_col) > F.col("__first"))
    # A row finds its own payload's first capture, whatever else its id has.
    again = ids.select(F.col(id_col).alias("__again"), F.col("__sha1").alias("__sha1_again"), F.col("__bytes").alias("__bytes_again"), "__first").distinct()
    own = (F.col(id_col) == F.col("__again")) & (F.col("__sha1") == F.col("__sha1_again")) & (F.col("__bytes") == F.col("__bytes_again"))
    return rows.join(again, own, "left").drop("__again", "__sha1_again", "__bytes_again", "__salt")


def write_archives(pages: DataFrame, path: str, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html", least_bytes: int = 0, date: str = DATE, file_captures: int = FILE_CAPTURES) -> None:
    """Gzipped archives at ``path``: request, response or revisit, and metadata of each row.

    Of captures of equal payloads of ``least_bytes`` or more the one with the smallest id is a response, the others
    are revisits; smaller ones are all responses. A null payload counts as empty and a null url gives no target; line
    breaks in a url are percent-encoded. Rows that share an id are captures of their own, each with the fate of its
    payload; a null id is never first and revisits nothing. An empty table gives archives without records.
    """
    rows = digested(pages.select(F.col(id_col).alias("__id"), F.col(url_col).alias("__url"), F.col(payload_col).alias("__html")), "__id", "__html", least_bytes)
    url = F.regexp_replace(F.regexp_replace("__url", "\r", "%0D"), "\n", "%0A")
    # A capture is named by its id and payload, so that rows that share an id stay apart.
    named = lambda key: F.concat_ws("/", key.cast("string"), "__sha1", F.col("__bytes").cast("string"))
    own, revisit = _record_id("capture", named(F.col("__id"))), F.col("__first").isNotNull()
    digest = F.concat(F.lit("sha1:"), base32_of_hex(F.col("__sha1")))
    head = F.concat(F.lit(f"HTTP/1.1 200 OK{CRLF}Content-Type: text/html; charset=utf-8{CRLF}Content-Length: "), F.col("__bytes").cast("string"), F.lit(END))
    when = ("WARC-Date", F.lit(date))
    target = ("WARC-Target-URI", url)
    near = ("WARC-Concurrent-To", own)
    request = _record("request", [("WARC-Record-ID", _record_id("request", named(F.col("__id")))), when, target, near], "application/http; msgtype=request", F.concat(F.lit("GET "), F.coalesce(url, F.lit("/")), F.lit(f" HTTP/1.1{CRLF}Accept: text/html{END}")))
    capture = _record(
        F.when(revisit, "revisit").otherwise("response"),
        [("WARC-Record-ID", own), when, target, ("WARC-Payload-Digest", digest), ("WARC-Profile", F.when(revisit, REVISIT_PROFILE)), ("WARC-Refers-To", F.when(revisit, _record_id("capture", named(F.col("__first")))))],
        "application/http; msgtype=response",
        F.concat(head, F.when(revisit, "").otherwise(F.col("__payload"))),
    )
    fields = F.concat_ws(CRLF, F.concat(F.lit("page-id: "), F.col("__id").cast("string")), F.concat(F.lit("refers-to-page-id: "), F.col("__first").cast("string")), F.lit(""))
    metadata = _record("metadata", [("WARC-Record-ID", _record_id("metadata", named(F.col("__id")))), when, target, near], "application/warc-fields", fields)
    out = rows.select(F.concat_ws(END, request, capture, metadata).alias("value"), "__bytes")
    # Payloads so large that a file of many would pass the bound are written by themselves, fewer to a file.
    largest = pages.agg(F.max(F.octet_length(payload_col))).first()[0] or 0
    common = FILE_BYTES // file_captures
    parts = [(out, file_captures)] if largest <= common else [(out.filter(F.col("__bytes") <= common), file_captures), (out.filter(F.col("__bytes") > common), max(1, FILE_BYTES // largest))]
    for part, most in parts:
        part.select("value").write.mode("append").option("lineSep", END).option("compression", "gzip").option("maxRecordsPerFile", most).text(path)


_HEADERS = {"record_id": "warc-record-id", "concurrent_to": "warc-concurrent-to", "refers_to": "warc-refers-to", "target_uri": "warc-target-uri", "date": "warc-date", "claimed_digest": "warc-payload-digest"}
_RECORDS = "warc_type string, record_id string, concurrent_to string, refers_to string, target_uri string, date string, claimed_digest string, http_length bigint, payload_bytes bigint, payload_digest string, fields string, payload binary"


def parse_records(chunks: Iterator[bytes]) -> Iterator[tuple[dict[str, str], bytes]]:
    """Headers (names in lower case) and block of each record of an archive that comes in chunks of bytes."""
    held, need = bytearray(), 0
    chunks = iter(chunks)
    more = True
    while more:
        while more and len(held) < need:
            piece = next(chunks, None)
            more = piece is not None
            held += piece or b""
        at = 0
        while True:
            head = held.find(END.encode(), at)
            if head < 0:
                need = max(len(held) + 1, at + 1)
                break
            lines = held[at:head].decode("utf-8", "replace").split(CRLF)
            if not lines[0].startswith("WARC/"):
                raise ValueError(f"no WARC record begins with {lines[0][:40]!r}")
            headers = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
            size = int(headers["content-length"])
            end = head + 4 + size
            if len(held) < end + 4:
                need = end + 4
                if not more:
                    raise ValueError("an archive ends within a record")
                break
            yield headers, bytes(held[head + 4 : end])
            at = end + 4
        del held[:at]
        need -= at
    if held.strip():
        raise ValueError("an archive ends within a record")


def _unzipped(content: memoryview | bytes, step: int = 1 << 20) -> Iterator[bytes]:
    """The bytes of an archive, gunzipped if it is; both what is read and what is made come in steps."""
    view = memoryview(content)
    if bytes(view[:2]) != b"\x1f\x8b":
        yield from (bytes(view[a : a + step]) for a in range(0, len(view), step))
        return
    d, at, data = zlib.decompressobj(31), 0, b""
    while at < len(view) or data:
        if not data:
            data, at = bytes(view[at : at + step]), at + step
        out = d.decompress(data, step)
        if out:
            yield out
        if d.eof:  # another member may follow
            data, d = d.unused_data, zlib.decompressobj(31)
        else:
            data = d.unconsumed_tail
    while not d.eof and (out := d.decompress(b"", step)):
        yield out


def read_records(spark: SparkSession, path: str, with_payload: bool = True) -> DataFrame:
    """A row for each record of the archives at ``path``, in no order.

    For records of HTTP messages, ``payload_bytes`` and ``payload_digest`` (bare base32 of SHA-1) are those of what
    stands after the HTTP header, and ``http_length`` its stated length; ``fields`` is the block of a metadata record.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [x.split()[0] for x in _RECORDS.split(", ")]
        types = [pa.binary() if x.endswith("binary") else pa.int64() if x.endswith("bigint") else pa.string() for x in _RECORDS.split(", ")]
        for batch in batches:
            for k in range(batch.num_rows):
                out, size = [], 0
                for headers, block in parse_records(_unzipped(batch.column(0)[k].as_buffer())):
                    kind = headers.get("warc-type")
                    row = dict.fromkeys(names) | {"warc_type": kind} | {c: headers.get(h) for c, h in _HEADERS.items()}
                    if headers.get("content-type", "").startswith("application/http"):
                        http, _, payload = block.partition(END.encode())
                        stated = [x.split(b":", 1)[1] for x in http.lower().split(b"\r\n") if x.startswith(b"content-length:")]
                        row |= {"http_length": int(stated[0]) if stated else None, "payload_bytes": len(payload), "payload_digest": base64.b32encode(hashlib.sha1(payload).digest()).decode()}
                        if with_payload:
                            row["payload"] = payload
                            size += len(payload)
                    elif kind == "metadata":
                        row["fields"] = block.decode("utf-8", "replace")
                    out.append(row)
                    if len(out) >= 2_000 or size > 4 << 20:
                        yield pa.RecordBatch.from_pylist(out, pa.schema([*zip(names, types)]))
                        out, size = [], 0
                if out:
                    yield pa.RecordBatch.from_pylist(out, pa.schema([*zip(names, types)]))

    return spark.read.format("binaryFile").load(path).select("content").mapInArrow(run, _RECORDS)


def assemble(records: DataFrame) -> DataFrame:
    """One nested row for each capture: its response or revisit, with the request and metadata concurrent to it.

    Requests and metadata are joined by their WARC-Concurrent-To. A capture without one of them has null there; of
    several, the one with the smallest record id is taken. A record that repeats an id is a capture of its own.
    """
    part = lambda kind, *cols: records.filter(F.col("warc_type") == kind).select("concurrent_to", F.struct("record_id", *cols).alias(kind)).filter("concurrent_to is not null").groupBy("concurrent_to").agg(F.min(kind).alias(kind))
    captures = records.filter(F.col("warc_type").isin("response", "revisit"))
    requests, metadata = part("request", "target_uri", "date").withColumnRenamed("concurrent_to", "__a"), part("metadata", "fields").withColumnRenamed("concurrent_to", "__b")
    full = captures.join(requests, F.col("record_id") == F.col("__a"), "left").join(metadata, F.col("record_id") == F.col("__b"), "left")
    return full.select("record_id", "warc_type", "target_uri", "date", F.struct("refers_to", "claimed_digest", "http_length", "payload_bytes", "payload_digest", "payload").alias("capture"), "request", "metadata")


def field(block: Column, name: str) -> Column:
    """The value of a field of a metadata block, or null."""
    return F.nullif(F.regexp_extract(block, rf"(?m)^{name}: (.*?)\r?$", 1), F.lit(""))
