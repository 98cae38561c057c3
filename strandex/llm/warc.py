"""WARC archives: writing captures with revisits, reading records, assembling transactions."""

from __future__ import annotations

import hashlib
import zlib

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import cut

CRLF = "\r\n"
#: Payloads under this many bytes are never deduplicated: a revisit would be no smaller.
MIN_REVISIT_BYTES = 100


def _uuid(c: Column) -> Column:
    h = F.md5(c.cast("binary"))
    return F.concat(
        F.lit("<urn:uuid:"), F.substring(h, 1, 8), F.lit("-"), F.substring(h, 9, 4), F.lit("-"), F.substring(h, 13, 4), F.lit("-"),
        F.substring(h, 17, 4), F.lit("-"), F.substring(h, 21, 12), F.lit(">"),
    )


def _record(head: list[tuple[str, Column]], block: Column) -> Column:
    """One record without the two line ends that close it; a field with a null value is left out."""
    fields = [F.coalesce(F.concat(F.lit(f"{k}: "), v, F.lit(CRLF)), F.lit("")) for k, v in head]
    return F.concat(
        F.lit("WARC/1.1" + CRLF), *fields, F.lit("Content-Length: "), F.octet_length(block).cast("string"), F.lit(CRLF + CRLF), block
    )


def captures(pages: DataFrame, min_bytes: int = MIN_REVISIT_BYTES) -> tuple[DataFrame, int]:
    """page_id, url, html, digest, bytes, capture (unique), first (id and url of the page that holds an equal payload first, or null), and the bytes of the largest payload.

    Equal payloads meet by digest. Only ids are aggregated, before they move, and
    written: the join back is between two shuffles, so that Spark splits a payload that
    very many pages hold. Payloads too small to be a revisit keep apart.
    """
    rows = pages.select(
        F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce(F.col("html").cast("string"), F.lit("")).alias("html")
    ).withColumn("digest", F.sha2("html", 256)).withColumn("bytes", F.octet_length("html").cast("long"))
    seen = rows.where(F.col("bytes") >= min_bytes).groupBy("digest").agg(
        F.min(F.when(F.col("page_id").isNotNull(), F.struct("page_id", "url"))).alias("first"), F.count("*").alias("n"), F.max("bytes").alias("bytes")
    )
    seen = cut(seen, "digests")
    most = seen.agg(F.max("bytes")).first()[0] or min_bytes
    shared = seen.where("n > 1").select(F.col("digest").alias("_d"), "first")
    key = F.when(F.col("bytes") >= min_bytes, F.col("digest")).otherwise(F.concat(F.lit("-"), F.xxhash64("page_id", "url").cast("string")))
    joined = rows.withColumn("_key", key).join(shared, F.col("_key") == F.col("_d"), "left").drop("_key", "_d")
    # the row's own number makes captures of repeated rows differ
    return joined.withColumn("capture", F.concat_ws("|", "page_id", "digest", F.monotonically_increasing_id().cast("string"))), int(most)


def write_warc(pages: DataFrame, path: str, date: str = "2000-01-01T00:00:00Z", records_per_file: int = 30_000, bytes_per_file: int = 1 << 30) -> None:
    """Write request, response (or revisit) and metadata records, concurrent to each other, as gzipped WARC files.

    Any file system that Spark writes to will do. Files hold records_per_file records
    at most, and no more than bytes_per_file would hold of the largest payload there
    is, so that a reader's task stays small. Nulls: a null html is an empty payload;
    a null url gives no WARC-Target-URI; line ends in a url are percent-encoded; a
    null page_id gives no id, and never counts as the smallest.
    """
    c, most = captures(pages)
    records_per_file = max(3, min(records_per_file, 3 * (bytes_per_file // most)))
    main, request, meta = (_uuid(F.concat(F.lit(k), F.col("capture"))) for k in ("main", "request", "metadata"))
    url, first_url = (F.regexp_replace(F.regexp_replace(x, "\r", "%0D"), "\n", "%0A") for x in ("url", "first.url"))
    revisit = F.col("first").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first.page_id"))
    http = F.concat(F.lit(f"HTTP/1.1 200 OK{CRLF}Content-Type: text/html; charset=utf-8{CRLF}{CRLF}"))
    shared = [("WARC-Date", F.lit(date)), ("WARC-Target-URI", url)]
    page = F.concat(F.lit("page-id: "), F.coalesce(F.col("page_id").cast("string"), F.lit("")), F.lit(CRLF))
    records = F.array(
        _record(
            [("WARC-Type", F.lit("request")), ("WARC-Record-ID", request), *shared, ("WARC-Concurrent-To", main), ("Content-Type", F.lit("application/http;msgtype=request"))],
            F.concat(F.lit("GET "), F.coalesce(F.regexp_extract(url, r"^[^:/?#]+://[^/?#]*([^#]*)", 1), F.lit("/")), F.lit(" HTTP/1.1" + CRLF + CRLF)),
        ),
        _record(
            [
                ("WARC-Type", F.when(revisit, "revisit").otherwise("response")), ("WARC-Record-ID", main), *shared,
                ("WARC-Payload-Digest", F.concat(F.lit("sha256:"), F.col("digest"))),
                ("WARC-Payload-Length", F.col("bytes").cast("string")),
                ("WARC-Profile", F.when(revisit, "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")),
                ("WARC-Refers-To-Target-URI", F.when(revisit, first_url)),
                ("WARC-Refers-To-Date", F.when(revisit, F.lit(date))),
                ("WARC-Refers-To-Page", F.when(revisit, F.col("first.page_id").cast("string"))),
                ("Content-Type", F.lit("application/http;msgtype=response")),
            ],
            F.concat(http, F.when(revisit, "").otherwise(F.col("html"))),
        ),
        _record(
            [("WARC-Type", F.lit("metadata")), ("WARC-Record-ID", meta), *shared, ("WARC-Concurrent-To", main), ("Content-Type", F.lit("application/warc-fields"))],
            page,
        ),
    )
    lines = c.select(F.explode(records).alias("value"))
    lines.write.option("lineSep", CRLF + CRLF).option("compression", "gzip").option("maxRecordsPerFile", records_per_file).text(path)


RECORD = "file string, record_type string, record_id string, concurrent_to string, url string, digest string, stated_digest string, stated_bytes long, payload_bytes long, intact boolean, refers_to long, page_id long, http_status int, payload string"


class _Bytes:
    """Forward reader over a gzip (or plain) archive held in memory compressed; inflates as it is read."""

    def __init__(self, raw: bytes, step: int = 1 << 20):
        self.raw, self.at, self.step, self.buf = raw, 0, step, bytearray()
        self.inflate = zlib.decompressobj(31) if raw[:2] == b"\x1f\x8b" else None

    def more(self) -> bool:
        if self.at >= len(self.raw):
            return False
        part = self.raw[self.at : self.at + self.step]
        self.at += len(part)
        while part:
            if self.inflate is None:
                self.buf += part
                break
            self.buf += self.inflate.decompress(part)
            part = self.inflate.unused_data if self.inflate.eof else b""
            if self.inflate.eof:  # a member for each record, or one for the file: both are read
                self.inflate = zlib.decompressobj(31)
        return True

    def line_block(self) -> bytes | None:
        """Up to and without the next empty line; None at the end."""
        while True:
            start = 0
            while self.buf[start : start + 2] == b"\r\n":
                start += 2
            if start:
                del self.buf[:start]
            end = self.buf.find(b"\r\n\r\n")
            if end >= 0:
                out = bytes(self.buf[:end])
                del self.buf[: end + 4]
                return out
            if not self.more():
                return None

    def take(self, n: int) -> bytes:
        while len(self.buf) < n and self.more():
            pass
        out = bytes(self.buf[:n])
        if len(out) < n:
            raise ValueError("archive ends inside a record")
        del self.buf[:n]
        return out


def _fields(block: bytes) -> dict[str, str]:
    return {k.strip().lower(): v.strip() for k, _, v in (line.partition(":") for line in block.decode("utf-8", "replace").split("\r\n")[1:])}


def _records(path: str, raw: bytes, with_payload: bool):
    src = _Bytes(raw)
    while (head := src.line_block()) is not None:
        f = _fields(head)
        body = src.take(int(f["content-length"]))
        row = dict.fromkeys(x.split()[0] for x in RECORD.split(", "))
        kind = f.get("warc-type")
        row |= {
            "file": path, "record_type": kind, "record_id": f.get("warc-record-id"), "concurrent_to": f.get("warc-concurrent-to"),
            "url": f.get("warc-target-uri"), "stated_digest": f.get("warc-payload-digest"),
            "stated_bytes": int(f["warc-payload-length"]) if "warc-payload-length" in f else None,
        }
        if kind == "response":
            http, _, payload = body.partition(b"\r\n\r\n")
            row |= {"http_status": int(http.split(b" ", 2)[1]), "digest": hashlib.sha256(payload).hexdigest(), "payload_bytes": len(payload)}
            row["intact"] = row["stated_digest"] in (None, f"sha256:{row['digest']}")
            if with_payload:
                row["payload"] = payload.decode("utf-8", "replace")
        elif kind == "revisit":
            row["refers_to"] = int(f["warc-refers-to-page"])
        elif kind == "metadata":
            page = _fields(b"\r\n" + body).get("page-id")
            row["page_id"] = int(page) if page else None
        yield row


def read_warc(spark: SparkSession, path: str, with_payload: bool = True) -> DataFrame:
    """One row for each record of the archives under path; digests are computed from the payloads read, `intact` tells if they are as stated."""
    kinds = {"string": pa.string(), "long": pa.int64(), "int": pa.int32(), "boolean": pa.bool_()}
    schema = pa.schema([(x.split()[0], kinds[x.split()[1]]) for x in RECORD.split(", ")])

    def run(batches):
        for batch in batches:
            for p, raw in zip(batch.column("path"), batch.column("content")):
                rows, held = [], 0
                for r in _records(p.as_py(), raw.as_py(), with_payload):
                    rows.append(r)
                    held += len(r["payload"] or "")
                    if len(rows) >= 5000 or held > 16 << 20:
                        yield pa.RecordBatch.from_pylist(rows, schema)
                        rows, held = [], 0
                if rows:
                    yield pa.RecordBatch.from_pylist(rows, schema)

    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.gz").load(path).select("path", "content")
    return files.mapInArrow(run, RECORD)


def assemble(records: DataFrame) -> DataFrame:
    """One nested row for each capture: capture id and the request, response and metadata it is made of.

    Records meet by the identifier that they are concurrent to, the main record by its
    own. What a capture lacks is null.
    """
    def one(kinds: list[str], *cols: str) -> Column:
        return F.max(F.when(F.col("record_type").isin(kinds), F.struct(*cols)))

    return records.groupBy(F.coalesce("concurrent_to", "record_id").alias("capture")).agg(
        one(["request"], "record_id", "url").alias("request"),
        one(["response", "revisit"], "record_id", "record_type", "url", "digest", "stated_digest", "stated_bytes", "payload_bytes", "intact", "refers_to", "http_status", "payload").alias("response"),
        one(["metadata"], "record_id", "page_id").alias("metadata"),
    )


def page_rows(captured: DataFrame, min_bytes: int = MIN_REVISIT_BYTES) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to of assembled captures.

    A revisit's payload is that of the response with the stated digest, where the
    archives hold it: size, digest and page come from there. Where they don't, what the
    revisit states holds.
    """
    flat = captured.select(
        F.col("metadata.page_id").alias("page_id"), F.col("response.record_type").alias("record_type"), F.col("response.refers_to").alias("refers_to"),
        F.coalesce("response.digest", F.regexp_replace("response.stated_digest", "^sha256:", "")).alias("payload_digest"),
        F.coalesce("response.payload_bytes", "response.stated_bytes").alias("payload_bytes"),
    )
    flat = cut(flat, "captures")
    held = flat.where((F.col("record_type") == "response") & (F.col("payload_bytes") >= min_bytes))
    held = held.groupBy(F.col("payload_digest").alias("_d")).agg(F.min("page_id").alias("_page"), F.max("payload_bytes").alias("_bytes"))
    wanted = flat.where("record_type = 'revisit'").select(F.col("payload_digest").alias("_d")).distinct()
    found = cut(held.join(wanted, "_d", "left_semi"), "responses")
    # other rows keep apart: they have no response to look for
    key = F.when(F.col("record_type") == "revisit", F.col("payload_digest")).otherwise(F.concat_ws("-", F.lit(""), F.col("page_id").cast("string"), F.col("payload_digest")))
    out = flat.withColumn("_key", key).join(found, F.col("_key") == F.col("_d"), "left")
    return out.select("page_id", F.coalesce("_bytes", "payload_bytes").alias("payload_bytes"), "payload_digest", "record_type", F.coalesce("_page", "refers_to").alias("refers_to"))
