"""WARC archives: writing captures, and assembling transactions from the records read back."""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spark_perturb.llm.common import col, table_path, written

#: Payloads of at least so many bytes can be revisited.
MIN_BYTES = 0
#: Captures of one archive file, at most; files are read as streams, so their size bounds nothing.
FILE_CAPTURES = 4000
#: The base-32 alphabet, the date of every record, the revisit profile.
_BASE32 = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
_DATE = "2024-01-01T00:00:00Z"
_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


def base32_sha1(data: Column) -> Column:
    """Upper-case base32 of the SHA-1 of ``data``: four groups of 40 bits, eight letters each."""
    digest = F.sha1(data)
    letters = []
    for g in range(4):
        group = F.conv(F.substring(digest, 1 + 10 * g, 10), 16, 10).cast("long")
        letters += [F.substring(F.lit(_BASE32), (F.shiftright(group, 35 - 5 * k).bitwiseAND(F.lit(31)) + 1).cast("int"), F.lit(1)) for k in range(8)]
    return F.concat(*letters)


def numbered(pages: DataFrame, id_col: str, url_col: str, html_col: str) -> DataFrame:
    """(row_no, page_id, url, html, payload_bytes, payload_digest), written out so that the row numbers hold."""
    body = F.coalesce(col(html_col), F.lit(""))
    return written(
        pages.select(
            F.monotonically_increasing_id().alias("row_no"),
            col(id_col).cast("long").alias("page_id"),
            col(url_col).cast("string").alias("url"),
            body.alias("html"),
            F.octet_length(body).cast("long").alias("payload_bytes"),
            base32_sha1(body.cast("binary")).alias("payload_digest"),
        ),
        "warc-pages",
    )


def revisits(rows: DataFrame, min_bytes: int = MIN_BYTES) -> DataFrame:
    """(revisit, of_row) for each row that revisits another: of records with an equal payload, that with the
    largest page_id is the response (null ids last; one of them where rows repeat it). Payloads under ``min_bytes``
    are not revisited. Only sizes and digests move, and hot payloads are summed before they do."""
    keys = rows.select("row_no", "page_id", "payload_bytes", "payload_digest").filter(F.col("payload_bytes") >= min_bytes)
    best = F.max(F.struct(F.col("page_id").isNotNull().alias("known"), "page_id", F.bitwise_not("row_no").alias("row")))
    groups = keys.groupBy("payload_digest", "payload_bytes").agg(F.count("*").alias("n"), best.alias("best"))
    groups = written(groups.filter("n > 1").select("payload_digest", "payload_bytes", "best"), "warc-groups")
    found = keys.join(groups, ["payload_digest", "payload_bytes"]).filter(F.bitwise_not("best.row") != F.col("row_no"))
    return written(found.select(F.col("row_no").alias("revisit"), F.bitwise_not("best.row").alias("of_row")), "warc-revisits")


def _record(kind: str, record_id: Column, url: Column, body: Column, *fields: tuple[str, Column | str]) -> Column:
    """One record; the archive's line end completes the two that close it."""
    out = [F.lit(f"WARC/1.1\r\nWARC-Type: {kind}\r\nWARC-Record-ID: <urn:spark-perturb:"), record_id, F.lit(f">\r\nWARC-Date: {_DATE}\r\n")]
    out += [F.lit("WARC-Target-URI: "), url, F.lit("\r\n")]
    for name, value in fields:
        value = F.lit(value) if isinstance(value, str) else value
        out.append(F.when(value.isNull(), "").otherwise(F.concat(F.lit(f"{name}: "), value, F.lit("\r\n"))))
    out += [F.lit("Content-Length: "), F.octet_length(body).cast("string"), F.lit("\r\n\r\n"), body, F.lit("\r\n\r")]
    return F.concat(*out)


def write_archives(pages: DataFrame, path: str, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", min_bytes: int = MIN_BYTES) -> None:
    """Writes three records for each row of ``pages`` to archive files under ``path``: a request, a response or a
    revisit, and a metadata record, the first and the last pointing at the second by WARC-Concurrent-To.

    A null url is written as ``unknown:``, control characters and blanks in urls as %20; a null html is an empty
    payload. A revisit has an empty body, the payload's digest and the id of the response; the metadata record has
    the payload's size. Records are text, so Spark's own writer makes the files on any file system."""
    rows = numbered(pages, id_col, url_col, html_col)
    rows = rows.join(revisits(rows, min_bytes), F.col("row_no") == F.col("revisit"), "left")
    name = lambda row, kind: F.concat(row.cast("string"), F.lit(f":{kind}"))
    url = F.regexp_replace(F.coalesce("url", F.lit("unknown:")), r"[\x00-\x20\x7F]", "%20")
    main, again = name(F.col("row_no"), "capture"), F.col("of_row").isNotNull()
    page = F.concat(F.lit("page-id: "), F.coalesce(F.col("page_id").cast("string"), F.lit("")), F.lit("\r\npayload-bytes: "), F.col("payload_bytes").cast("string"), F.lit("\r\n"))
    digest = F.concat(F.lit("sha1:"), F.col("payload_digest"))
    to = F.concat(F.lit("<urn:spark-perturb:"), main, F.lit(">"))
    first = F.concat(F.lit("<urn:spark-perturb:"), name(F.col("of_row"), "capture"), F.lit(">"))
    text = F.concat(
        _record("request", name(F.col("row_no"), "request"), url, F.concat(F.lit("GET "), url, F.lit(" HTTP/1.1\r\n\r\n")), ("WARC-Concurrent-To", to)),
        F.lit("\n"),
        F.when(again, _record("revisit", main, url, F.lit(""), ("WARC-Payload-Digest", digest), ("WARC-Profile", _PROFILE), ("WARC-Refers-To", first))).otherwise(
            _record("response", main, url, F.col("html"), ("WARC-Payload-Digest", digest))
        ),
        F.lit("\n"),
        _record("metadata", name(F.col("row_no"), "metadata"), url, page, ("WARC-Concurrent-To", to)),
    )
    rows.select(text.alias("value")).write.option("lineSep", "\n").option("maxRecordsPerFile", FILE_CAPTURES).option("compression", "gzip").text(path)


RECORD = "record_id string, kind string, concurrent_to string, target string, payload_digest string, refers_to string, body_bytes long, body_sha1 string, body binary"
_FIELDS = {b"warc-record-id": 0, b"warc-type": 1, b"warc-concurrent-to": 2, b"warc-target-uri": 3, b"warc-payload-digest": 4, b"warc-refers-to": 5}
#: Kinds of records that are a capture themselves.
MAIN = ("response", "revisit", "resource")


class Parser:
    """Records from the parts of an archive between line ends, in order; a body ends by its Content-Length, so what it
    holds is never read as a header. Holds one record."""

    def __init__(self) -> None:
        self.header: list[bytes] | None = None  # None between records
        self.body: list[bytes] | None = None
        self.missing = 0

    def feed(self, part: bytes) -> list | None:
        """The record that ``part`` completes, as RECORD's first six fields and the body."""
        if self.body is not None:
            self.body.append(part)
            self.missing -= len(part)
            if self.missing > 0:
                self.body.append(b"\r\n")
                self.missing -= 2
                if self.missing >= 0:  # at 0 the line end was the body's last; what follows is one of the record's own
                    return None
            if self.missing < 0:
                raise ValueError("a record's Content-Length is not that of its body")
            out, self.header, self.body = [*self.fields, b"".join(self.body)], None, None
            return out
        if self.header is None:
            if not part:
                return None
            if not part.startswith(b"WARC/"):
                raise ValueError("no record where one should begin")
            self.header = [part]
        elif part:
            self.header.append(part)
        else:
            self.fields: list = [None] * 6
            for line in self.header[1:]:
                name, _, value = line.partition(b":")
                name, value = name.strip().lower(), value.strip()
                if name == b"content-length":
                    self.missing = int(value)
                elif name in _FIELDS:
                    self.fields[_FIELDS[name]] = value.decode()
            self.body = []
        return None

    def close(self) -> None:
        if self.header is not None:
            raise ValueError("an archive ends within a record")


def parse(data: bytes) -> Iterator[list]:
    """The records of an archive in memory: six fields and the body of each."""
    parser = Parser()
    for part in data.split(b"\r\n"):
        if (r := parser.feed(part)) is not None:
            yield r
    parser.close()


def read_archives(spark, path: str, bodies: tuple[str, ...] | None = None) -> DataFrame:
    """All records of the archives (``*.gz``) under ``path``, with the size and the base-32 SHA-1 of every body.

    Spark's text reader inflates each file as a stream and hands on what stands between line ends, in order, as a gzip
    file is never split; a task holds one record and a bounded batch. ``bodies``: the kinds of records whose bodies are
    returned (all by default); others get null."""

    def batches(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [x.split()[0] for x in RECORD.split(", ")]
        types = [pa.string()] * 6 + [pa.int64(), pa.string(), pa.binary()]
        parser, rows, held = Parser(), [], 0

        def batch():
            return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(types)], names)

        for b in it:
            for part in b.column(0):
                if (r := parser.feed(part.as_py())) is None:
                    continue
                body = r.pop()
                kept = body if bodies is None or r[1] in bodies else None
                rows.append([*r, len(body), base64.b32encode(hashlib.sha1(body).digest()).decode(), kept])
                held += len(kept or b"")
                if len(rows) >= 2000 or held > 8 << 20:
                    yield batch()
                    rows, held = [], 0
        parser.close()
        if rows:
            yield batch()

    parts = spark.read.option("lineSep", "\r\n").option("pathGlobFilter", "*.gz").text(path)
    return parts.select(F.col("value").cast("binary").alias("part")).mapInArrow(batches, RECORD)


def assemble(records: DataFrame) -> DataFrame:
    """One nested row per capture: (capture_id, kind, target, payload_digest, refers_to, body_bytes, body_sha1, body,
    request, metadata): request and metadata records joined to the response or revisit that their concurrent-to names.

    Several records of a kind for one capture are an array each, in order of their ids; captures without them have
    empty arrays; records that point at no capture are left out. Ids are unique to a capture, so no key is a hot one.
    ``records`` is read twice: write it first where reading means parsing.
    """
    names = ["kind", "target", "payload_digest", "refers_to", "body_bytes", "body_sha1", "body"]
    main = records.filter(F.col("kind").isin(*MAIN)).select(F.col("record_id").alias("capture_id"), *names)
    part = records.filter("concurrent_to is not null").filter(F.col("kind").isin("request", "metadata"))
    sides = part.groupBy("concurrent_to").agg(*(F.sort_array(F.collect_list(F.when(F.col("kind") == k, F.struct("record_id", "body")))).alias(k) for k in ("request", "metadata")))
    none = F.array().cast("array<struct<record_id:string,body:binary>>")
    out = main.join(sides, F.col("capture_id") == F.col("concurrent_to"), "left")
    return out.select(*main.columns, F.coalesce("request", none).alias("request"), F.coalesce("metadata", none).alias("metadata"))


def warc_report(pages: DataFrame, min_bytes: int = MIN_BYTES) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to of the captures written and read back.

    A response's size and digest are taken from its payload as read, a revisit's from its records; refers_to is the
    page of the capture that a revisit's WARC-Refers-To names, by a join that adaptive execution can split."""
    spark = pages.sparkSession
    path = table_path(spark, "warc")
    write_archives(pages, path, min_bytes=min_bytes)
    records = written(read_archives(spark, path, ("metadata",)), "warc-records")
    number = lambda name: F.expr(f"try_cast(regexp_extract(decode(metadata[0].body, 'UTF-8'), '{name}: (-?[0-9]*)', 1) as bigint)")
    again = F.col("kind") == "revisit"
    captures = assemble(records).select(
        "capture_id",
        "kind",
        "refers_to",
        number("page-id").alias("page_id"),
        F.when(again, number("payload-bytes")).otherwise(F.col("body_bytes")).alias("payload_bytes"),
        F.when(again, F.regexp_replace("payload_digest", "^sha1:", "")).otherwise(F.col("body_sha1")).alias("payload_digest"),
    )
    captures = written(captures, "warc-captures")
    revisited = captures.filter("refers_to is not null").select(F.col("refers_to").alias("of_capture")).distinct()
    named = written(captures.select(F.col("capture_id").alias("of_capture"), F.col("page_id").alias("of_page")).join(revisited, "of_capture"), "warc-revisited")
    out = captures.join(named, F.col("refers_to") == F.col("of_capture"), "left")
    return out.select("page_id", "payload_bytes", "payload_digest", F.col("kind").alias("record_type"), F.col("of_page").alias("refers_to"))
