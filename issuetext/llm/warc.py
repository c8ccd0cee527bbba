"""WARC archives with resolved revisits.

Headers (page, payload digest, size) are shuffled by digest; of equal payloads the record of the
largest page id is the original and the others become revisit records that refer to it. Archives
are written with fresh headers through Spark's text sink, whose line separator is the blank line
that ends a WARC record, so tasks commit whole files to any Hadoop store; they are read back as a
stream in file order and cut by Content-Length, whatever a payload contains.

Defined results: a null payload is empty; rows that repeat a page id with an equal payload play the
same part, so all rows of the largest page id are responses; a row with a null page id is never an
original (unless it shares no payload, it revisits); control characters and blanks in a URL are
percent-encoded (other control characters as %00), a null URL has no header; an empty table gives empty archives.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from datetime import datetime, timezone

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from issuetext.plans.storage import written

END = "\r\n\r\n"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


def payload_headers(pages: DataFrame) -> DataFrame:
    """(page_id, payload_bytes, payload_digest) of every row; the payload itself stays behind."""
    body = F.coalesce("html", F.lit("")).cast("binary")
    return pages.select("page_id", F.octet_length(body).cast("long").alias("payload_bytes"), F.sha1(body).alias("payload_digest"))


def revisit_roles(headers: DataFrame, least_bytes: int = 1000) -> DataFrame:
    """(page_id, payload_digest, original): the page ids that revisit another, and which.

    Groups are counted with a partial aggregate; the join back has thin rows and two plain
    shuffles, so one payload held by a third of all pages can be split.
    """
    large = headers.where(F.col("payload_bytes") >= least_bytes)
    groups = large.groupBy("payload_digest", "payload_bytes").agg(F.max("page_id").alias("original"), F.count(F.lit(1)).alias("n"))
    groups = written(groups.where("n > 1 and original is not null").select(F.col("payload_digest").alias("digest"), "original"), "originals")
    joined = large.join(groups, large["payload_digest"] == groups["digest"])
    return joined.where(~F.col("page_id").eqNullSafe(F.col("original"))).select("page_id", "payload_digest", "original").distinct()


def _record_id(page_id: Column, digest: Column) -> Column:
    """urn:uuid form of 128 hash bits of page id and payload digest."""
    h = F.md5(F.concat_ws(":", F.coalesce(page_id.cast("string"), F.lit("")), digest))
    parts = [F.substring(h, at, n) for at, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12))]
    return F.concat(F.lit("<urn:uuid:"), F.concat_ws("-", *parts), F.lit(">"))


def _line(name: str, value: Column) -> Column:
    return F.coalesce(F.concat(F.lit(f"{name}: "), value, F.lit("\r\n")), F.lit(""))


def _header_safe(url: Column) -> Column:
    for code in (0x09, 0x0A, 0x0D, 0x20):
        url = F.replace(url, F.lit(chr(code)), F.lit(f"%{code:02X}"))
    return F.regexp_replace(url, r"[\x00-\x1F\x7F]", "%00")


def write_archives(pages: DataFrame, path: str, least_bytes: int = 1000, date: str | None = None) -> str:
    """Write one record per row of pages (page_id, url, html) below path, as gzip files; returns path."""
    date = date or datetime.now(timezone.utc).strftime("%Y-%m-%dT%H:%M:%SZ")
    roles = written(revisit_roles(payload_headers(pages), least_bytes), "roles")
    roles = roles.select(F.col("page_id").alias("r_page"), F.col("payload_digest").alias("r_digest"), "original")
    body = pages.select("page_id", "url", F.coalesce("html", F.lit("")).alias("html"))
    body = body.withColumn("digest", F.sha1(F.col("html").cast("binary")))
    rows = body.join(roles.hint("merge"), F.col("page_id").eqNullSafe(F.col("r_page")) & (F.col("digest") == F.col("r_digest")), "left")
    revisit = F.col("original").isNotNull()
    http = F.concat(
        F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "),
        F.octet_length("html").cast("string"),
        F.lit(END),
    )
    block = F.when(revisit, http).otherwise(F.concat(http, F.col("html")))
    record = F.concat(
        F.lit("WARC/1.1\r\n"),
        _line("WARC-Type", F.when(revisit, "revisit").otherwise("response")),
        _line("WARC-Record-ID", _record_id(F.col("page_id"), F.col("digest"))),
        _line("WARC-Date", F.lit(date)),
        _line("WARC-Target-URI", _header_safe(F.col("url"))),
        _line("WARC-Payload-Digest", F.concat(F.lit("sha1:"), F.col("digest"))),
        _line("WARC-Profile", F.when(revisit, PROFILE)),
        _line("WARC-Refers-To", F.when(revisit, _record_id(F.col("original"), F.col("digest")))),
        _line("Page-ID", F.col("page_id").cast("string")),
        _line("Content-Type", F.lit("application/http; msgtype=response")),
        F.lit("Content-Length: "),
        F.octet_length(block).cast("string"),
        F.lit(END),
        block,
    )
    rows.select(record.alias("value")).write.option("lineSep", END).option("compression", "gzip").text(path)
    return path


class RecordStream:
    """Cuts a byte stream, fed as pieces between blank lines, into (headers, block) records."""

    def __init__(self) -> None:
        self.parts: list[bytes] = []
        self.size = self.need = 0

    def feed(self, piece: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
        end_mark = END.encode()
        self.parts += [piece, end_mark]
        self.size += len(piece) + len(end_mark)
        if self.size < self.need:
            return
        data, at, self.need = b"".join(self.parts), 0, 0
        while True:
            while data[at : at + 1] in (b"\r", b"\n"):
                at += 1
            if (end := data.find(end_mark, at)) < 0:
                break
            headers = parse_headers(data[at:end])
            start = end + len(end_mark)
            stop = start + int(headers["content-length"])
            if stop > len(data):
                self.need = stop - at
                break
            yield headers, data[start:stop]
            at = stop
        self.parts = [data[at:]]
        self.size = len(data) - at

    def finish(self) -> None:
        if b"".join(self.parts).strip(b"\r\n"):
            raise ValueError("an archive ends inside a record")


def parse_headers(head: bytes) -> dict[str, str]:
    version, *lines = head.decode("utf-8", "replace").split("\r\n")
    if not version.startswith("WARC/"):
        raise ValueError(f"not a WARC record: {version[:60]!r}")
    return {name.strip().lower(): value.strip() for name, _, value in (x.partition(":") for x in lines)}


def read_archives(spark: SparkSession, path: str, with_payload: bool = False) -> DataFrame:
    """Records of gzip archives: record_id, record_type, page_id, url, payload_bytes, payload_digest, refers_to_id[, payload].

    payload_bytes is null for revisits, which hold none. A response whose payload does not match
    its digest raises an error. Memory is bounded by a record.
    """
    schema = "record_id string, record_type string, page_id long, url string, payload_bytes long, payload_digest string, refers_to_id string"
    schema += ", payload binary" if with_payload else ""

    def rows(stream: RecordStream, piece: bytes) -> Iterator[tuple]:
        for h, block in stream.feed(piece):
            body = block.partition(END.encode())[2]
            revisit = h.get("warc-type") == "revisit"
            digest = h.get("warc-payload-digest", "").partition(":")[2]
            if not revisit and hashlib.sha1(body).hexdigest() != digest:
                raise ValueError(f"payload digest of {h.get('warc-record-id')} does not match")
            page = h.get("page-id")
            row = (h.get("warc-record-id"), h.get("warc-type"), int(page) if page else None, h.get("warc-target-uri"),
                   None if revisit else len(body), digest, h.get("warc-refers-to"))
            yield (*row, None if revisit else body) if with_payload else row

    types = [pa.string(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string()]
    types += [pa.binary()] if with_payload else []

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        stream = RecordStream()
        made: list[tuple] = []
        held = 0

        def flush() -> pa.RecordBatch:
            columns = [pa.array([r[i] for r in made], t) for i, t in enumerate(types)]
            return pa.RecordBatch.from_arrays(columns, names=names)

        for batch in batches:
            for piece in batch.column(0):
                for row in rows(stream, piece.as_py()):
                    made.append(row)
                    held += len(row[-1] or b"") if with_payload else 100
                    if held > 8 << 20:
                        yield flush()
                        made, held = [], 0
        stream.finish()
        if made:
            yield flush()

    names = [part.split()[0] for part in schema.split(", ")]
    pieces = spark.read.option("lineSep", END).text(path).select(F.col("value").cast("binary").alias("piece"))
    return pieces.mapInArrow(run, schema)


def resolve_revisits(records: DataFrame) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to: revisits take size and page id of their original."""
    plain = records.where("record_type <> 'revisit'")
    originals = plain.groupBy("record_id").agg(F.max("page_id").alias("o_page"), F.max("payload_bytes").alias("o_bytes"))
    originals = written(originals.withColumnRenamed("record_id", "o_id"), "responses")
    again = records.where("record_type = 'revisit'").join(originals, F.col("refers_to_id") == F.col("o_id"), "left")
    of = ("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
    return plain.withColumn("refers_to", F.lit(None).cast("long")).select(*of).unionByName(
        again.withColumns({"payload_bytes": F.col("o_bytes"), "refers_to": F.col("o_page")}).select(*of)
    )
