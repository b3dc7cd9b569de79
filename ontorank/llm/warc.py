r"""WARC revisit resolution (operator 8).

Archives are gzip files of WARC/1.1 records, written by Spark's text sink with `\r\n\r\n` as line separator, which is what
ends a record; so writing commits by task and survives lost executors, and any store that Spark writes will do. They are
read by the text source with the same separator; gzip files aren't split, so a task gets a file's pieces in order and a
parser puts the bytes together again by Content-Length, one record at a time.

`dedupe_archives` reads the headers of archives, shuffles them by payload digest, finds the response of each digest (the
smallest page_id), joins the other records to it as revisits, and writes deduplicated archives with fresh headers. What is
joined to the payloads is the list of revisits: broadcast up to `BROADCAST_REVISITS`, else by shuffle on page_id.

Defined cases: null html is an empty payload; payloads below `least_bytes` stay responses; rows that repeat the response's
page_id with the same payload are responses too; a null page_id revisits any response that has one, else it is a response;
line breaks in a URL are percent-encoded and a null URL gets a `urn:page:` target.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ontorank.llm.common import map_arrow, shared_path, table

END = "\r\n\r\n"
BROADCAST_REVISITS = 500_000
RECORDS_PER_FILE = 20_000
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
FIELDS = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("record_type", pa.string()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("refers_to", pa.int64()), ("payload", pa.string()), ("sound", pa.bool_())])
FIELDS_SQL = "page_id long, url string, record_type string, payload_bytes long, payload_digest string, refers_to long, payload string, sound boolean"


def digest_of(payload: bytes) -> str:
    import base64
    import hashlib

    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record_id(page_id: int | None, digest: str) -> str:
    import uuid

    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_OID, f'{page_id}/{digest}')}>"


def record(page_id: int | None, url: str | None, payload: str, digest: str, n_bytes: int, revisit: bool, refers_to: int | None, date: str) -> str:
    """A record without the separator that ends it."""
    target = f"urn:page:{page_id}" if url is None else url.replace("\r", "%0D").replace("\n", "%0A")
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {n_bytes}{END}"
    lines = ["WARC/1.1", f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Target-URI: {target}", f"WARC-Date: {date}", f"WARC-Record-ID: {record_id(page_id, digest)}", "Content-Type: application/http;msgtype=response", f"WARC-Payload-Digest: sha1:{digest}", f"Page-ID: {'' if page_id is None else page_id}"]
    if url is None:
        lines.append("Page-Without-URL: 1")
    if revisit:
        lines += [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To: {record_id(refers_to, digest)}", f"Refers-To-Page-ID: {'' if refers_to is None else refers_to}"]
    lines.append(f"Content-Length: {len(http) + (0 if revisit else n_bytes)}")
    return "\r\n".join(lines) + END + http + ("" if revisit else payload)


def write_archive(rows: DataFrame, path: str, date: str = "2024-01-01T00:00:00Z") -> None:
    """rows: page_id, url, payload and, for revisits, refers_to, payload_digest, payload_bytes with revisit true."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(0, b.num_rows, 256):
                out = []
                for r in b.slice(i, 256).to_pylist():
                    payload = r["payload"] or ""
                    if r["revisit"]:
                        digest, n = r["payload_digest"], r["payload_bytes"]
                    else:
                        raw = payload.encode()
                        digest, n = digest_of(raw), len(raw)
                    out.append(record(r["page_id"], r["url"], payload, digest, n, r["revisit"], r["refers_to"], date))
                yield pa.RecordBatch.from_arrays([pa.array(out, pa.string())], ["value"])

    writer = map_arrow(rows.select("page_id", "url", "payload", "revisit", "refers_to", "payload_digest", "payload_bytes"), run, "value string").write
    writer.option("lineSep", END).option("compression", "gzip").option("zlib.compress.level", "BEST_SPEED").option("maxRecordsPerFile", RECORDS_PER_FILE).text(path)


class Parser:
    """Bytes in, records out; keeps no more than the record it is in."""

    def __init__(self, with_payload: bool):
        self.with_payload, self.parts, self.size, self.need, self.head = with_payload, [], 0, None, None

    def feed(self, piece: str) -> Iterator[dict]:
        self.parts.append((piece + END).encode())
        self.size += len(self.parts[-1])
        while True:
            if self.need is None:
                data = b"".join(self.parts).lstrip(b"\r\n")
                at = data.find(b"\r\n\r\n")
                if at < 0:
                    self.parts, self.size = [data], len(data)
                    return
                self.head = dict(x.split(": ", 1) for x in data[:at].decode().split("\r\n")[1:] if ": " in x)
                self.need = int(self.head["Content-Length"])
                self.parts, self.size = [data[at + 4 :]], len(data) - at - 4
            if self.size < self.need + 4:
                return
            data = b"".join(self.parts)
            yield self.made(data[: self.need])
            self.parts, self.size, self.need = [data[self.need + 4 :]], len(data) - self.need - 4, None

    def made(self, block: bytes) -> dict:
        h = self.head
        at = block.index(b"\r\n\r\n") + 4
        payload, number = block[at:], lambda k: int(h[k]) if h.get(k) else None
        revisit, digest = h["WARC-Type"] == "revisit", h["WARC-Payload-Digest"].removeprefix("sha1:")
        n = int(block[:at].split(b"Content-Length: ", 1)[1].split(b"\r\n", 1)[0])
        sound = not payload if revisit else n == len(payload) and digest_of(payload) == digest
        return {"page_id": number("Page-ID"), "url": None if "Page-Without-URL" in h else h["WARC-Target-URI"], "record_type": h["WARC-Type"], "payload_bytes": n, "payload_digest": digest, "refers_to": number("Refers-To-Page-ID"), "payload": payload.decode() if self.with_payload and not revisit else None, "sound": sound}


def read_archive(spark: SparkSession, path: str, with_payload: bool = False) -> DataFrame:
    """The records of archives: page_id, url, record_type, payload_bytes, payload_digest, refers_to, payload, sound (digest and length hold)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parser, rows, size = Parser(with_payload), [], 0
        for b in batches:
            for piece in b.column("value"):
                for r in parser.feed(piece.as_py()):
                    rows.append(r)
                    size += len(r["payload"] or "")
                    if len(rows) >= 2000 or size > 4 << 20:
                        yield pa.RecordBatch.from_pylist(rows, FIELDS)
                        rows, size = [], 0
        yield pa.RecordBatch.from_pylist(rows, FIELDS)

    return map_arrow(spark.read.option("lineSep", END).text(path), run, FIELDS_SQL)


def resolve(headers: DataFrame, least_bytes: int = 0) -> DataFrame:
    """Revisits: page_id, payload_digest, payload_bytes and refers_to, of records' headers (page_id, payload_digest, payload_bytes)."""
    h = headers.select("page_id", "payload_digest", "payload_bytes").where(F.col("payload_bytes") >= least_bytes)
    first = h.groupBy("payload_digest").agg(F.min("page_id").alias("refers_to"), F.count(F.lit(1)).alias("n")).where((F.col("n") > 1) & F.col("refers_to").isNotNull())
    return h.join(first.drop("n"), "payload_digest").where(~F.col("page_id").eqNullSafe(F.col("refers_to"))).distinct()


def dedupe_archives(spark: SparkSession, source: str, target: str, least_bytes: int = 0, broadcast_revisits: int = BROADCAST_REVISITS) -> None:
    """Writes to target the archives of source with equal payloads kept once."""
    revisits = resolve(read_archive(spark, source), least_bytes).withColumnRenamed("page_id", "r_page_id").withColumnRenamed("payload_digest", "r_digest").select("r_page_id", "r_digest", "refers_to")
    records = read_archive(spark, source, True).drop("refers_to")
    side = F.broadcast(revisits) if revisits.count() <= broadcast_revisits else revisits
    rows = records.join(side, F.col("page_id").eqNullSafe(F.col("r_page_id")) & (F.col("payload_digest") == F.col("r_digest")), "left")
    revisit = F.col("r_digest").isNotNull()
    write_archive(rows.select("page_id", "url", F.when(~revisit, F.col("payload")).alias("payload"), revisit.alias("revisit"), "refers_to", "payload_digest", "payload_bytes"), target)


def op8_warc_revisits(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages", "page_id", "url", "html")
    raw, deduped = shared_path(spark, "warc-raw"), shared_path(spark, "warc-deduped")
    empty = [F.lit(False).alias("revisit"), F.lit(None).cast("long").alias("refers_to"), F.lit(None).cast("string").alias("payload_digest"), F.lit(None).cast("long").alias("payload_bytes")]
    write_archive(pages.select(F.col("page_id").cast("long").alias("page_id"), "url", F.col("html").alias("payload"), *empty), raw)
    dedupe_archives(spark, raw, deduped)
    return read_archive(spark, deduped).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
