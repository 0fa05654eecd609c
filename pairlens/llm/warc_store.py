"""Content-addressed WARC archive.

Records are split in an exact header and a payload of bytes. Payloads are stored once under their SHA-256, and the store is verified as it is made: all payloads
of one digest must be equal byte for byte (their least and their greatest are compared). Headers are kept as they are, one a record, with the
payload's digest. Original records come back by joining headers and payloads on the digest. Payloads go through one shuffle to be stored and one to be joined, in partitions of about PART_BYTES.

WARC files, plain or gzip member by member, are read record by record as a stream (read_warc) and written one a partition (write_warc); headers keep every byte, payloads too, whatever their encoding.

A null payload has no digest and no payload entry; its record has an empty body and no digest line. An empty payload is a payload like others, and so is a very long one. A null URL has no target line. Records are rows:
rows that repeat are as many records. An empty table gives an empty archive. Ids may be of any type. Other columns are ignored, whatever their names.
"""

from __future__ import annotations

import gzip
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import id_of, lean, materialise, shared_dir, storage

DATE = "2024-01-01T00:00:00Z"
END = "\r\n\r\n"
PART_BYTES = 64 << 20
READ = 1 << 20


def _line(name: str, value: Column) -> Column:
    return F.concat(F.lit(f"{name}: "), value, F.lit("\r\n"))


def records(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", body_col: str = "html") -> DataFrame:
    """(page_id, payload_digest, header, payload BINARY): pages as WARC resource records, header without the blank line after it."""
    rows = pages.select(id_of(pages, id_col).alias("page_id"), F.col(f"`{url_col}`").cast("string").alias("u"), F.col(f"`{body_col}`").cast("binary").alias("payload")).withColumn("payload_digest", F.sha2(F.col("payload"), 256))
    key = F.md5(F.concat(F.coalesce(F.col("page_id").cast("string"), F.lit("")), F.lit("|"), F.coalesce("u", F.lit(""))))
    urn = F.concat_ws("-", *(F.substring(key, a, n) for a, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12))))
    empty = F.lit("")
    header = F.concat(
        F.lit("WARC/1.1\r\nWARC-Type: resource\r\n"),
        _line("WARC-Record-ID", F.concat(F.lit("<urn:uuid:"), urn, F.lit(">"))),
        F.coalesce(_line("WARC-Target-URI", F.col("u")), empty),
        _line("WARC-Date", F.lit(DATE)),
        F.coalesce(_line("WARC-Payload-Digest", F.concat(F.lit("sha256:"), F.col("payload_digest"))), empty),
        F.lit("Content-Type: text/html\r\n"),
        F.concat(F.lit("Content-Length: "), F.coalesce(F.octet_length("payload"), F.lit(0)).cast("string")),
    )
    return rows.select("page_id", "payload_digest", header.alias("header"), "payload")


def write_archive(parsed: DataFrame, folder: str) -> str:
    """Headers and distinct, verified payloads as Parquet below ``folder``. parsed: payload_digest, header, payload and any other columns, which stay with the headers."""
    kept = [c for c in parsed.columns if c != "payload"]
    parsed.select(*kept, F.octet_length("payload").cast("bigint").alias("__bytes")).write.parquet(f"{folder}/headers")
    n = _parts(parsed.sparkSession, folder)
    stored = parsed.filter("payload_digest IS NOT NULL").select("payload_digest", "payload").repartition(n, "payload_digest")
    stored = stored.groupBy("payload_digest").agg(F.min("payload").alias("payload"), F.max("payload").alias("other"))
    checked = F.when(F.col("payload") == F.col("other"), F.col("payload")).otherwise(F.raise_error(F.lit("two payloads have one digest")))
    stored.select("payload_digest", checked.alias("payload")).write.parquet(f"{folder}/payloads")
    return folder


def _parts(spark: SparkSession, folder: str) -> int:
    """Partitions for the payloads, by their bytes."""
    return max(1, -(-(spark.read.parquet(f"{folder}/headers").agg(F.sum("__bytes")).first()[0] or 0) // PART_BYTES))


def read_archive(spark: SparkSession, folder: str) -> DataFrame:
    """The headers' columns and record BINARY: the original records, by a join on the digest."""
    n = _parts(spark, folder)
    headers, payloads = spark.read.parquet(f"{folder}/headers").drop("__bytes"), spark.read.parquet(f"{folder}/payloads")
    # records without a payload have no digest; by their own hash they spread over the partitions
    both = headers.withColumn("__key", F.coalesce("payload_digest", F.sha2("header", 256))).repartition(n, "__key").join(payloads.withColumnRenamed("payload_digest", "__key").repartition(n, "__key"), "__key", "left")
    end = F.lit(END).cast("binary")
    record = F.concat(F.col("header").cast("binary"), end, F.coalesce(F.when(F.col("payload_digest").isNotNull(), F.col("payload")), F.lit(b"")), end)
    return both.select(*[c for c in headers.columns if c != "header"], record.alias("record"))


# ---- WARC files


class _Reader:
    """Bytes of a stream, decompressed if they are gzip, member after member."""

    def __init__(self, stream):
        self.stream, self.data, self.at = stream, b"", 0
        head = stream.read(READ)
        self.gz = zlib.decompressobj(31) if head[:2] == b"\x1f\x8b" else None
        self._take(head)

    def _take(self, raw: bytes) -> bool:
        if not raw:
            return False
        if self.gz:
            out = []
            while raw:
                out.append(self.gz.decompress(raw))
                raw = self.gz.unused_data
                if self.gz.eof:
                    self.gz = zlib.decompressobj(31)
            raw = b"".join(out)
        self.data, self.at = self.data[self.at :] + raw, 0
        return True

    def until(self, mark: bytes) -> bytes | None:
        """Bytes up to and without the mark; None at the end of the stream."""
        begin = self.at
        while (k := self.data.find(mark, begin)) < 0:
            begin = max(0, len(self.data) - self.at - len(mark))
            if not self._take(self.stream.read(READ)):
                return None
        out, self.at = self.data[self.at : k], k + len(mark)
        return out

    def exactly(self, n: int) -> bytes:
        parts, have = [self.data[self.at : self.at + n]], min(n, len(self.data) - self.at)
        self.at += have
        while have < n:
            if not self._take(self.stream.read(READ)):
                raise ValueError(f"the archive ends within a record: {n - have} bytes are missing")
            part = self.data[: n - have]
            parts.append(part)
            self.at, have = len(part), have + len(part)
        return b"".join(parts)


def split_records(stream) -> Iterator[tuple[bytes, bytes]]:
    """(header without the blank line, payload) of all records of a WARC stream."""
    reader = _Reader(stream)
    while (header := reader.until(b"\r\n\r\n")) is not None:
        header = header.lstrip(b"\r\n")
        if not header.startswith(b"WARC/"):
            raise ValueError(f"not a WARC record: {header[:40]!r}")
        size = next((int(line.split(b":", 1)[1]) for line in header.split(b"\r\n") if line.lower().startswith(b"content-length:")), 0)
        payload = reader.exactly(size)
        if reader.exactly(4) != b"\r\n\r\n":
            raise ValueError("a record isn't followed by two line ends")
        yield header, payload


def read_warc(spark: SparkSession, path: str) -> DataFrame:
    """(file, record_no, header, payload_digest, payload) of all WARC files of a path or glob: files are listed by Spark and streamed by tasks."""
    files = spark.read.format("binaryFile").load(path).select("path")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for file in batch.column(0).to_pylist():
                system, at = storage(file)
                rows, size = [], 0
                with system.open_input_stream(at, compression=None) as f:
                    for k, (header, payload) in enumerate(split_records(f)):
                        rows.append((file, k, header.decode("utf-8", "surrogateescape").encode("utf-8", "surrogateescape"), payload))
                        size += len(payload)
                        if size > READ or len(rows) > 1000:
                            yield _rows(rows)
                            rows, size = [], 0
                if rows:
                    yield _rows(rows)

    out = files.repartition(max(1, files.count())).mapInArrow(lean(run), "file STRING, record_no BIGINT, header BINARY, payload BINARY")
    return out.select("file", "record_no", F.decode("header", "UTF-8").alias("header"), F.when(F.octet_length("payload") > 0, F.sha2("payload", 256)).alias("payload_digest"), "payload")


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    file, no, header, payload = zip(*rows)
    return pa.RecordBatch.from_arrays([pa.array(file), pa.array(no, pa.int64()), pa.array(header, pa.binary()), pa.array(payload, pa.binary())], ["file", "record_no", "header", "payload"])


def write_warc(rows: DataFrame, folder: str, record_col: str = "record") -> DataFrame:
    """Write record bytes as gzip WARC files, one a partition, below ``folder``; returns (file, n_records, n_bytes), the files that count: those of failed attempts aren't among them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, path = storage(folder)
        name, n, size, out = f"{uuid.uuid4().hex}.warc.gz", 0, 0, None
        try:
            for batch in batches:
                for record in batch.column(0).to_pylist():
                    out = out or system.open_output_stream(f"{path}/{name}", compression=None)
                    out.write(gzip.compress(record, 6, mtime=0))
                    n, size = n + 1, size + len(record)
        finally:
            if out:
                out.close()
        if n:
            yield pa.RecordBatch.from_arrays([pa.array([f"{folder}/{name}"]), pa.array([n], pa.int64()), pa.array([size], pa.int64())], ["file", "n_records", "n_bytes"])

    system, path = storage(folder)
    system.create_dir(path, recursive=True)
    return materialise(rows.select(F.col(record_col).cast("binary").alias("record")).mapInArrow(lean(run), "file STRING, n_records BIGINT, n_bytes BIGINT"))


def archived_pages(pages: DataFrame) -> DataFrame:
    """The query: archive the pages in the shared folder and give back all their records from it, as text."""
    found = read_archive(pages.sparkSession, write_archive(records(pages), shared_dir(pages.sparkSession)))
    return found.select("page_id", "payload_digest", F.decode("record", "UTF-8").alias("record"))


SQL = rf"""
WITH p AS (SELECT page_id, url, html, CASE WHEN html IS NOT NULL THEN sha256(html) END AS payload_digest, md5(coalesce(page_id::VARCHAR, '') || '|' || coalesce(url, '')) AS k, chr(13) || chr(10) AS nl FROM pages)
SELECT page_id, payload_digest, 'WARC/1.1' || nl || 'WARC-Type: resource' || nl
  || 'WARC-Record-ID: <urn:uuid:' || substr(k, 1, 8) || '-' || substr(k, 9, 4) || '-' || substr(k, 13, 4) || '-' || substr(k, 17, 4) || '-' || substr(k, 21, 12) || '>' || nl
  || coalesce('WARC-Target-URI: ' || url || nl, '') || 'WARC-Date: {DATE}' || nl || coalesce('WARC-Payload-Digest: sha256:' || payload_digest || nl, '')
  || 'Content-Type: text/html' || nl || 'Content-Length: ' || coalesce(strlen(html), 0) || nl || nl || coalesce(html, '') || nl || nl AS record FROM p
"""
