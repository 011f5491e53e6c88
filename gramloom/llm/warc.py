"""Web archives: write WARC files, index them, and read chosen records back by byte ranges.

Writing.  From a table without payloads follows which of several equal payloads (of at least ``least``
bytes) is the response that the others revisit.  Payloads are shuffled once, to their archive, where that
ruling meets them.  Each task writes one archive, a gzip member per record, under a name of its own
attempt, and returns the index rows of what it wrote; the index is a table by Spark's own commit, so an
archive of a lost attempt is named by no index row.

Reading.  Selected index rows are sorted by archive and offset, near ranges are coalesced into one
read, and each record is cut from its range and parsed.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator
from urllib.parse import urlparse

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gramloom.llm.frames import settle, ship

LEAST = 100
ARCHIVE_BYTES = 128 << 20
GAP = 64 << 10
RANGE = 2 << 20
#: Compressed bytes that one task reads, about.
TASK_BYTES = 32 << 20
LEVEL = 3
_BREAK = "\r\n"
DATE = "2024-01-01T00:00:00Z"


def _described(pages: DataFrame) -> DataFrame:
    """(page_id, url, digest, size, payload); what of it is read decides what is computed."""
    payload = F.coalesce(F.col("html"), F.lit(""))
    url = F.coalesce(F.regexp_replace("url", r"[\r\n]+", " "), F.lit(""))
    return pages.select(F.col("page_id").cast("long").alias("page_id"), url.alias("url"), F.sha2(payload, 256).alias("digest"), F.octet_length(payload).cast("long").alias("size"), payload.alias("payload"))


def _named(page: Column, turn: Column) -> Column:
    return F.concat(F.lit("<urn:page:"), F.coalesce(page.cast("string"), F.lit("")), F.lit(":"), F.substring("digest", 1, 16), F.lit(":"), turn.cast("string"), F.lit(">"))


def _head() -> Column:
    """The header of a record, from page_id, url, digest, size, turn, first and revisit."""
    lines = [
        F.lit("WARC/1.1"),
        F.concat(F.lit("WARC-Type: "), F.when(F.col("revisit"), F.lit("revisit")).otherwise(F.lit("response"))),
        F.concat(F.lit("WARC-Record-ID: "), _named(F.col("page_id"), F.col("turn"))),
        F.lit(f"WARC-Date: {DATE}"),
        F.concat(F.lit("WARC-Target-URI: "), F.col("url")),
        F.concat(F.lit("WARC-Payload-Digest: sha256:"), F.col("digest")),
        F.concat(F.lit("WARC-Payload-Length: "), F.col("size")),
        F.when(F.col("revisit"), F.concat(F.lit("WARC-Refers-To: "), _named(F.col("first"), F.lit(1)))),
        F.when(F.col("revisit"), F.lit("WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")),
        F.lit("Content-Type: text/html; charset=utf-8"),
        F.concat(F.lit("Content-Length: "), F.when(F.col("revisit"), F.lit(0)).otherwise(F.col("size"))),
    ]
    return F.concat(F.concat_ws(_BREAK, *lines), F.lit(_BREAK * 2))


def _write(folder: str):
    kinds = (pa.string(), pa.int64(), pa.int64())

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sink, at, path = None, 0, ""
        for batch in batches:
            if not batch.num_rows:
                continue
            if sink is None:
                context = TaskContext.get()
                path = f"{folder}/{context.partitionId():06d}-{context.taskAttemptId()}.warc.gz"
                system, inner = _store(path)
                system.create_dir(inner.rpartition("/")[0], recursive=True)
                sink = system.open_output_stream(inner, compression=None)
            places = []
            for value in batch.column("value"):
                packer = zlib.compressobj(LEVEL, zlib.DEFLATED, 31)
                member = packer.compress(value.as_buffer()) + packer.compress(_BREAK.encode() * 2) + packer.flush()
                sink.write(member)
                places.append((path, at, len(member)))
                at += len(member)
            rest = [batch.column(i) for i in range(batch.num_columns) if batch.schema.names[i] != "value"]
            names = [n for n in batch.schema.names if n != "value"]
            yield pa.RecordBatch.from_arrays([*(pa.array(c, k) for c, k in zip(zip(*places, strict=True), kinds, strict=True)), *rest], names=["file", "offset", "length", *names])
        if sink is not None:
            sink.close()

    return apply


def write_archives(pages: DataFrame, path: str, *, least: int = LEAST, archive_bytes: int = ARCHIVE_BYTES) -> None:
    """Write ``pages`` (page_id, url, html) as archives under ``path``/data and their index under ``path``/index.

    Null html is an empty payload, a null url an empty one; line breaks in urls become spaces.  Every row
    is one record: of repeated rows with one payload the first in order of url is the response, and rows
    with a null page_id are records without a number, which revisit the least page with their payload (or
    the first of themselves, with no number to refer to).  Further columns are not read.  An empty table
    gives no archives and an empty index.  ``archive_bytes`` counts payloads before compression.
    """
    spark = pages.sparkSession
    ship(spark)
    known = _described(pages)
    meta = settle(known.select("page_id", "digest", "size"))
    total = meta.agg(F.coalesce(F.sum("size"), F.lit(0))).first()[0]
    archives = max(1, -(-total // archive_bytes), min(4 * spark.sparkContext.defaultParallelism, total >> 20))
    large = meta.where(F.col("size") >= least)
    first = large.groupBy("digest").agg(F.min("page_id").alias("first"), F.count("*").alias("n")).where("n > 1").select("digest", "first")
    told = ["archive", "page_id", "digest"]
    archive = F.pmod(F.xxhash64("page_id", "digest"), F.lit(archives)).cast("int").alias("archive")
    ruling = large.select("page_id", "digest").distinct().join(first, "digest").select(archive, "page_id", "digest", F.lit("").alias("url"), F.lit(None).cast("long").alias("size"), F.lit(None).cast("string").alias("payload"), "first", F.lit(0).alias("kind"))
    rows = known.select(archive, "page_id", "digest", "url", "size", "payload", F.lit(None).cast("long").alias("first"), F.lit(1).alias("kind"))
    # the ruling leads the records of its page and digest, if their payload has twins
    own = Window.partitionBy(*told).orderBy("kind", "url")
    met = ruling.unionByName(rows).repartition(archives, "archive").select(
        *told, "url", "size", "payload", "kind", F.first("first").over(own).alias("first"), (F.first("kind").over(own) == 0).alias("twins"), F.sum("kind").over(own.rowsBetween(Window.unboundedPreceding, 0)).alias("turn")
    ).where("kind = 1")
    # of a digest with twins all revisit but the first turn of its least page; null ids come last
    met = met.withColumn("revisit", F.col("twins") & ~(F.col("page_id").eqNullSafe(F.col("first")) & (F.col("turn") == 1)))
    value = F.concat(_head(), F.when(F.col("revisit"), F.lit("")).otherwise(F.col("payload")))
    kind = F.when(F.col("revisit"), F.lit("revisit")).otherwise(F.lit("response")).alias("record_type")
    out = met.select("page_id", "url", "digest", kind, F.when(F.col("revisit"), F.col("first")).alias("refers_to"), value.cast("binary").alias("value"))
    out.mapInArrow(_write(f"{path}/data"), "file string, offset long, length long, page_id long, url string, digest string, record_type string, refers_to long").write.parquet(f"{path}/index")


def _store(path: str):
    from pyarrow import fs

    if urlparse(path).scheme in ("", "file"):
        return fs.LocalFileSystem(), urlparse(path).path
    return fs.FileSystem.from_uri(path)


def _open(path: str):
    system, inner = _store(path)
    return system.open_input_file(inner)


def parse(record: bytes) -> tuple[dict[str, str], bytes]:
    """Header fields (names in lower case) and content of one record."""
    head, found, rest = record.partition(b"\r\n\r\n")
    lines = head.decode().split(_BREAK)
    if not found or not lines[0].startswith("WARC/"):
        raise ValueError("not a WARC record")
    fields = {}
    for line in lines[1:]:
        name, _, value = line.partition(":")
        fields[name.strip().lower()] = value.strip()
    content = rest[: int(fields["content-length"])]
    if len(content) != int(fields["content-length"]):
        raise ValueError("a WARC record is cut short")
    return fields, content


def _page(name: str) -> int | None:
    number = name.strip("<>").split(":")[2]
    return int(number) if number else None


def coalesced(rows: list[tuple[int, int]], gap: int = GAP, most: int = RANGE) -> list[tuple[int, int, int, int]]:
    """(start, end, first row, end row) of reads that cover the sorted (offset, length) rows."""
    out: list[tuple[int, int, int, int]] = []
    for i, (offset, length) in enumerate(rows):
        if out and offset <= out[-1][1] + gap and offset + length - out[-1][0] <= most:
            start, end, a, _ = out[-1]
            out[-1] = (start, max(end, offset + length), a, i + 1)
        else:
            out.append((offset, offset + length, i, i + 1))
    return out


def _read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    handle, opened = None, None
    for batch in batches:
        rows = list(zip(*(batch.column(c).to_pylist() for c in ("file", "offset", "length")), strict=True))
        at = 0
        while at < len(rows):
            end = at
            while end < len(rows) and rows[end][0] == rows[at][0]:
                end += 1
            if opened != rows[at][0]:
                if handle:
                    handle.close()
                opened = rows[at][0]
                handle = _open(opened)
            for start, stop, a, b in coalesced([(o, n) for _, o, n in rows[at:end]]):
                block = handle.read_at(stop - start, start)
                found = []
                for _, offset, length in rows[at + a : at + b]:
                    fields, content = parse(zlib.decompress(block[offset - start : offset - start + length], 31))
                    kind = fields["warc-type"]
                    refers = fields.get("warc-refers-to", "")
                    digest = fields["warc-payload-digest"].removeprefix("sha256:")
                    size = int(fields["warc-payload-length"])
                    if kind == "response":
                        digest, size = hashlib.sha256(content).hexdigest(), len(content)
                    found.append((_page(fields["warc-record-id"]), fields["warc-target-uri"], size, digest, kind, _page(refers) if refers else None, content))
                columns = list(zip(*found, strict=True))
                kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.binary()]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "payload"])
            at = end
    if handle:
        handle.close()


def read_index(spark: SparkSession, path: str) -> DataFrame:
    """(file, offset, length, page_id, url, digest, record_type, refers_to) of each record under ``path``."""
    return spark.read.parquet(f"{path}/index")


def read_records(index: DataFrame) -> DataFrame:
    """(page_id, url, payload_bytes, payload_digest, record_type, refers_to, payload) of the records that ``index`` rows name.

    Select rows of the index first.  A response's bytes and digest are measured on its payload; a
    revisit's are those its header gives, and its payload is empty.  Executors reach the archives by
    the file's URI (local paths of a shared folder, or a store that pyarrow opens).
    """
    ship(index.sparkSession)
    total = index.agg(F.coalesce(F.sum("length"), F.lit(0))).first()[0]
    tasks = max(index.sparkSession.sparkContext.defaultParallelism, total // TASK_BYTES + 1)  # by bytes to read, not by index rows
    ranges = index.select("file", "offset", "length").repartition(tasks, F.col("file"), F.floor(F.col("offset") / RANGE)).sortWithinPartitions("file", "offset")
    return ranges.mapInArrow(_read, "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, payload binary")
