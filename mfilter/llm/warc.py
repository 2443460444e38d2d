"""WARC archives with an index first: offset, length, URL and digest of every record, then coalesced range reads.

Writing: each task writes one archive of gzip members, one member per record, into the shared folder and returns the
index rows; the index is committed as Parquet, so an archive that a lost task left behind is named by no row. Reading:
the wanted index rows of an archive, sorted by offset, are read by ranges that join records less than a gap apart.

Defined cases: null html is an empty payload, null url an empty target; equal payloads of at least MIN_REVISIT bytes
keep one response, of the largest page_id (among repeated rows of that page any one), and the others are revisit
records that carry headers only; an empty table writes an empty index; extra columns are ignored.
"""

from __future__ import annotations

import gzip
import hashlib
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common

MIN_REVISIT = 1000
#: Records less than so many bytes apart are read by one request, of at most so many bytes unless one record is longer.
GAP = 64 << 10
SPAN = 8 << 20
#: Bytes of archives that one task reads, about; heads of groups of equal payloads that may be broadcast.
READ_BYTES = 4 << 20
BROADCAST_HEADS = 200_000
#: An archive is closed beyond this size and the next one begun.
ARCHIVE_BYTES = 256 << 20
LEVEL = 1
#: Fixed values of the format.
VERSION = "WARC/1.1"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
DATE = "1970-01-01T00:00:00Z"

INDEX = (
    "page_id {0}, url string, archive string, offset long, length long, payload_bytes long, payload_digest string, "
    "record_type string, refers_to {0}"
)


def file_system(path: str):
    """Any store: the path's scheme picks the file system."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(path)


def record(page_id, url: str, payload: bytes, digest: str, kind: str, refers_to) -> bytes:
    """One record, not compressed. A revisit has no block and names the payload by digest and the record it repeats."""
    block = payload if kind == "response" else b""
    head = [
        VERSION,
        f"WARC-Type: {kind}",
        f"WARC-Record-ID: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{page_id}:{url}')}>",
        f"WARC-Date: {DATE}",
        f"WARC-Target-URI: {' '.join(url.split())}",
        f"WARC-Payload-Digest: sha1:{digest}",
        f"X-Page-Id: {'' if page_id is None else page_id}",
        f"X-Payload-Length: {len(payload)}",
        "Content-Type: text/html; charset=utf-8",
        f"Content-Length: {len(block)}",
    ]
    if kind == "revisit":
        head += [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To-Page: {refers_to}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse(raw: bytes) -> tuple[dict[str, str], bytes]:
    """Headers and block of a record's bytes, after gunzip."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    first, *lines = head.decode().split("\r\n")
    if first != VERSION:
        raise ValueError(f"not a record: {first[:40]!r}")
    fields = dict(x.split(": ", 1) if ": " in x else (x.rstrip(":"), "") for x in lines)
    n = int(fields["Content-Length"])
    if rest[n:] != b"\r\n\r\n":
        raise ValueError("the record's length is wrong")
    return fields, rest[:n]


def decide(pages: DataFrame, min_revisit: int = MIN_REVISIT) -> DataFrame:
    """pages: page_id, url, html. Adds payload_digest, record_type and refers_to; groups of copies only as aggregates.

    What has copies is found on digests alone. The pages meet it as a broadcast of at most BROADCAST_HEADS rows, so that no
    html is shuffled, else by a join, which payloads below the limit pass under keys of their own.
    """
    html = F.coalesce(F.col("html"), F.lit(""))
    keyed = pages.select(
        "page_id", "url", html.alias("html"), F.sha1(html.cast("binary")).alias("payload_digest"),
        F.octet_length(html).cast("long").alias("payload_bytes"),
    )
    row = F.xxhash64("payload_digest", "page_id", "url")
    large = F.col("payload_bytes") >= min_revisit
    heads = keyed.where(large).groupBy(F.col("payload_digest").alias("_d"), F.col("payload_bytes").alias("_n")).agg(
        F.max(F.struct("page_id", row.alias("r"))).alias("_head"), F.count(F.lit(1)).alias("_copies")
    ).where("_copies > 1")
    heads = common.materialize(heads.select("_d", "_n", F.col("_head.page_id").alias("_head")), "heads")
    few = heads.count() <= BROADCAST_HEADS
    keyed = keyed.withColumn("_k", F.when(large, F.col("payload_digest")).otherwise(F.concat(F.lit("-"), F.xxhash64("page_id", "url").cast("string"))))
    same = (F.col("_k") == F.col("_d")) & (F.col("payload_bytes") == F.col("_n"))
    repeats = F.col("_head").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("_head"))
    return keyed.join(F.broadcast(heads) if few else heads, same, "left").select(
        "page_id", "url", "html", "payload_digest", "payload_bytes",
        F.when(repeats, "revisit").otherwise("response").alias("record_type"),
        F.when(repeats, F.col("_head")).alias("refers_to"),
    )


def _writer(folder: str, archive_bytes: int, level: int):
    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, root = file_system(folder)
        out, name, at = None, "", 0
        try:
            for batch in common.slices(batches):
                rows = []
                for page_id, url, html, digest, size, kind, refers in zip(*(c.to_pylist() for c in batch.columns)):
                    if out is None or at >= archive_bytes:
                        if out is not None:
                            out.close()
                        name, at = f"{uuid.uuid4().hex}.warc.gz", 0
                        out = store.open_output_stream(f"{root}/{name}", compression=None)
                    member = gzip.compress(record(page_id, url or "", html.encode(), digest, kind, refers), level, mtime=0)
                    out.write(member)
                    rows.append((page_id, url, name, at, len(member), size, digest, kind, refers))
                    at += len(member)
                kind_ = batch.schema.field(0).type
                types = [kind_, pa.string(), pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string(), kind_]
                names = [x.split()[0] for x in INDEX.split(", ")]
                yield pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows), types)] if rows else [pa.array([], t) for t in types], names)
        finally:
            if out is not None:
                out.close()

    return write


def write_archives(pages: DataFrame, folder: str, min_revisit: int = MIN_REVISIT, archive_bytes: int = ARCHIVE_BYTES, level: int = LEVEL) -> DataFrame:
    """Writes folder/archives/*.warc.gz and folder/index; returns the index."""
    spark = pages.sparkSession
    archives = f"{folder}/archives"
    hadoop = spark._jvm.org.apache.hadoop.fs.Path(archives)
    hadoop.getFileSystem(spark._jsc.hadoopConfiguration()).mkdirs(hadoop)
    schema = INDEX.format(pages.schema["page_id"].dataType.simpleString())
    rows = decide(pages, min_revisit).select("page_id", "url", "html", "payload_digest", "payload_bytes", "record_type", "refers_to")
    rows.mapInArrow(_writer(archives, archive_bytes, level), schema).write.parquet(f"{folder}/index")
    return spark.read.schema(schema).parquet(f"{folder}/index")


def spans(index: DataFrame, gap: int = GAP, span: int = SPAN) -> DataFrame:
    """Coalesced ranges: one row per range with the offsets of its records in the range."""
    by = Window.partitionBy("archive", "_part").orderBy("offset")
    end = F.col("offset") + F.col("length")
    # A range never crosses a multiple of `span` in its archive, so no window holds a whole archive's records.
    marked = index.withColumn("_part", F.floor(F.col("offset") / span)).withColumn(
        "_new", (F.col("offset") - F.lag(end).over(by) > gap).cast("int")
    )
    grouped = marked.withColumn("_run", F.sum(F.coalesce("_new", F.lit(0))).over(by))
    return grouped.groupBy("archive", "_part", "_run").agg(
        F.min("offset").alias("start"), F.max(end).alias("stop"),
        F.sort_array(F.collect_list(F.struct("offset", "length"))).alias("records"),
    ).select("archive", "start", "stop", "records")


def _reader(folder: str, with_payload: bool):
    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, root = file_system(folder)
        names = ["archive", "offset", "page", "url", "record_type", "refers_to", "payload_bytes", "payload_digest", "block_digest"]
        names += ["block"] * with_payload
        types = [pa.string(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.string()]
        types += [pa.binary()] * with_payload
        for batch in common.slices(batches, 1):
            rows = []
            for archive, start, stop, records in zip(*(c.to_pylist() for c in batch.columns)):
                with store.open_input_file(f"{root}/{archive}") as f:
                    raw = f.read_at(stop - start, start)
                for r in records:
                    at = r["offset"] - start
                    head, block = parse(zlib.decompress(raw[at : at + r["length"]], 31))
                    row = (
                        archive, r["offset"], head["X-Page-Id"], head["WARC-Target-URI"], head["WARC-Type"], head.get("WARC-Refers-To-Page"),
                        int(head["X-Payload-Length"]), head["WARC-Payload-Digest"].removeprefix("sha1:"), hashlib.sha1(block).hexdigest(),
                    )
                    rows.append(row + (block,) * with_payload)
            yield pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows), types)] if rows else [pa.array([], t) for t in types], names)

    return read


def read_records(index: DataFrame, folder: str, gap: int = GAP, span: int = SPAN, with_payload: bool = True, read_bytes: int = READ_BYTES) -> DataFrame:
    """Reads the records that the index rows name: headers, the SHA-1 of the block as read and, if asked for, the block.
    The ranges are dealt to tasks of about read_bytes each, whatever the few files of the index are."""
    schema = (
        "archive string, offset long, page string, url string, record_type string, refers_to string, payload_bytes long, "
        "payload_digest string, block_digest string" + ", block binary" * with_payload
    )
    total = index.agg(F.sum("length")).first()[0] or 0
    ranges = spans(index, gap, min(span, read_bytes)).repartition(max(1, -(-total // read_bytes)), "archive", "start")
    return ranges.mapInArrow(_reader(f"{folder}/archives", with_payload), schema)


def resolve(back: DataFrame) -> DataFrame:
    """back: materialised rows of read_records. Adds digest, the SHA-1 of the payload as read: of a response its own block, of a
    revisit the block of the response that it refers to; null if that is not there or the headers say another digest."""
    blocks = back.where("record_type = 'response'").select(F.col("page").alias("_page"), F.col("block_digest").alias("_digest"))
    wanted = back.where("record_type = 'revisit'").select(F.col("refers_to").alias("_page"), F.col("payload_digest").alias("_digest")).distinct()
    heads = common.materialize(wanted.join(blocks, ["_page", "_digest"], "left_semi").select("_page", "_digest"), "heads")
    few = heads.count() <= BROADCAST_HEADS
    # Responses look for nothing; their keys are their own, so that they stay spread.
    page = F.when(F.col("record_type") == "revisit", F.col("refers_to")).otherwise(F.concat(F.lit("-"), F.col("archive"), F.col("offset").cast("string")))
    same = (page == F.col("_page")) & (F.col("payload_digest") == F.col("_digest"))
    own = F.when(F.col("block_digest") == F.col("payload_digest"), F.col("block_digest"))
    return back.join(F.broadcast(heads) if few else heads, same, "left").select(
        *back.columns, F.when(F.col("record_type") == "revisit", F.col("_digest")).otherwise(own).alias("digest")
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The digest is that of the bytes read back: a response's own, a revisit's from the response it refers to."""
    folder = common.work_path(spark, "warc")
    index = write_archives(common.table(spark, sf_dir, "pages"), folder)
    kind = index.schema["page_id"].dataType
    back = resolve(common.materialize(read_records(index, folder, with_payload=False), "records"))
    lost = F.raise_error(F.concat(F.lit("payload changed or lost: "), F.col("page")))
    return back.select(
        F.expr("nullif(page, '')").cast(kind).alias("page_id"), "payload_bytes", F.when(F.col("digest").isNotNull(), F.col("digest")).otherwise(lost).alias("payload_digest"),
        "record_type", F.col("refers_to").cast(kind).alias("refers_to"),
    )


ORACLE = """
WITH p AS (SELECT page_id, coalesce(html, '') AS h, octet_length(encode(coalesce(html, ''))) AS n FROM pages),
g AS (SELECT h, max(page_id) AS head FROM p WHERE n >= 1000 GROUP BY h)
SELECT p.page_id, n::BIGINT AS payload_bytes, sha1(p.h) AS payload_digest,
  CASE WHEN g.head IS NOT NULL AND g.head <> p.page_id THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN g.head <> p.page_id THEN g.head END AS refers_to
FROM p LEFT JOIN g ON p.h = g.h
"""
