"""Helpers shared by the training-data operators: tables, the shared work folder, graph components."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows that a worker turns into Python objects at a time.
SLICE_ROWS = 500


def slices(batches: Iterator[pa.RecordBatch], rows: int = SLICE_ROWS) -> Iterator[pa.RecordBatch]:
    """The batches in small pieces, so that a worker holds little beside the batch itself, and gives back at its end what
    it took: workers are kept and used again, and what each has grown to adds up beside the executor's heap."""
    pa.set_memory_pool(pa.system_memory_pool())
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # not the GNU C library
        pass


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir, or in a local session one of our own."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    own = spark.conf.get("mfilter.llm.dir", None)
    if not own:
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        own = "file://" + tempfile.mkdtemp(prefix="mfilter-")
        spark.conf.set("mfilter.llm.dir", own)
    return own


def work_path(spark: SparkSession, what: str) -> str:
    return f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"


#: Folders that this process has written to, in order.
_made: list[str] = []


def materialize(df: DataFrame, what: str) -> DataFrame:
    """Cut the lineage: write the rows as Parquet in the shared folder and read them back."""
    path = work_path(df.sparkSession, what)
    _made.append(path)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def remove(spark: SparkSession, path: str) -> None:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def drop_files(df: DataFrame) -> None:
    """Delete the folder of a materialised frame that nothing reads any more."""
    files = df.inputFiles()
    if files:
        remove(df.sparkSession, files[0].rsplit("/", 1)[0])


def settle(df: DataFrame, what: str, since: int) -> DataFrame:
    """The rows written as one folder, and all folders that were made for them, those from number `since` on, deleted."""
    out = materialize(df, what)
    for path in _made[since:-1]:
        remove(df.sparkSession, path)
    del _made[since:]
    return out


def made() -> int:
    return len(_made)


def fresh(name: str, taken: list[str]) -> str:
    """The name, with as many underscores before it as it needs to be none of those taken."""
    while name.lower() in (t.lower() for t in taken):
        name = "_" + name
    return name


def once(value: Column, name: str) -> Column:
    """The value as a generated column, so that the optimizer does not repeat its expression at each use."""
    return F.explode(F.array(value)).alias(name)


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """Connected components of an undirected graph.

    edges: columns a, b (long). Returns node, component: each node that has an edge to another node and the
    smallest node of its component. In each round every node joins the neighbour of least seeded rank, and the edges
    are carried over to what they joined, so the expected number of rounds is logarithmic. Self loops and repeated
    edges change nothing; null ends are left out. Only aggregates and joins; nothing is collected but an emptiness test.
    """
    spark = edges.sparkSession
    rank = lambda c: F.struct(F.xxhash64(c).alias("h"), F.col(c).alias("v"))
    live = materialize(edges.where("a <> b").select("a", "b").distinct(), "edges")
    maps = []
    for _ in range(rounds):
        if live.isEmpty():
            break
        both = live.select("a", "b").union(live.select(F.col("b").alias("a"), F.col("a").alias("b")))
        joined = both.groupBy("a").agg(F.min(rank("b")).alias("m")).select(
            "a", F.least(rank("a"), F.col("m"))["v"].alias("to")
        )
        joined = materialize(joined, "hooks")
        maps.append(joined)
        left = joined.select(F.col("a").alias("ka"), F.col("to").alias("ta"))
        right = joined.select(F.col("a").alias("kb"), F.col("to").alias("tb"))
        nxt = materialize(
            live.join(left, F.col("a") == F.col("ka")).join(right, F.col("b") == F.col("kb"))
            .where("ta <> tb").select(F.least("ta", "tb").alias("a"), F.greatest("ta", "tb").alias("b")).distinct(),
            "edges",
        )
        drop_files(live)
        live = nxt
    else:
        raise RuntimeError("the components did not settle")
    if not maps:
        return spark.createDataFrame([], "node long, component long")
    out = maps[0].select(F.col("a").alias("node"), F.col("to").alias("root"))
    for m in maps[1:]:
        out = out.join(m, out.root == m.a, "left").select("node", F.coalesce("to", "root").alias("root"))
    least = out.groupBy("root").agg(F.min("node").alias("component"))
    return out.join(least, "root").select("node", "component")
