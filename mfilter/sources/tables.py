"""Tables and key multisets of the given data."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words: runs of ASCII letters and of the Latin letters below, the same in every engine.
WORD = "[A-Za-zÀ-ÖØ-öø-ÿ]+"
#: Order of lineitem rows as a stream; unique.
LINE_ORDER = ("l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def work_folder(spark: SparkSession) -> str:
    """A folder that all executors share: below spark.checkpoint.dir, or in a local session a temporary one."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root is None:
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        root = "file://" + tempfile.mkdtemp(prefix="mfilter-")
    return f"{root.rstrip('/')}/{uuid.uuid4().hex}"


def written(df: DataFrame) -> DataFrame:
    """The rows written once and read back, where computing them again for every use would cost more."""
    path = work_folder(df.sparkSession)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def words(docs: DataFrame) -> DataFrame:
    """One row per word occurrence, lower case."""
    return docs.select(F.explode(F.regexp_extract_all(F.lower("text"), F.lit(WORD), F.lit(0))).alias("key"))


def lines(docs: DataFrame) -> DataFrame:
    """One row per line that is not empty."""
    return docs.select(F.explode(F.split("text", "\n")).alias("key")).where("key <> ''")


def uniform(*parts: Column) -> Column:
    """A number in [0, 1) from a digest of the parts; the same in every engine."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", *[p.cast("string") for p in parts])), 1, 8), 16, 10).cast("double") / 4294967296.0


def zipf_rank(u: Column, theta: float, n: int) -> Column:
    """Rank 1..n with probability about rank^-theta: the inverse of the density x^-theta on [0.5, n + 0.5], rounded."""
    a, b = 0.5, n + 0.5
    if theta == 1:
        x = F.lit(a) * F.pow(F.lit(b / a), u)
    else:
        e = 1 - theta
        x = F.pow(F.lit(a**e) + u * F.lit(b**e - a**e), F.lit(1 / e))
    return F.greatest(F.lit(1), F.least(F.lit(n), F.floor(x + 0.5))).cast("long")


def zipf_sql(u: str, theta: float, n: int) -> str:
    a, b = 0.5, n + 0.5
    if theta == 1:
        x = f"{a!r}::DOUBLE * pow({b / a!r}::DOUBLE, {u})"
    else:
        e = 1 - theta
        x = f"pow({a**e!r}::DOUBLE + ({u}) * {b**e - a**e!r}::DOUBLE, {1 / e!r}::DOUBLE)"
    return f"greatest(1, least({n}, floor({x} + 0.5)))::BIGINT"


LINE_U_SQL = (
    "('0x' || substr(md5(concat_ws('|', l_orderkey, l_linenumber, l_partkey, l_suppkey, "
    "date_diff('day', DATE '1970-01-01', l_shipdate::DATE))), 1, 8))::BIGINT::DOUBLE / 4294967296.0::DOUBLE"
)


#: A second number of the row, for parts of the table.
LINE_PART_SQL = LINE_U_SQL.split("::BIGINT")[0].replace(", 1, 8)", ", 9, 8)") + "::BIGINT"


def line_digest() -> Column:
    """A digest of a lineitem row, which is unique; the same in every engine."""
    days = F.datediff(F.col("l_shipdate").cast("date"), F.lit("1970-01-01").cast("date"))
    parts = (F.col("l_orderkey"), F.col("l_linenumber"), F.col("l_partkey"), F.col("l_suppkey"), days)
    return F.md5(F.concat_ws("|", *[p.cast("string") for p in parts]))


def digits(digest: Column, at: int) -> Column:
    """Eight hexadecimal digits of a digest, from `at` on, as a number."""
    return F.conv(F.substring(digest, at, 8), 16, 10).cast("long")


def zipf_lineitem(spark: SparkSession, sf_dir: str, theta: float, n: int = 1000, part: int = 1) -> DataFrame:
    """Zipf keys drawn by the rows of lineitem, or by one row in `part`: column key."""
    df = table(spark, sf_dir, "lineitem").select(line_digest().alias("d"))
    df = df if part == 1 else df.where(digits(F.col("d"), 9) % part == 0)
    return df.select(zipf_rank(digits(F.col("d"), 1).cast("double") / 4294967296.0, theta, n).alias("key"))


def zipf_range(spark: SparkSession, theta: float, n: int = 1000, total: int = 100_000, seed: int = 0) -> DataFrame:
    """The same from a plain sequence: columns key, seq."""
    ids = spark.range(total)
    return ids.select(zipf_rank(uniform(F.lit(seed), F.col("id")), theta, n).alias("key"), F.col("id").alias("seq"))
