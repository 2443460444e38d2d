"""Mixing sources to target weights: highest-quotient apportionment of equal blocks of words.

Targets come from the weights by water filling under a repeat limit. The mix is a row of shards of equal numbers of
blocks, which are dealt to the sources by the quotients target / (2 * seats + 1): the quota of a source in a shard is
what the apportionment of all blocks up to the shard's end gives it beyond that up to its start, which is never negative
as seats are never taken back. A source's quotas are spent, shard after shard, on the blocks of its documents in a
seeded order. DataFrame functions only.

Defined cases: a null or wordless text has size 0 and is taken 0 times; null is a source of its own, ordered last;
repeated rows each count and take for themselves; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common

#: Weights of the sources in code-point order, repeating; words in a block; share of all words in the mix.
WEIGHTS = (5, 2, 1)
BLOCK_WORDS = 128
SHARE = 1.5
REPEAT_LIMIT = 2
#: Blocks in a shard of the mix.
SHARD_BLOCKS = 1 << 16
SEED = "mix-1"
#: Documents in one bucket of a source's seeded order, about.
BUCKET_ROWS = 20_000

#: A word with the blanks beside it, and whether there is one.
_WORD = "[\\x20\\x09-\\x0D]*+[^\\x20\\x09-\\x0D]++[\\x20\\x09-\\x0D]*+"
_ANY = "[^\\x20\\x09-\\x0D]"


def word_count(text: Column) -> Column:
    """Number of maximal runs of characters other than space and \\x09-\\x0D; 0 for null. Each becomes one character, so
    that no array of words is made."""
    return F.when(text.rlike(_ANY), F.length(F.regexp_replace(text, _WORD, "x"))).otherwise(0).cast("long")


def targets(sources: DataFrame, share: float, limit: int) -> DataFrame:
    """sources: source, weight, source_size. Adds target: shares by weight of share * all words, each at most limit
    times the source's size, what is over going to the others by weight. One row per source, so one small window."""
    by_ratio = Window.orderBy(F.col("source_size") / F.col("weight"), F.col("source_key"))
    before = by_ratio.rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.partitionBy()
    cap = F.lit(limit) * F.col("source_size")
    ranked = (
        sources.withColumn("_want", F.lit(share) * F.sum("source_size").over(whole))
        .withColumn("_full", F.coalesce(F.sum(cap).over(before), F.lit(0)))
        .withColumn("_rest", F.sum("weight").over(whole) - F.coalesce(F.sum("weight").over(before), F.lit(0)))
        .withColumn("_level", (F.col("_want") - F.col("_full")) / F.col("_rest"))
        .withColumn("_fits", F.col("_level") * F.col("weight") <= cap)
    )
    level = F.min(F.when(F.col("_fits"), F.struct(F.col("_rest") * -1, F.col("_level")))).over(whole)["_level"]
    return ranked.withColumn("_final", level).withColumn(
        "target", F.least(cap.cast("double"), F.coalesce(F.col("_final") * F.col("weight"), cap).cast("double"))
    ).drop("_want", "_full", "_rest", "_level", "_fits", "_final")


def shard_quotas(sources: DataFrame, block: int, shard_blocks: int = SHARD_BLOCKS) -> DataFrame:
    """sources: source_key, target. Returns source_key, shard and quota: whole blocks by the method of highest quotients
    target / (2k + 1).

    Seats that every divisor near the right one gives are dealt at once; the few left go by ranked quotients, so the
    candidates are about two per source and shard whatever the number of blocks.
    """
    every, own = Window.partitionBy(), Window.partitionBy("shard")
    total, n = F.col("_total"), F.col("_n")
    exact = lambda t: F.when(total > 0, F.col("target") * t / total).otherwise(0.0)
    base = sources.select("source_key", "target", F.sum("target").over(every).alias("_total"), F.count(F.lit(1)).over(every).alias("_n"))
    base = base.withColumn("_all", F.floor(total / F.lit(block) + 0.5))
    last = F.greatest(F.lit(0), F.ceil(F.col("_all") / shard_blocks) - 1).cast("long")
    base = base.withColumn("shard", F.explode(F.sequence(F.lit(0).cast("long"), last)))
    seats = F.least(F.col("_all"), (F.col("shard") + 1) * shard_blocks)
    base = (
        base.withColumn("_seats", seats)
        .withColumn("_low", F.greatest(F.lit(0), F.floor(exact(F.greatest(F.col("_seats") - n / 2, F.lit(0))) + 0.5 - 1e-9)).cast("long"))
        .withColumn("_high", F.when(total > 0, F.ceil(exact(F.col("_seats") + n / 2) + 0.5).cast("long")).otherwise(F.col("_low")))
    )
    base = base.withColumn("_open", F.col("_seats") - F.sum("_low").over(own))
    seat = base.select(
        "shard", "source_key", "target", "_open", F.explode(F.sequence(F.col("_low"), F.greatest(F.col("_low"), F.col("_high")))).alias("_k")
    ).withColumn("_q", F.col("target") / (2 * F.col("_k") + 1))
    place = F.row_number().over(own.orderBy(F.desc("_q"), F.col("source_key"), F.col("_k")))
    won = seat.withColumn("_place", place).where((F.col("_place") <= F.col("_open")) & (F.col("target") > 0)).groupBy(
        F.col("shard").alias("_sh"), F.col("source_key").alias("_sk")
    ).agg(F.count(F.lit(1)).alias("_more"))
    ends = base.join(won, (F.col("shard") == F.col("_sh")) & (F.col("source_key") == F.col("_sk")), "left").select(
        "source_key", "shard", (F.col("_low") + F.coalesce(F.col("_more"), F.lit(0))).alias("_end")
    )
    before = F.lag("_end", 1, 0).over(Window.partitionBy("source_key").orderBy("shard"))
    return ends.select("source_key", "shard", (F.col("_end") - before).alias("quota"))


def apportion(sources: DataFrame, block: int, shard_blocks: int = SHARD_BLOCKS) -> DataFrame:
    """Adds quota, the source's blocks in all shards."""
    quotas = shard_quotas(sources, block, shard_blocks).groupBy(F.col("source_key").alias("_sk")).agg(F.sum("quota").alias("quota"))
    return sources.join(quotas, F.col("source_key") == F.col("_sk")).drop("_sk")


def mix(
    docs: DataFrame,
    weights: tuple = WEIGHTS,
    share: float = SHARE,
    limit: int = REPEAT_LIMIT,
    block: int = BLOCK_WORDS,
    seed: str = SEED,
    bucket_rows: int = BUCKET_ROWS,
) -> DataFrame:
    """docs: doc_id, text, source. Returns doc_id, source, size, source_size, target, quota, start, taken; start is the place of
    the document's first word in its source's run, of which each shard takes the words of its quota after those of the
    shards before it, from the beginning again at the end.

    A source's documents stand in a seeded order, as one run of words cut into equal blocks; the quota takes the whole
    run as often as it fits and then the first blocks, so taken counts words with repeats and never passes limit * size.
    The order is split into buckets by the leading hash bits, so that no source is sorted or summed in one task.
    """
    sized = docs.select(
        "doc_id", "source",
        F.when(F.col("source").isNull(), F.lit("1")).otherwise(F.concat(F.lit("0"), F.col("source"))).alias("source_key"),
        common.once(word_count(F.col("text")), "size"),
        F.md5(F.concat(F.lit(seed), F.coalesce(F.col("doc_id").cast("string"), F.lit("")))).alias("_h"),
    )
    sized = common.materialize(sized, "sizes")
    stats = sized.groupBy("source_key").agg(
        F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("_rows")
    )
    order = F.row_number().over(Window.orderBy("source_key")) - 1
    wheel = F.array(*[F.lit(w) for w in weights])
    weighed = stats.withColumn("weight", F.element_at(wheel, (order % len(weights) + 1).cast("int")))
    quotas = apportion(targets(weighed, share, limit), block).select(
        "source_key", "source_size", "target", "quota",
        F.least(F.lit(1 << 20), F.ceil(F.col("_rows") / bucket_rows)).cast("long").alias("_buckets"),
    )
    top = F.conv(F.substring("_h", 1, 8), 16, 10).cast("long")
    keyed = sized.join(quotas, "source_key").withColumn(
        "_b", F.floor(top * F.col("_buckets") / F.lit(4294967296)).cast("long")
    )
    sums = keyed.groupBy(F.col("source_key").alias("_sk"), F.col("_b").alias("_bk")).agg(F.sum("size").alias("_words"))
    earlier = Window.partitionBy("_sk").orderBy("_bk").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.withColumn("_base", F.coalesce(F.sum("_words").over(earlier), F.lit(0))).drop("_words")
    inside = Window.partitionBy("source_key", "_b").orderBy("_h", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    placed = keyed.join(sums, (F.col("source_key") == F.col("_sk")) & (F.col("_b") == F.col("_bk"))).withColumn(
        "_start", F.col("_base") + F.coalesce(F.sum("size").over(inside), F.lit(0))
    )
    spend = F.least(F.col("quota") * block, limit * F.col("source_size"))
    passes = F.when(F.col("source_size") > 0, F.floor(spend / F.col("source_size"))).otherwise(0).cast("long")
    rest = spend - passes * F.col("source_size")
    part = F.greatest(F.lit(0), F.least(F.col("size"), rest - F.col("_start")))
    return placed.select(
        "doc_id", "source", "size", "source_size", "target", "quota", F.col("_start").alias("start"),
        (passes * F.col("size") + part).cast("long").alias("taken"),
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(common.table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the documents of which the mix takes at least half, each as often as it is taken, rounded."""
    own, many, copy = (common.fresh(n, docs.columns) for n in ("_id", "_times", "_copy"))
    times = F.when(F.col("size") > 0, F.floor(F.col("taken") / F.col("size") + 0.5)).otherwise(0).cast("int")
    plan = mix(docs).groupBy(F.col("doc_id").alias(own)).agg(F.max(times).alias(many)).where(F.col(many) > 0)
    joined = docs.join(plan, F.col("doc_id").eqNullSafe(F.col(own)))
    return joined.withColumn(copy, F.explode(F.sequence(F.lit(1), F.col(many)))).select(*docs.columns)


ORACLE = """
WITH d AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+'))::BIGINT AS size,
         md5('mix-1' || coalesce(doc_id::VARCHAR, '')) AS h
  FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
w AS (SELECT source, source_size,
        [5, 2, 1][(row_number() OVER (ORDER BY (source IS NULL), source) - 1) % 3 + 1] AS weight FROM s),
r AS (SELECT *, 1.5 * sum(source_size) OVER () AS want,
        coalesce(sum(2 * source_size) OVER (ORDER BY source_size / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS full_,
        sum(weight) OVER () - coalesce(sum(weight) OVER (ORDER BY source_size / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS rest
      FROM w),
l AS (SELECT max_by((want - full_) / rest, rest) AS lev FROM r WHERE (want - full_) / rest * weight <= 2 * source_size),
t AS (SELECT source, source_size, least(2.0 * source_size, coalesce(lev * weight, 2.0 * source_size))::DOUBLE AS target FROM r, l),
n AS (SELECT floor(sum(target) / 128 + 0.5)::BIGINT AS seats FROM t),
q AS (SELECT source, target / (2 * k + 1) AS quo, k FROM t, range((SELECT max(ceil(target / 128))::BIGINT + (SELECT count(*) FROM t) FROM t)) g(k)
      WHERE target > 0),
p AS (SELECT source, row_number() OVER (ORDER BY quo DESC, (source IS NULL), source, k) AS place FROM q),
o AS (SELECT source, count(*) AS quota FROM p, n WHERE place <= seats GROUP BY source),
a AS (SELECT d.doc_id, d.size, t.source_size, t.target,
        least(coalesce(o.quota, 0) * 128, 2 * t.source_size) AS spend,
        coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY h, d.doc_id, d.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source LEFT JOIN o ON o.source IS NOT DISTINCT FROM d.source),
b AS (SELECT *, CASE WHEN source_size > 0 THEN spend // source_size ELSE 0 END AS passes FROM a)
SELECT doc_id, size, source_size, target,
  (passes * size + greatest(0, least(size, spend - passes * source_size - start)))::BIGINT AS taken FROM b
"""
