"""Filters as sparse frames of counters (pos, cnt): building, reading, deleting, combining.

Every build sums per key before hashing, so the exchange carries keys and not occurrences; null keys are left out.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.params import FilterParams

#: Counters that may travel as one array with the plan (8 MB), and as a broadcast table (about 60 MB as a hash relation);
#: larger filters are joined, those in blocks block by block.
ARRAY_CELLS = 1 << 20
BROADCAST_CELLS = 1 << 21


def key_counts(df: DataFrame, key: str = "key", weight: str | None = None) -> DataFrame:
    """Exact multiplicities: key, f. The baseline of every estimate and the first step of every build."""
    w = F.col(weight) if weight else F.lit(1)
    return df.where(F.col(key).isNotNull()).groupBy(F.col(key).alias("key")).agg(F.sum(w.cast("long")).alias("f"))


def spread(counts: DataFrame, params: FilterParams, value: str = "f") -> DataFrame:
    """key, value -> one row per position: pos, value."""
    return counts.select(F.explode(params.positions(F.col("key"))).alias("pos"), F.col(value).alias("w"))


def build(df: DataFrame, params: FilterParams, key: str = "key", weight: str | None = None) -> DataFrame:
    """Minimum selection: each occurrence adds one (or its weight) to all positions of its key."""
    return spread(key_counts(df, key, weight), params).groupBy("pos").agg(F.sum("w").alias("cnt")).where("cnt <> 0")


def bloom(df: DataFrame, params: FilterParams, key: str = "key") -> DataFrame:
    """Plain Bloom filter of the distinct keys: the positions that are set."""
    keys = df.where(F.col(key).isNotNull()).select(F.col(key).alias("key")).distinct()
    return keys.select(F.explode(params.positions(F.col("key"))).alias("pos")).distinct()


def _strategy(params: FilterParams, strategy: str) -> str:
    cells = params.m * params.blocks
    if strategy != "auto":
        return strategy
    return "array" if cells <= ARRAY_CELLS else "broadcast" if cells <= BROADCAST_CELLS else "blocks" if params.blocks > 1 else "join"


def dense(cells: DataFrame, size: int) -> DataFrame:
    """One row: cells, the counters in order of position."""
    every = cells.sparkSession.range(size).select(F.col("id").alias("pos")).join(cells, "pos", "left")
    listed = every.agg(F.sort_array(F.collect_list(F.struct("pos", F.coalesce("cnt", F.lit(0)).alias("cnt")))).alias("l"))
    return listed.select(F.transform("l", lambda x: x["cnt"]).alias("cells"))


def estimate(probe: DataFrame, cells: DataFrame, params: FilterParams, key: str = "key", strategy: str = "auto") -> DataFrame:
    """Adds est, the least of the key's counters, and n_min, how many of its positions hold the least.

    array: the counters ride along as one value and nothing is shuffled; broadcast and join: the probe's distinct keys
    are exploded and joined; blocks: the distinct keys meet the counters of their block in one equi-join. auto picks
    by the filter's size and layout. Null keys have a null estimate.
    """
    how = _strategy(params, strategy)
    if how == "array":
        all_cells = dense(cells, params.m * params.blocks).select("cells").scalar()
        pos = params.positions(F.col(key))
        got = [F.get(all_cells, F.get(F.col("_p"), F.lit(i)).cast("int")) for i in range(params.k)]
        # The generated column keeps the subqueries out of the lambdas below, where they are not allowed.
        out = probe.withColumn("_p", pos).withColumn("_c", F.explode(F.array(F.array(*got))))
        out = out.withColumn("_c", F.filter("_c", lambda c: c.isNotNull())).withColumn("est", F.array_min("_c"))
        return out.withColumn("n_min", F.size(F.filter("_c", lambda c: c == F.col("est")))).drop("_p", "_c")
    keys = probe.where(F.col(key).isNotNull()).select(F.col(key).alias("_key")).distinct()
    if how == "blocks":
        held = cells.groupBy(F.floor(F.col("pos") / params.m).cast("long").alias("block_id")).agg(F.map_from_entries(F.collect_list(F.struct("pos", "cnt"))).alias("_m"))
        seen = keys.withColumn("block_id", params.block(F.col("_key"))).join(held, "block_id", "left").withColumn("_p", params.positions(F.col("_key")))
        seen = seen.select("_key", F.transform("_p", lambda p: F.coalesce(F.try_element_at("_m", p), F.lit(0))).alias("_c")).withColumn("est", F.array_min("_c"))
        seen = seen.withColumn("n_min", F.size(F.filter("_c", lambda c: c == F.col("est")))).drop("_c")
        return probe.join(seen, F.col(key) == F.col("_key"), "left").drop("_key")
    table = F.broadcast(cells) if how == "broadcast" else cells
    seen = keys.select("_key", F.explode(params.positions(F.col("_key"))).alias("pos")).join(table, "pos", "left")
    seen = seen.groupBy("_key").agg(F.min(F.coalesce("cnt", F.lit(0))).alias("est"), F.collect_list(F.coalesce("cnt", F.lit(0))).alias("_c"))
    seen = seen.withColumn("n_min", F.size(F.filter("_c", lambda c: c == F.col("est")))).drop("_c")
    return probe.join(seen, F.col(key) == F.col("_key"), "left").drop("_key")


def maybe(probe: DataFrame, bits: DataFrame, params: FilterParams, key: str = "key") -> DataFrame:
    """Adds maybe: whether all positions of the key are set."""
    return estimate(probe, bits.select("pos", F.lit(1).cast("long").alias("cnt")), params, key).withColumn("maybe", F.col("est") > 0).drop("est", "n_min")


def at_least(probe: DataFrame, cells: DataFrame, params: FilterParams, threshold: int, op: str = ">=", key: str = "key") -> DataFrame:
    """Rows whose estimate stands in the relation op (>=, > or =) to the threshold, which is given at query time."""
    est = F.col("est")
    test = {">=": est >= threshold, ">": est > threshold, "=": est == threshold}[op]
    return estimate(probe, cells, params, key).where(test)


# Combining --------------------------------------------------------------------------------------------------------


def union(*filters: DataFrame) -> DataFrame:
    """Counters of the united multisets: the sum of the vectors. Also adds signed deltas to a filter."""
    return reduce(DataFrame.unionByName, filters).groupBy("pos").agg(F.sum("cnt").alias("cnt")).where("cnt <> 0")


def delete(cells: DataFrame, df: DataFrame, params: FilterParams, key: str = "key") -> DataFrame:
    """Takes the occurrences of df out of the filter: exact, as the counters are linear in the data."""
    gone = build(df, params, key).select("pos", (-F.col("cnt")).alias("cnt"))
    return union(cells, gone)


def _both(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("pos", F.col("cnt").alias("x")).join(b.select("pos", F.col("cnt").alias("y")), "pos")


def product(a: DataFrame, b: DataFrame) -> DataFrame:
    """Filter of the join on the key: position-wise product."""
    return _both(a, b).select("pos", (F.col("x") * F.col("y")).alias("cnt"))


def intersect_bound(a: DataFrame, b: DataFrame) -> DataFrame:
    """Upper bound for the multiset intersection: position-wise least."""
    return _both(a, b).select("pos", F.least("x", "y").alias("cnt"))


def difference(a: DataFrame, b: DataFrame) -> DataFrame:
    """Filter of a without b, for b contained in a."""
    return union(a, b.select("pos", (-F.col("cnt")).alias("cnt")))


def product_estimates(probe: DataFrame, a: DataFrame, b: DataFrame, params: FilterParams, key: str = "key") -> DataFrame:
    """Adds est, the estimate of the product filter, and est_factors, the product of the two estimates, which is never above it."""
    seen = estimate(probe, a, params, key).withColumnRenamed("est", "_a").drop("n_min")
    seen = estimate(seen, b, params, key).withColumnRenamed("est", "_b").drop("n_min")
    seen = seen.withColumn("est_factors", F.col("_a") * F.col("_b")).drop("_a", "_b")
    return estimate(seen, product(a, b), params, key).drop("n_min")


@dataclass(frozen=True)
class Filter:
    """Counters together with the parameters that they were built with. Two filters are combined only if these are equal."""

    cells: DataFrame
    params: FilterParams

    @staticmethod
    def of(df: DataFrame, params: FilterParams, key: str = "key", weight: str | None = None) -> Filter:
        return Filter(build(df, params, key, weight), params)

    def _with(self, other: Filter, how: Callable[[DataFrame, DataFrame], DataFrame]) -> Filter:
        self.params.require_compatible(other.params)
        return Filter(how(self.cells, other.cells), self.params)

    def union(self, other: Filter) -> Filter:
        return self._with(other, union)

    def product(self, other: Filter) -> Filter:
        return self._with(other, product)

    def intersect_bound(self, other: Filter) -> Filter:
        return self._with(other, intersect_bound)

    def difference(self, other: Filter) -> Filter:
        return self._with(other, difference)

    def delete(self, df: DataFrame, key: str = "key") -> Filter:
        return Filter(delete(self.cells, df, self.params, key), self.params)

    def estimate(self, probe: DataFrame, key: str = "key", strategy: str = "auto") -> DataFrame:
        return estimate(probe, self.cells, self.params, key, strategy)

    def save(self, path: str) -> None:
        """path/cells, in ranges of positions, and path/params."""
        self.cells.repartitionByRange("pos").sortWithinPartitions("pos").write.parquet(f"{path}/cells")
        self.cells.sparkSession.createDataFrame([(self.params.to_json(),)], "value string").coalesce(1).write.text(f"{path}/params")

    @staticmethod
    def load(spark: SparkSession, path: str) -> Filter:
        return Filter(spark.read.parquet(f"{path}/cells"), FilterParams.from_json(spark.read.text(f"{path}/params").first()["value"]))


# Blocks -----------------------------------------------------------------------------------------------------------


def build_blocks(df: DataFrame, params: FilterParams, key: str = "key", weight: str | None = None) -> DataFrame:
    """Segmented filter: block_id, slots (pos and cnt of the counters that are not 0) and n_keys. All counters of a key
    lie in one block, so a block is built, read and rewritten alone."""
    counts = key_counts(df, key, weight).withColumn("block_id", params.block(F.col("key")))
    keys = counts.groupBy("block_id").agg(F.count(F.lit(1)).alias("n_keys"))
    cells = counts.select("block_id", F.explode(F.array_distinct(F.array(*[s.cast("long") for s in params.slots(F.col("key"))]))).alias("pos"), "f")
    cells = cells.select("block_id", "pos", F.col("f").alias("cnt"))
    zeros = keys.select("block_id", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(params.m - 1).cast("long"))).alias("pos"), F.lit(0).cast("long").alias("cnt"))
    listed = cells.unionByName(zeros).groupBy("block_id", "pos").agg(F.sum("cnt").alias("cnt")).groupBy("block_id").agg(
        F.sort_array(F.collect_list(F.struct("pos", "cnt"))).alias("l")
    )
    return listed.select("block_id", F.transform("l", lambda x: x["cnt"]).alias("cells")).join(keys, "block_id")


def estimate_blocks(probe: DataFrame, blocks: DataFrame, params: FilterParams, key: str = "key") -> DataFrame:
    """One equi-join on the block per probe, then array reads in the row."""
    probe = probe.withColumn("block_id", params.block(F.col(key)))
    joined = probe.join(blocks.select("block_id", "cells"), "block_id", "left")
    got = [F.coalesce(F.get("cells", s.cast("int")), F.lit(0)) for s in params.slots(F.col(key))]
    return joined.withColumn("est", F.least(*got) if len(got) > 1 else got[0]).drop("cells", "block_id")
