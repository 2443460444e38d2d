"""Methods that depend on the order of insertions: minimal increase, recurring minimum, sliding windows.

Minimal increase and the strict recurring minimum walk the events of one block in order; blocks are independent, so
the parallel result equals the sequential one. The set-oriented recurring minimum replaces the walk by running sums.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.params import FilterParams
from . import filters

FLAT = "pos long, cnt long"
#: Rows of one key in a running sum that one task may order, about: beyond that the order is cut into buckets.
RUNNING_ROWS = 4_000_000


def order_buckets(df: DataFrame, order: Column, rows: int = RUNNING_ROWS) -> Column | None:
    """The bucket of a row in its order, which is a number: as many of equal width as the table has `rows`; None for one."""
    top = df.agg(F.count(F.lit(1)).alias("n"), F.min(order.cast("double")).alias("lo"), F.max(order.cast("double")).alias("hi")).first()
    buckets = -(-(top["n"] or 1) // rows)
    if buckets <= 1 or top["hi"] == top["lo"]:
        return None
    return F.width_bucket(order.cast("double"), F.lit(top["lo"]), F.lit(top["hi"]), F.lit(buckets))


def running_sum(df: DataFrame, by: str, order: str, bucket: Column | None, value: str, name: str) -> DataFrame:
    """Adds the sum of value over the rows of the same `by` up to this one. No task orders more than a bucket of one key: the
    sums of whole buckets come as an aggregate, and their running sums over the few buckets of a key are joined to it."""
    if bucket is None:
        return df.withColumn(name, F.sum(value).over(Window.partitionBy(by).orderBy(order).rowsBetween(Window.unboundedPreceding, 0)))
    df = df.withColumn("_bucket", bucket)
    inside = Window.partitionBy(by, "_bucket").orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    sums = df.groupBy(F.col(by).alias("_by"), F.col("_bucket").alias("_of")).agg(F.sum(value).alias("_sum"))
    before = Window.partitionBy("_by").orderBy("_of").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.withColumn("_base", F.coalesce(F.sum("_sum").over(before), F.lit(0))).drop("_sum")
    same = (F.col(by) == F.col("_by")) & (F.col("_bucket") == F.col("_of"))
    return df.withColumn("_own", F.sum(value).over(inside)).join(sums, same).withColumn(name, F.col("_own") + F.col("_base")).drop("_by", "_of", "_base", "_own", "_bucket")


def _events(df: DataFrame, params: FilterParams, key: str, seq: str, weight: str | None) -> DataFrame:
    w = F.col(weight).cast("long") if weight else F.lit(1).cast("long")
    return df.where(F.col(key).isNotNull()).select(
        params.block(F.col(key)).alias("block_id"), F.col(seq).alias("seq"), F.col(key).alias("key"), w.alias("w"), params.positions(F.col(key)).alias("p")
    )


def minimal_increase(
    df: DataFrame, params: FilterParams, key: str = "key", seq: str = "seq", mode: str = "occurrence", weight: str | None = None
) -> DataFrame:
    """Minimal increase: an insertion of r occurrences raises each counter of the key to at least its least plus r.

    occurrence: every row in the order of seq; negative weights decrement all counters, not below 0, which makes false
    negatives possible. bulk: one insertion per key with its whole count, in the order of first appearance.
    Returns (pos, cnt).
    """
    events = _events(df, params, key, seq, weight)
    if mode == "bulk":
        events = events.groupBy("block_id", "key", "p").agg(F.min("seq").alias("seq"), F.sum("w").alias("w"))
    m, base = params.m, params.blocks > 1

    def walk(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("seq", kind="stable")
        start = int(pdf.block_id.iloc[0]) * m if base else 0
        cells = [0] * m
        for p, w in zip(pdf.p, pdf.w):
            p = [int(x) - start for x in p]
            if w >= 0:
                least = min(cells[i] for i in p) + int(w)
                for i in p:
                    if cells[i] < least:
                        cells[i] = least
            else:
                for i in p:
                    cells[i] = max(0, cells[i] + int(w))
        a = np.array(cells, np.int64)
        at = np.flatnonzero(a)
        return pd.DataFrame({"pos": at + start, "cnt": a[at]})

    return events.select("block_id", "seq", "p", "w").groupBy("block_id").applyInPandas(walk, FLAT)


def _least(cells: Column) -> tuple[Column, Column]:
    low = F.array_min(cells)
    return low, F.size(F.filter(cells, lambda c: c == low))


def secondary_batch(df: DataFrame, params: FilterParams, second: FilterParams, key: str = "key") -> tuple[DataFrame, DataFrame]:
    """Recurring minimum in two passes, free of order: keys whose final least primary counter stands alone go to the
    secondary with their whole count. Both sides are one-sided. Returns the primary and the secondary filter."""
    counts = filters.key_counts(df, key)
    primary = filters.build(counts, params, "key", "f")
    single = filters.estimate(counts, primary, params).where("n_min = 1")
    return primary, filters.build(single, second, "key", "f")


def flagged_events(df: DataFrame, params: FilterParams, key: str = "key", seq: str = "seq", rows: int = RUNNING_ROWS) -> DataFrame:
    """Every event with m_x, the least of its primary counters just after it, and whether that least stands alone:
    running sums per position replace the walk. seq, a number, must be unique. Columns seq, key, m_x, single."""
    events = _events(df, params, key, seq, None)
    bucket = order_buckets(events, F.col("seq"), rows)
    cells = running_sum(events.select("seq", "key", "w", F.explode("p").alias("pos")), "pos", "seq", bucket, "w", "c")
    back = cells.groupBy("seq", "key").agg(F.collect_list("c").alias("c"))
    low, n = _least(F.col("c"))
    return back.select("seq", "key", low.alias("m_x"), (n == 1).alias("single"))


def recurring_minimum(
    df: DataFrame, params: FilterParams, second: FilterParams, key: str = "key", seq: str = "seq", marker: FilterParams | None = None
) -> dict[str, DataFrame]:
    """Recurring minimum online: a key whose least counter stands alone after an insertion moves to the secondary with
    that least; later such insertions (with a marker: all later ones) add one there. Returns primary, secondary and,
    if asked for, marker."""
    events = flagged_events(df, params, key, seq)
    first = events.where("single").groupBy(F.col("key").alias("_key")).agg(F.min("seq").alias("_first"))
    later = (F.col("seq") > F.col("_first")) & (F.lit(True) if marker else F.col("single"))
    weight = F.when(F.col("seq") == F.col("_first"), F.col("m_x")).when(later, F.lit(1)).otherwise(0)
    moved = events.join(first, F.col("key") == F.col("_key")).withColumn("w", weight).where("w > 0")
    out = {"primary": filters.build(df, params, key), "secondary": filters.build(moved, second, "key", "w")}
    if marker:
        out["marker"] = filters.bloom(moved, marker)
    return out


def estimate_recurring(
    probe: DataFrame, primary: DataFrame, secondary: DataFrame, params: FilterParams, second: FilterParams, key: str = "key",
    marked: tuple[DataFrame, FilterParams] | None = None, trust_zero: bool = False, tighten: bool = False,
) -> DataFrame:
    """Adds est and from_side: the primary's least if it recurs (or the key is not marked), else the secondary's if it
    is not 0, else the primary's.

    trust_zero: a secondary of 0 for a key whose least stands alone proves it absent (two-pass form only). tighten: the
    least of both sides, which is still never below the count in the two-pass form."""
    seen = filters.estimate(probe, primary, params, key).withColumnRenamed("est", "_e1").withColumnRenamed("n_min", "_n1")
    seen = filters.estimate(seen, secondary, second, key).withColumnRenamed("est", "_e2").drop("n_min")
    trust = F.col("_n1") > 1
    if marked:
        seen = filters.maybe(seen, marked[0], marked[1], key)
        trust = ~F.col("maybe")
    use = ~trust if trust_zero else ~trust & (F.col("_e2") > 0)
    if tighten:
        use = use & (F.col("_e2") < F.col("_e1"))
    return seen.withColumn("est", F.when(use, F.col("_e2")).otherwise(F.col("_e1"))).withColumn(
        "from_side", F.when(use, F.lit("secondary")).otherwise(F.lit("primary"))
    ).drop("_e1", "_e2", "_n1", "maybe")


def recurring_walk(
    df: DataFrame, params: FilterParams, second: FilterParams, key: str = "key", seq: str = "seq", weight: str = "w", marker: FilterParams | None = None
) -> DataFrame:
    """The strict form, one block after the other event by event, with deletions (negative weight).

    Presence in the secondary is read from its counters, as a filter can, and a mark from the marker, which is a Bloom
    filter of its own. A deletion lowers the primary and, if the least then stands alone (or the key is marked), the
    secondary unless one of its counters is 0. second and marker must have as many blocks as params. Returns part
    (primary, secondary and, if asked for, marker), pos, cnt."""
    third = marker or second
    events = _events(df, params, key, seq, weight).withColumn("q", second.positions(F.col("key"))).withColumn("r", third.positions(F.col("key")))
    m1, m2, m3, marking = params.m, second.m, third.m, marker is not None

    def walk(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("seq", kind="stable")
        start = lambda column, m, p: int(min(x for c in column for x in c) // m * m) if p.blocks > 1 else 0
        p0, q0, r0 = start(pdf.p, m1, params), start(pdf.q, m2, second), start(pdf.r, m3, third)
        one, two, marks = [0] * m1, [0] * m2, [0] * m3
        for p, q, r, w in zip(pdf.p, pdf.q, pdf.r, pdf.w):
            p, q, r = [int(x) - p0 for x in p], [int(x) - q0 for x in q], [int(x) - r0 for x in r]
            for i in p:
                one[i] = max(0, one[i] + int(w))
            low = min(one[i] for i in p)
            alone = sum(one[i] == low for i in p) == 1
            if not (alone or marking and all(marks[i] for i in r)):
                continue
            if w > 0:
                add = int(w) if min(two[i] for i in q) > 0 else low
                for i in q:
                    two[i] += add
                if marking:
                    for i in r:
                        marks[i] = 1
            elif min(two[i] for i in q) > 0:
                for i in q:
                    two[i] = max(0, two[i] + int(w))
        sides = [("primary", p0, one), ("secondary", q0, two)] + [("marker", r0, marks)] * marking
        rows = [(part, i + at, c) for part, at, cells in sides for i, c in enumerate(cells) if c]
        return pd.DataFrame(rows, columns=["part", "pos", "cnt"]).astype({"pos": "int64", "cnt": "int64"})

    return events.select("block_id", "seq", "p", "q", "r", "w").groupBy("block_id").applyInPandas(walk, "part string, pos long, cnt long")


# Windows ------------------------------------------------------------------------------------------------------------


def last_events(df: DataFrame, size: int, seq: str = "seq") -> DataFrame:
    """The last `size` events by a dense 0-based seq, so that no global order is made."""
    top = df.agg(F.max(seq).alias("_top"))
    return df.crossJoin(F.broadcast(top)).where(F.col(seq) > F.col("_top") - size).drop("_top")


def rolling_estimates(df: DataFrame, params: FilterParams, size: int, key: str = "key", seq: str = "seq") -> DataFrame:
    """For every event the estimate of its key over the last `size` events, itself included. The frame is a RANGE on
    seq, as a position sees only some of the events. Columns seq, key, est."""
    events = _events(df, params, key, seq, None)
    # A row lies in its own span of `size` places and in the next one, so that no task orders more than two spans of a position.
    span = F.floor(F.col("seq") / size)
    cells = events.select("seq", "key", "w", F.explode("p").alias("pos")).withColumn("_own", span)
    cells = cells.withColumn("_span", F.explode(F.array(F.col("_own"), F.col("_own") + 1)))
    frame = Window.partitionBy("pos", "_span").orderBy("seq").rangeBetween(-(size - 1), 0)
    cells = cells.withColumn("c", F.sum("w").over(frame)).where("_span = _own")
    return cells.groupBy("seq", "key").agg(F.min("c").alias("est"))


def window_deltas(df: DataFrame, size: int, seq: str = "seq", key: str = "key") -> DataFrame:
    """The stream of a window's insertions and deletions: every event +1 at its place and -1 when it leaves. A deletion
    comes before the insertion of the same place. Columns key, seq, w."""
    ins = df.select(F.col(key).alias("key"), (F.col(seq) * 2 + 1).alias("seq"), F.lit(1).cast("long").alias("w"))
    top = df.agg(F.max(seq).alias("_top"))
    out = df.crossJoin(F.broadcast(top)).where(F.col(seq) + size <= F.col("_top"))
    return ins.unionByName(out.select(F.col(key).alias("key"), ((F.col(seq) + size) * 2).alias("seq"), F.lit(-1).cast("long").alias("w")))
