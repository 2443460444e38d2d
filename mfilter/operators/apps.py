"""Applications: aggregates over items, iceberg queries, alerts, filter joins, join-size estimates, profiles, ranges."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import codes
from ..functions.params import FilterParams
from . import filters, ordered


def count_of(spark, cells: DataFrame, params: FilterParams, value) -> DataFrame:
    """One row: the estimated count of one value."""
    return filters.estimate(spark.createDataFrame([(value,)], ["key"]), cells, params).select("key", "est")


def over_items(items: DataFrame, cells: DataFrame, params: FilterParams, key: str = "key") -> DataFrame:
    """Aggregates of the items' estimated frequencies, and for numeric items of the values weighed by them."""
    seen = filters.estimate(items, cells, params, key)
    total, value = F.sum("est"), F.sum(F.col(key).cast("double") * F.col("est"))
    return seen.agg(
        F.count_if(F.col("est") > 0).alias("n_items"), total.alias("sum_est"), F.round(F.avg("est"), 6).alias("avg_est"),
        F.max("est").alias("max_est"), F.min("est").alias("min_est"), F.round(value / total, 6).alias("avg_value"),
    )


def iceberg(df: DataFrame, cells: DataFrame, params: FilterParams, threshold: int, key: str = "key", verify: bool = False) -> DataFrame:
    """Keys that occur at least `threshold` times: no count below is missed; verify recounts the candidates exactly."""
    keys = df.where(F.col(key).isNotNull()).select(F.col(key).alias("key")).distinct()
    found = filters.at_least(keys, cells, params, threshold).select("key", F.col("est").alias("cnt"))
    if not verify:
        return found
    exact = df.join(found.select(F.col("key").alias("_k")), F.col(key) == F.col("_k"), "left_semi")
    return filters.key_counts(exact, key).where(F.col("f") >= threshold).select("key", F.col("f").alias("cnt"))


def iceberg_rescan(df: DataFrame, threshold: int, buckets: int, key: str = "key", bucket: Column | None = None) -> DataFrame:
    """Baseline with a threshold fixed beforehand: coarse counts of hashed buckets, then a recount of the keys in heavy
    ones. Another threshold needs another scan."""
    b = F.pmod(F.xxhash64(key), F.lit(buckets)) if bucket is None else bucket
    heavy = df.groupBy(b.alias("_b")).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= threshold)
    return filters.key_counts(df.withColumn("_own", b).join(heavy, F.col("_own") == F.col("_b"), "left_semi"), key).where(
        F.col("f") >= threshold
    ).select("key", F.col("f").alias("cnt"))


def alerts(
    events: DataFrame, rules: DataFrame, params: FilterParams, key: str = "user_id", ts: str = "ts", ident: str = "event_id", base: DataFrame | None = None
) -> DataFrame:
    """Events at whose insertion the estimate of the key reaches the threshold in force: running counters per position,
    and the newest rule not later than the event. rules: ts_from, threshold; a few rows. base: the counters (pos, cnt) that
    earlier events have left, if these are not all."""
    e = events.where(F.col(key).isNotNull()).withColumn("_at", F.unix_micros(F.col(ts).cast("timestamp")))
    bucket = ordered.order_buckets(e, F.col("_at"))
    cells = e.select(ident, ts, key, "_at", F.lit(1).alias("w"), F.explode(params.positions(F.col(key))).alias("pos"))
    cells = ordered.running_sum(cells, "pos", "_at", bucket, "w", "c")
    if base is not None:
        cells = cells.join(base.select(F.col("pos").alias("_p"), F.col("cnt").alias("_before")), F.col("pos") == F.col("_p"), "left")
        cells = cells.withColumn("c", F.col("c") + F.coalesce("_before", F.lit(0)))
    seen = cells.groupBy(ident, ts, key).agg(F.min("c").alias("est"))
    ruled = seen.join(F.broadcast(rules), F.col("ts_from") <= F.col(ts)).groupBy(ident, ts, key, "est").agg(F.max_by("threshold", "ts_from").alias("threshold"))
    return ruled.where(F.col("est") >= F.col("threshold"))


# Filter joins ---------------------------------------------------------------------------------------------------------


def bloom_join(r: DataFrame, s: DataFrame, on_r: str, on_s: str, params: FilterParams) -> DataFrame:
    """Classic: the Bloom filter of r thins out s before the join; exact result."""
    thin = filters.maybe(s, filters.bloom(r, params, on_r), params, on_s).where("maybe").drop("maybe")
    return r.join(thin, F.col(on_r) == F.col(on_s))


def join_counts(
    r: DataFrame, s: DataFrame, on_r: str, on_s: str, params: FilterParams, threshold: int | None = None, op: str = ">=", verify: bool = False,
    validate: tuple[FilterParams, str] | None = None,
) -> DataFrame:
    """r.key and its number of joined rows by the product filter, for all keys found in it or, with a threshold, for
    those that reach it. The rows of s never move. verify recounts the survivors exactly (for '=' it cannot bring back
    what the estimate missed). r's keys are reported once each: exactly or, with the parameters of a validating filter
    and the column that orders r's rows, as such a filter lets them through."""
    both = filters.product(filters.build(r, params, on_r), filters.build(s, params, on_s))
    keys = r.where(F.col(on_r).isNotNull()).select(F.col(on_r).alias("key")).distinct() if validate is None else first_reports(r, validate[0], on_r, validate[1])
    found = filters.at_least(keys, both, params, threshold or 1, op).select("key", F.col("est").alias("cnt"))
    if not verify:
        return found
    cr = filters.key_counts(r, on_r).select("key", F.col("f").alias("fr"))
    kept = s.join(found.select("key"), F.col(on_s) == F.col("key"), "left_semi")
    exact = filters.key_counts(kept, on_s).join(cr, "key").select("key", (F.col("f") * F.col("fr")).alias("cnt"))
    test = {">=": F.col("cnt") >= (threshold or 1), ">": F.col("cnt") > (threshold or 1), "=": F.col("cnt") == (threshold or 1)}[op]
    return exact.where(test)


def first_reports(df: DataFrame, params: FilterParams, key: str, seq: str) -> DataFrame:
    """Keys as a validating filter lets them through once: a key is reported at its first row unless earlier first rows
    have set all its positions, in which case it is lost. Per position the first event that sets it is enough."""
    first = df.groupBy(F.col(key).alias("key")).agg(F.min(seq).alias("seq"))
    cells = first.select("key", "seq", F.explode(params.positions(F.col("key"))).alias("pos"))
    opened = cells.groupBy("pos").agg(F.min("seq").alias("open"))
    return cells.join(opened, "pos").groupBy("key", "seq").agg(F.max("open").alias("last")).where("last >= seq").select("key")


def classic_counts(r: DataFrame, s: DataFrame, on_r: str, on_s: str, params: FilterParams) -> DataFrame:
    """Baseline: the number of joined rows of each of r's keys by plain Bloom filters sent both ways. s is thinned out by r's
    filter, r by that of the thinned s, and what is left of both is joined and counted; exact."""
    thin_s = filters.maybe(s, filters.bloom(r, params, on_r), params, on_s).where("maybe")
    thin_r = filters.maybe(r, filters.bloom(thin_s, params, on_s), params, on_r).where("maybe")
    counts_s = filters.key_counts(thin_s, on_s).select(F.col("key").alias("_k"), F.col("f").alias("_f"))
    return filters.key_counts(thin_r, on_r).join(counts_s, F.col("key") == F.col("_k")).select("key", (F.col("f") * F.col("_f")).alias("cnt"))


#: Bytes of values of fixed width; texts are measured.
WIDTHS = {"tinyint": 1, "smallint": 2, "int": 4, "bigint": 8, "float": 4, "double": 8, "date": 4, "timestamp": 8, "timestamp_ntz": 8, "boolean": 1}


def bytes_of(df: DataFrame) -> Column:
    """Bytes of a row: the widths of its columns, texts by their bytes."""
    parts = [F.lit(WIDTHS[t]) if t in WIDTHS else F.coalesce(F.octet_length(c), F.lit(0)) for c, t in df.dtypes]
    return reduce(lambda a, b: a + b, parts).cast("long")


def traffic(r: DataFrame, s: DataFrame, on_r: str, on_s: str, params: FilterParams, threshold: int) -> DataFrame:
    """What each scheme sends between the sites of r (where the answer is wanted) and s, measured on the tables: plain filters
    as bits, counters as Elias codes, rows by their bytes, a key and a count as 8 bytes each.

    Schemes: all rows; the classic join; the classic scheme of the count query, with filters and keys both ways; the
    product filter, reported where r is, or where s is, to which the answer is sent back; and the product filter with a
    threshold whose survivors are recounted. Columns scheme, rounds, synopsis_bytes, row_bytes."""
    m = params.m * params.blocks
    bits = F.lit(-(-m // 8))
    thin = filters.maybe(s, filters.bloom(r, params, on_r), params, on_s).where("maybe").drop("maybe")
    cells = filters.build(s, params, on_s)
    found = join_counts(r, s, on_r, on_s, params)
    thin_r = filters.maybe(r, filters.bloom(thin, params, on_s), params, on_r).where("maybe")
    one = [
        s.agg(F.sum(bytes_of(s)).alias("all_rows")),
        thin.agg(F.sum(bytes_of(thin)).alias("thin_rows")),
        thin_r.agg(F.count_distinct(on_r).alias("thin_keys")),
        cells.agg(F.ceil((F.sum(codes.elias_length(F.col("cnt") + 1)) + m - F.count(F.lit(1))) / 8).alias("counters")),
        found.agg(F.count(F.lit(1)).alias("answers"), F.count_if(F.col("cnt") >= threshold).alias("candidates")),
    ]
    every = reduce(DataFrame.crossJoin, one)  # one row each
    c = F.col
    lines = [
        ("ship_rows", 1, F.lit(0), c("all_rows")), ("classic_join", 2, bits, c("thin_rows")), ("classic_counts", 4, 2 * bits, c("thin_keys") * (8 + 16)),
        ("filter_counts", 1, c("counters"), F.lit(0)), ("filter_counts_other_site", 2, c("counters"), c("answers") * 16),
        ("filter_having_verified", 3, c("counters"), c("candidates") * (8 + 16)),
    ]
    row = lambda n, k, a, b: F.struct(F.lit(n).alias("scheme"), F.lit(k).alias("rounds"), a.cast("long").alias("synopsis_bytes"), b.cast("long").alias("row_bytes"))
    return every.select(F.explode(F.array(*[row(*x) for x in lines])).alias("x")).select("x.*")


def having_measures(r: DataFrame, s: DataFrame, on_r: str, on_s: str, params: FilterParams, thresholds: tuple[int, ...]) -> DataFrame:
    """By threshold, for >= and =: candidates of the product filter, true rows, rows of both, precision, recall, and the bytes
    of the answer and of recounting the candidates."""
    found = join_counts(r, s, on_r, on_s, params).select(F.col("key").alias("_k"), F.col("cnt").alias("est"))
    exact = filters.key_counts(s.join(r.select(on_r).distinct(), F.col(on_s) == F.col(on_r), "left_semi"), on_s)
    both = exact.join(found, F.col("key") == F.col("_k"), "full").select(F.coalesce("f", F.lit(0)).alias("f"), F.coalesce("est", F.lit(0)).alias("est"))
    t = F.col("threshold")
    both = both.select("f", "est", F.explode(F.array(*[F.lit(x) for x in thresholds])).alias("threshold"))
    out = []
    for op, a, b in ((">=", F.col("est") >= t, F.col("f") >= t), ("=", F.col("est") == t, F.col("f") == t)):
        out.append(both.groupBy("threshold").agg(F.count_if(a).alias("candidates"), F.count_if(b).alias("true_rows"), F.count_if(a & b).alias("hits")).withColumn("op", F.lit(op)))
    seen = out[0].unionByName(out[1])
    share = lambda x, y: F.round(F.col(x) / F.nullif(F.col(y), F.lit(0)), 6)
    return seen.select(
        "op", "threshold", "candidates", "true_rows", "hits", share("hits", "candidates").alias("precision"), share("hits", "true_rows").alias("recall"),
        (F.col("candidates") * 16).alias("answer_bytes"), (F.col("candidates") * 24).alias("recount_bytes"),
    )


def frequency(probe: DataFrame, df: DataFrame, params: FilterParams, index: str = "filter", key: str = "key") -> DataFrame:
    """Adds f, the key's number of rows in df, by a filter or, as the baseline, by exact counts: what a join that looks up
    frequencies needs of an index."""
    if index == "filter":
        return filters.estimate(probe, filters.build(df, params, key), params, key).withColumnRenamed("est", "f").drop("n_min")
    exact = filters.key_counts(df, key).select(F.col("key").alias("_k"), F.col("f").alias("_f"))
    return probe.join(exact, F.col(key) == F.col("_k"), "left").withColumn("f", F.coalesce("_f", F.lit(0))).drop("_k", "_f")


def bifocal(r: DataFrame, s: DataFrame, rate: float, dense_at: int, params: FilterParams, sampled_r: Column, sampled_s: Column, index: str = "filter", key: str = "key") -> DataFrame:
    """Join size from samples at `rate`: dense values from both samples' counts; sampled rows with a sparse value look up
    the other side in the index, which is a filter or, as the baseline, exact. The three terms are disjoint.
    sampled_r, sampled_s: whether a row is in the sample. One row: dense_dense, sparse_any, dense_sparse, estimate."""
    cr = r.where(sampled_r).groupBy(key).agg(F.count(F.lit(1)).alias("a"))
    cs = s.where(sampled_s).groupBy(F.col(key).alias("_k")).agg(F.count(F.lit(1)).alias("b"))
    both = cr.join(cs, F.col(key) == F.col("_k"), "full").select(
        F.coalesce(key, "_k").alias("key"), F.coalesce("a", F.lit(0)).alias("a"), F.coalesce("b", F.lit(0)).alias("b")
    )
    seen = frequency(both, s, params, index, key).withColumnRenamed("f", "fs")
    seen = frequency(seen, r, params, index, key).withColumnRenamed("f", "fr")
    dr, ds = F.col("a") >= dense_at, F.col("b") >= dense_at
    terms = [
        F.sum(F.when(dr & ds, F.col("a") * F.col("b")).otherwise(0)) / (rate * rate),
        F.sum(F.when(~dr, F.col("a") * F.col("fs")).otherwise(0)) / rate,
        F.sum(F.when(dr & ~ds, F.col("b") * F.col("fr")).otherwise(0)) / rate,
    ]
    names = ["dense_dense", "sparse_any", "dense_sparse"]
    out = seen.agg(*[F.round(t, 3).alias(n) for t, n in zip(terms, names)])
    return out.withColumn("estimate", F.round(F.col("dense_dense") + F.col("sparse_any") + F.col("dense_sparse"), 3))


def profile(keys: DataFrame, cells: DataFrame, params: FilterParams, key: str = "key") -> DataFrame:
    """How many keys lie in each doubling of the estimated frequency: bin b holds 2^b to 2^(b+1) - 1."""
    seen = filters.estimate(keys, cells, params, key).where("est > 0")
    return seen.groupBy((F.length(F.bin("est")) - 1).alias("bin")).agg(F.count(F.lit(1)).alias("n_keys"), F.sum("est").alias("sum_est"))


def bucket_histogram(df: DataFrame, width: int, key: str = "key") -> DataFrame:
    """Baseline: an equi-width histogram, each key taken to have its bucket's average. key, f, est."""
    counts = filters.key_counts(df, key).withColumn("_b", F.floor(F.col("key") / width))
    mean = counts.groupBy(F.col("_b").alias("_k")).agg(F.avg("f").alias("est"))
    return counts.join(mean, F.col("_b") == F.col("_k")).select("key", "f", "est")


def range_nodes(df: DataFrame, levels: int, key: str = "key") -> DataFrame:
    """The dyadic nodes of all levels of an integer key with their rows: key, f. The key of a node of level l is
    l * 2^40 + (key >> l). Rows are summed per key before the levels."""
    level = filters.key_counts(df, key).select(F.explode(F.sequence(F.lit(0), F.lit(levels - 1))).alias("_l"), F.col("key").alias("_v"), "f")
    return filters.key_counts(level.select((F.col("_l").cast("long") * (1 << 40) + F.expr("shiftright(_v, _l)")).alias("key"), "f"), weight="f")


def range_filters(df: DataFrame, params: FilterParams, levels: int, key: str = "key") -> DataFrame:
    """One filter for all dyadic levels of an integer key, whose range_nodes are its keys."""
    return filters.build(range_nodes(df, levels, key), params, weight="f")


def range_count(spark, cells: DataFrame, params: FilterParams, low: int, high: int, levels: int) -> DataFrame:
    """Estimated rows with low <= key <= high from at most two nodes a level. One row: est."""
    nodes, lo, hi = [], low, high + 1
    for level in range(levels):
        if lo >= hi:
            break
        last = level == levels - 1
        while lo < hi and (lo & 1 or last):
            nodes.append((level << 40) + lo)
            lo += 1
        while lo < hi and (hi & 1 or last):
            hi -= 1
            nodes.append((level << 40) + hi)
        lo, hi = lo >> 1, hi >> 1
    seen = filters.estimate(spark.createDataFrame([(n,) for n in nodes], "key long"), cells, params)
    return seen.agg(F.sum("est").alias("est"))
