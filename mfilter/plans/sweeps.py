"""Experiments over many configurations in one plan: the configuration and the seed of a run are columns.

A configuration names its keys (`DATA`), load, hash functions and the share or extra memory of the secondary. Every
configuration is run with five seeds, of which the measures are the means. A run cuts its counters into blocks of
about 1000 keys each, the same for all methods, so that minimal increase, which is sequential, is walked block by block.
"""

from __future__ import annotations

import hashlib
import math
import zlib
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources import tables
from . import measures, sql
from .walks import CHUNK as FED
from .walks import Walk

MOST_K = 10
SEEDS = (11, 23, 37, 53, 71)
BLOCK_KEYS = 1000
#: Keys and counters that a task handles at once.
CHUNK, TILE = 1 << 16, 1 << 24
#: Keys of a run without blocks that one task takes, at about 60 bytes each beside a tile of counters.
TASK_KEYS = 1 << 23
N = 1000
#: Events of a packed piece of a stream, and those of one kind in a row from which on a block is walked by chunks.
PIECE, LONG = 1 << 16, 64


def alphas(seed: int) -> list[float]:
    """Multipliers of the hash functions, and last that of the block."""
    return [float(a) for a in np.random.default_rng(seed).random(MOST_K + 1)]


# Keys ---------------------------------------------------------------------------------------------------------------

#: Zipf keys of all lineitem rows by skew, of a part of the rows (the last number: one row in so many), and natural keys.
ZIPF = {f"z{t}": (t, 1) for t in (0.0, 0.4, 0.5, 0.8, 1.2, 1.6, 2.0)} | {f"z0.5/{d}": (0.5, d) for d in (2, 4, 8)}
NATURAL = ("part", "cust", "word")


def _word_number(c: Column) -> Column:
    return F.conv(F.substring(F.md5(c), 1, 8), 16, 10).cast("long")


def counts(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """key (a number), f. word: the 1000 most frequent words by a digest."""
    if name in ZIPF:
        theta, part = ZIPF[name]
        return tables.zipf_lineitem(spark, sf_dir, theta, N, part).groupBy("key").agg(F.count(F.lit(1)).alias("f"))
    if name == "word":
        top = tables.words(tables.table(spark, sf_dir, "documents")).groupBy("key").agg(F.count(F.lit(1)).alias("f"))
        return top.orderBy(F.desc("f"), "key").limit(N).select(_word_number(F.col("key")).alias("key"), "f")
    table, column = {"part": ("lineitem", "l_partkey"), "cust": ("orders", "o_custkey")}[name]
    return tables.table(spark, sf_dir, table).groupBy(F.col(column).alias("key")).agg(F.count(F.lit(1)).alias("f"))


def counts_sql(name: str) -> str:
    if name in ZIPF:
        theta, part = ZIPF[name]
        return f"SELECT {tables.zipf_sql(tables.LINE_U_SQL, theta, N)} AS key, count(*) AS f FROM lineitem WHERE {tables.LINE_PART_SQL} % {part} = 0 GROUP BY 1"
    if name == "word":
        return f"SELECT ('0x' || substr(md5(key), 1, 8))::BIGINT AS key, f FROM (SELECT key, count(*) AS f FROM ({sql.KEYS['word']}) GROUP BY 1 ORDER BY f DESC, key LIMIT {N})"
    return f"SELECT key, count(*) AS f FROM ({sql.KEYS[name]}) GROUP BY 1"


# Positions ------------------------------------------------------------------------------------------------------------


def _fraction(a: Column) -> Column:
    v = F.col("key").cast("double")
    return a * v - F.floor(a * v)


def _block() -> Column:
    return F.floor(F.col("blocks").cast("double") * _fraction(F.col("a0"))).cast("long")


def _slots(alpha: str, m: str) -> Column:
    """Distinct places of the key in its block of ceil(m / blocks) counters."""
    size = F.ceil(F.col(m) / F.col("blocks")).cast("double")
    return F.array_distinct(F.transform(F.slice(F.col(alpha), F.lit(1), F.col("k")), lambda a: F.floor(size * _fraction(a)).cast("long")))


_V = "key::DOUBLE"
_FRACTION = f"({{0}} * {_V} - floor({{0}} * {_V}))"
_BLOCK_SQL = f"floor(blocks::DOUBLE * {_FRACTION.format('a0')})::BIGINT"


def _slots_sql(alpha: str, m: str) -> str:
    return f"list_distinct(list_transform(list_slice({alpha}, 1, k), lambda a: floor(ceil({m} / blocks)::DOUBLE * {_FRACTION.format('a')})::BIGINT))"


# Runs -----------------------------------------------------------------------------------------------------------------

CONFIG = "cfg int, data string, gamma double, k int, share double, extra double"
MEASURES = ("error_ratio", "additive_error", "false_negative_share", "mean_error", "mean_frequency", "p_recurring", "p_error_recurring")
BY = ["cfg", "data", "gamma", "k"]


def _runs(spark: SparkSession, rows: list[tuple], seeds: tuple[int, ...], blocked: bool) -> DataFrame:
    """One row per configuration and seed, with the multipliers of the primary (al) and the secondary (al2)."""
    every = [(*r, s, alphas(s)[:MOST_K], alphas(s + 500)[:MOST_K], alphas(s)[MOST_K], blocked) for r in rows for s in seeds]
    return spark.createDataFrame(every, f"{CONFIG}, seed int, al array<double>, al2 array<double>, a0 double, blocked boolean")


def _keyed(spark: SparkSession, sf_dir: str, rows: list[tuple], seeds: tuple[int, ...], blocked: bool) -> DataFrame:
    """The keys of every run with its sizes: m, or m1 and m2 for the two parts of the recurring minimum."""
    names = sorted({r[1] for r in rows})
    keys = reduce(DataFrame.unionByName, [counts(spark, sf_dir, n).select(F.lit(n).alias("_data"), "key", "f") for n in names])
    size = keys.groupBy(F.col("_data").alias("_d")).agg(F.count(F.lit(1)).alias("nd"))
    runs = _runs(spark, rows, seeds, blocked).join(F.broadcast(size), F.col("data") == F.col("_d")).drop("_d")
    runs = runs.withColumn("m", F.ceil(F.col("nd") * F.col("k") / F.col("gamma")))
    split = F.col("extra") == 0
    runs = runs.withColumn("blocks", F.when(F.col("blocked"), F.greatest(F.lit(1), F.floor(F.col("nd") / BLOCK_KEYS))).otherwise(1).cast("long"))
    runs = runs.withColumn("m1", F.when(split, F.ceil(F.col("m") * (1 - F.col("share")))).otherwise(F.col("m")))
    runs = runs.withColumn("m2", F.when(split, F.ceil(F.col("m") * F.col("share"))).otherwise(F.ceil(F.col("m") * F.col("extra")))).drop("nd", "blocked")
    return keys.join(F.broadcast(runs), F.col("data") == F.col("_data")).drop("_data")


def _minimum(rows: DataFrame, alpha: str, m: str, weight: str = "f") -> DataFrame:
    """rows with est, the least of the counters to which the rows with a weight add it, and n_min, how many hold it."""
    keep = [c for c in rows.columns if c not in ("est", "n_min")]
    pos = rows.select(*keep, _block().alias("_b"), F.explode(_slots(alpha, m)).alias("_p"))
    cells = pos.where(F.col(weight).isNotNull()).groupBy(*[F.col(c).alias(f"_{c}") for c in ("cfg", "seed")], F.col("_b").alias("_b2"), F.col("_p").alias("_p2")).agg(F.sum(weight).alias("_cnt"))
    same = (F.col("cfg") == F.col("_cfg")) & (F.col("seed") == F.col("_seed")) & (F.col("_b") == F.col("_b2")) & (F.col("_p") == F.col("_p2"))
    cnt = F.coalesce("_cnt", F.lit(0))
    got = pos.join(cells, same, "left").groupBy("cfg", "seed", "key").agg(
        F.min(cnt).alias("est"), F.collect_list(cnt).alias("_l"), *[F.first(c).alias(c) for c in keep if c not in ("cfg", "seed", "key")]
    )
    return got.withColumn("n_min", F.size(F.filter("_l", lambda c: c == F.col("est")))).drop("_l")


def _increase(rows: DataFrame) -> DataFrame:
    """rows with est by minimal increase, one insertion per key with its whole count, in an order that a digest of the seed
    and the key gives; a block of a run is walked alone."""
    order = F.md5(F.concat_ws(":", "seed", "key"))
    events = rows.select(*BY, "seed", "key", "f", _block().alias("block"), order.alias("at"), _slots("al", "m").alias("slots"), F.ceil(F.col("m") / F.col("blocks")).alias("size"))

    def walk(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("at", kind="stable")
        cells = np.zeros(int(pdf["size"].iloc[0]), np.int64)
        for slots, f in zip(pdf.slots, pdf.f):
            cells[slots] = np.maximum(cells[slots], cells[slots].min() + f)
        pdf["est"] = [int(cells[slots].min()) for slots in pdf.slots]
        return pdf[[*BY, "seed", "key", "f", "est"]]

    return events.groupBy("cfg", "seed", "block").applyInPandas(walk, "cfg int, data string, gamma double, k int, seed int, key long, f long, est long")


def mean_of_runs(seen: DataFrame, by: list[str]) -> DataFrame:
    """seen: the measures of every run. Their means over the runs that have them, summed as decimals, which keeps the sum free
    of the order; runs: their number, n: the keys of a run."""
    mean = lambda c: F.round(F.sum(F.col(c).cast("decimal(24,6)")).cast("double") / F.count(c), 6)
    return seen.groupBy(*by, "method").agg(F.count(F.lit(1)).alias("runs"), F.max("n").alias("n"), *[mean(c).alias(c) for c in MEASURES])


def mean_of_runs_sql(seen: str, by: str) -> str:
    mean = lambda c: f"round(sum({c}::DECIMAL(24, 6))::DOUBLE / nullif(count({c}), 0), 6) AS {c}"
    return f"SELECT {by}, method, count(*) AS runs, max(n) AS n, {', '.join(mean(c) for c in MEASURES)} FROM ({seen}) GROUP BY {by}, method"


def run_joined(spark: SparkSession, sf_dir: str, rows: list[tuple], methods: tuple[str, ...] = ("ms", "mi", "rm"), seeds: tuple[int, ...] = SEEDS, blocked: bool = True) -> DataFrame:
    """run() with the counters as a frame that the keys are joined with: a run of any size, at one shuffle of all positions of
    all configurations for each filter's counters, and two more to read them."""
    base, by = _keyed(spark, sf_dir, rows, seeds, blocked), (*BY, "seed")
    none = [F.lit(None).cast("double").alias(c) for c in ("p_recurring", "p_error_recurring")]
    out = []
    if "ms" in methods:
        ms = _minimum(base.select(*BY, "seed", "key", "f", "al", "a0", "blocks", "m"), "al", "m")
        out.append(measures.accuracy(ms, by).select("*", F.lit("ms").alias("method"), *none))
    if "mi" in methods:
        out.append(measures.accuracy(_increase(base), by).select("*", F.lit("mi").alias("method"), *none))
    if "rm" in methods:
        one = _minimum(base.select(*BY, "seed", "key", "f", "al", "al2", "a0", "blocks", "m1", "m2"), "al", "m1")
        one = one.withColumnRenamed("est", "e1").withColumnRenamed("n_min", "n1")
        two = _minimum(one.withColumn("fs", F.when(F.col("n1") == 1, F.col("f"))), "al2", "m2", "fs").withColumnRenamed("est", "e2")
        rm = two.withColumn("est", F.when((F.col("n1") == 1) & (F.col("e2") > 0), F.col("e2")).otherwise(F.col("e1")))
        parts = rm.groupBy(F.col("cfg").alias("_g"), F.col("seed").alias("_s")).agg(
            F.round(F.avg((F.col("n1") > 1).cast("int")), 6).alias("p_recurring"),
            F.round(F.avg(F.when(F.col("n1") > 1, (F.col("e1") != F.col("f")).cast("int"))), 6).alias("p_error_recurring"),
        )
        seen = measures.accuracy(rm, by).withColumn("method", F.lit("rm"))
        out.append(seen.join(parts, (F.col("cfg") == F.col("_g")) & (F.col("seed") == F.col("_s"))).drop("_g", "_s"))
    return mean_of_runs(reduce(DataFrame.unionByName, out), BY)


def _places(v: np.ndarray, a: list[float], size: int) -> tuple[np.ndarray, np.ndarray]:
    """Places of the keys in a block of size counters, in order, and which of a key's places are not repeats."""
    x = v[:, None] * np.array(a)
    slots = np.sort(np.floor(float(size) * (x - np.floor(x))).astype(np.int64), axis=1)
    fresh = np.ones(slots.shape, bool)
    fresh[:, 1:] = slots[:, 1:] != slots[:, :-1]
    return slots, fresh


def _held(v: np.ndarray, a: list[float], size: int, added: np.ndarray, weight: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """est and n_min of the keys v in a block of size counters that holds the keys `added` with their weights."""
    est, n_min = np.full(len(v), np.iinfo(np.int64).max), np.zeros(len(v), np.int64)
    for low in range(0, size + 1, TILE):  # a fraction just below 1 may round up to place `size`
        width = min(TILE, size + 1 - low)
        cells = np.zeros(width, np.int64)
        for at in range(0, len(added), CHUNK):
            slots, fresh = _places(added[at : at + CHUNK], a, size)
            here = fresh & (slots >= low) & (slots < low + width)
            np.add.at(cells, slots[here] - low, np.broadcast_to(weight[at : at + CHUNK, None], slots.shape)[here])
        for at in range(0, len(v), CHUNK):
            slots, fresh = _places(v[at : at + CHUNK], a, size)
            here = fresh & (slots >= low) & (slots < low + width)
            held = np.where(here, cells[np.clip(slots - low, 0, width - 1)], np.iinfo(np.int64).max)
            least = held.min(axis=1)
            times = (here & (held == least[:, None])).sum(axis=1)
            e, n = est[at : at + CHUNK], n_min[at : at + CHUNK]
            n[:] = np.where(least < e, times, np.where(least == e, n + times, n))
            np.minimum(e, least, out=e)
    return est, n_min


def _raised(v: np.ndarray, f: np.ndarray, seed: int, alpha: list[float], shapes: list[tuple[int, int]]) -> np.ndarray:
    """est by minimal increase in blocks of the given sizes and hash functions, a column each: their walks have the same keys
    in the same order, by a digest of the seed and the key, and are done side by side."""
    order = np.argsort([hashlib.md5(f"{seed}:{x}".encode()).digest() for x in v.tolist()])
    most, first = max(k for _, k in shapes), np.cumsum([0] + [size + 1 for size, _ in shapes])
    cells, est = np.zeros(int(first[-1]), np.int64), np.zeros((len(v), len(shapes)), np.int64)

    def places(some: np.ndarray) -> np.ndarray:
        slots = [_places(some, alpha[:k], size)[0] for size, k in shapes]
        return np.stack([np.pad(x, ((0, 0), (0, most - x.shape[1])), "edge") + at for x, at in zip(slots, first)], axis=1)

    for at in range(0, len(v), CHUNK):
        part = order[at : at + CHUNK]
        for p, w in zip(places(v[part].astype(float)), f[part].tolist()):
            held = cells[p]
            cells[p] = np.maximum(held, held.min(axis=1, keepdims=True) + w)
    for at in range(0, len(v), CHUNK):
        est[at : at + CHUNK] = cells[places(v[at : at + CHUNK].astype(float))].min(axis=2)
    return est


def _block_measures(rows: list[tuple], methods: tuple[str, ...], nd: int, blocks: int, seed: int, key: np.ndarray, f: np.ndarray) -> list[tuple]:
    """SUMS of a block of all runs of one seed and one multiset of keys, by configuration and method."""
    v, al, al2, out = key.astype(float), alphas(seed)[:MOST_K], alphas(seed + 500)[:MOST_K], []
    sizes = {}
    for cfg, _, gamma, k, share, extra in rows:
        m = math.ceil(nd * k / gamma)
        both = (m, math.ceil(m * extra)) if extra else (math.ceil(m * (1 - share)), math.ceil(m * share))
        sizes[cfg] = tuple(math.ceil(x / blocks) for x in (m, *both))
    raised = _raised(key, f, seed, al, [(sizes[r[0]][0], r[3]) for r in rows]) if "mi" in methods else None
    done = {}

    def primary(size: int, k: int):
        if (size, k) not in done:
            done.clear()  # only the last one is held
            done[size, k] = _held(v, al[:k], size, v, f)
        return done[size, k]

    def add(row: tuple, method: str, est: np.ndarray, recurring: tuple = (None, None)) -> None:
        cfg, data, gamma, k, *_ = row
        e, wrong = est - f, est != f
        x = e.astype(float)
        out.append((cfg, data, gamma, k, seed, method, len(f), int(wrong.sum()), float((x * x).sum()), int((e < 0).sum()), int(e.sum()), int(f.sum()), *recurring))

    for i, row in enumerate(rows):
        cfg, k = row[0], row[3]
        m, m1, m2 = sizes[cfg]
        if "ms" in methods:
            add(row, "ms", primary(m, k)[0])
        if "mi" in methods:
            add(row, "mi", raised[:, i])
        if "rm" in methods:
            e1, n1 = primary(m1, k)
            alone = n1 == 1
            e2, _ = _held(v, al2[:k], m2, v[alone], f[alone])
            recurs = n1 > 1
            add(row, "rm", np.where(alone & (e2 > 0), e2, e1), (int(recurs.sum()), int((recurs & (e1 != f)).sum())))
    return out


SUMS = "cfg int, data string, gamma double, k int, seed int, method string, n long, wrong long, squares double, low long, errors long, total long, recurring long, recurring_wrong long"


def _seen(keys: DataFrame, sizes: dict[str, int], rows: list[tuple], methods: tuple[str, ...], seeds: tuple[int, ...], blocked: bool) -> DataFrame:
    """The measures of every run. A key goes to its block once a seed; the block's counters of all configurations are made
    there, so that no position is shuffled."""
    blocks = {n: max(1, size // BLOCK_KEYS) if blocked else 1 for n, size in sizes.items()}
    of = {n: [r for r in rows if r[1] == n] for n in sizes}
    seeded = F.explode(F.array(*[F.struct(F.lit(s).alias("seed"), F.lit(alphas(s)[MOST_K]).alias("a0")) for s in seeds])).alias("_r")
    number = F.create_map(*[F.lit(x) for n, b in blocks.items() for x in (n, b)])
    runs = keys.select("data", "key", "f", number[F.col("data")].alias("blocks"), seeded).select("data", "_r.seed", "key", "f", "blocks", "_r.a0")
    runs = runs.select("data", "seed", _block().alias("block"), "key", "f")

    def measure(group: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        data, seed, _ = group
        got = _block_measures(of[data], methods, sizes[data], blocks[data], int(seed), pdf["key"].to_numpy(np.int64), pdf["f"].to_numpy(np.int64))
        return pd.DataFrame(got, columns=[c.split()[0] for c in SUMS.split(", ")]).astype({"recurring": "Int64", "recurring_wrong": "Int64"})

    parts = runs.groupBy("data", "seed", "block").applyInPandas(measure, SUMS)
    sums = [F.sum(c).alias(c) for c in ("n", "wrong", "squares", "low", "errors", "total", "recurring", "recurring_wrong")]
    share = lambda x, y: F.round(F.col(x).cast("double") / F.nullif(F.col(y), F.lit(0)), 6)
    return parts.groupBy(*BY, "seed", "method").agg(*sums).select(
        *BY, "seed", "method", "n", share("wrong", "n").alias("error_ratio"), F.round(F.sqrt(F.col("squares") / F.col("n")), 6).alias("additive_error"),
        share("low", "wrong").alias("false_negative_share"), share("errors", "wrong").alias("mean_error"), share("total", "n").alias("mean_frequency"),
        share("recurring", "n").alias("p_recurring"), share("recurring_wrong", "recurring").alias("p_error_recurring"),
    )


def run(spark: SparkSession, sf_dir: str, rows: list[tuple], methods: tuple[str, ...] = ("ms", "mi", "rm"), seeds: tuple[int, ...] = SEEDS, blocked: bool = True, task_keys: int = TASK_KEYS) -> DataFrame:
    """Accuracy of minimum selection (ms) and minimal increase (mi) on m = nd * k / gamma counters, and of the two-pass
    recurring minimum (rm): with extra = 0 it splits the same m, the secondary taking `share` of it, else the secondary is
    extra * m on top. Means over the seeds; columns BY, method, runs, n and MEASURES. A run that is not blocked and has more
    than task_keys keys is joined."""
    names = sorted({r[1] for r in rows})
    keys = tables.written(reduce(DataFrame.unionByName, [counts(spark, sf_dir, n).select(F.lit(n).alias("data"), "key", F.col("f").cast("long").alias("f")) for n in names]))
    sizes = {r["data"]: r["count"] for r in keys.groupBy("data").count().collect()}
    large = {n for n, size in sizes.items() if not blocked and size > task_keys}
    out = [run_joined(spark, sf_dir, [r for r in rows if r[1] in large], methods, seeds, blocked)] if large else []
    if rest := {n: size for n, size in sizes.items() if n not in large}:
        own = keys.where(F.col("key").isNotNull() & F.col("data").isin(*rest))
        out.append(mean_of_runs(_seen(own, rest, [r for r in rows if r[1] in rest], methods, seeds, blocked), BY))
    return reduce(DataFrame.unionByName, out)


def run_sql(rows: list[tuple], methods: tuple[str, ...] = ("ms", "mi", "rm"), seeds: tuple[int, ...] = SEEDS, blocked: bool = True) -> str:
    names = sorted({r[1] for r in rows})
    values = ", ".join(f"({c}, '{d}', {g!r}::DOUBLE, {k}, {s!r}::DOUBLE, {x!r}::DOUBLE)" for c, d, g, k, s, x in rows)
    listed = lambda seed: "[" + ", ".join(f"{a!r}::DOUBLE" for a in alphas(seed)[:MOST_K]) + "]"
    seeded = ", ".join(f"({s}, {listed(s)}, {listed(s + 500)}, {alphas(s)[MOST_K]!r}::DOUBLE)" for s in seeds)
    blocks = f"greatest(1, nd // {BLOCK_KEYS})" if blocked else "1"

    def minimum(src: str, alpha: str, m: str, keep: str, weight: str = "f") -> str:
        pos = f"(SELECT *, {_BLOCK_SQL} AS b, unnest({_slots_sql(alpha, m)}) AS pos FROM {src})"
        cells = f"(SELECT cfg, seed, b, pos, sum({weight}) AS cnt FROM {pos} WHERE {weight} IS NOT NULL GROUP BY 1, 2, 3, 4)"
        return f"""SELECT cfg, seed, key, {', '.join(f'any_value({c}) AS {c}' for c in keep.split(', '))}, min(c)::BIGINT AS est, count(*) FILTER (c = low) AS n_min FROM (
          SELECT *, min(c) OVER (PARTITION BY cfg, seed, key) AS low FROM (SELECT p.*, coalesce(q.cnt, 0) AS c FROM {pos} p LEFT JOIN {cells} q USING (cfg, seed, b, pos)))
          GROUP BY cfg, seed, key"""

    parts = [
        f"WITH z AS ({' UNION ALL '.join(f'SELECT {chr(39)}{n}{chr(39)} AS data, key, f FROM ({counts_sql(n)})' for n in names)})",
        "zn AS (SELECT data, count(*) AS nd FROM z GROUP BY 1)",
        f"g(cfg, data, gamma, k, share, extra) AS (VALUES {values}), sd(seed, al, al2, a0) AS (VALUES {seeded})",
        f"b0 AS (SELECT z.key, z.f, g.*, sd.*, {blocks} AS blocks, ceil(nd * k / gamma) AS m FROM z JOIN g USING (data) JOIN zn USING (data), sd)",
        "b AS (SELECT *, CASE WHEN extra = 0 THEN ceil(m * (1 - share)) ELSE m END AS m1, CASE WHEN extra = 0 THEN ceil(m * share) ELSE ceil(m * extra) END AS m2 FROM b0)",
    ]
    by, none, out = "cfg, data, gamma, k, seed", "NULL::DOUBLE AS p_recurring, NULL::DOUBLE AS p_error_recurring", []
    if "ms" in methods:
        parts.append(f"ms AS ({minimum('b', 'al', 'm', 'data, gamma, k, f')})")
        out.append(f"SELECT *, 'ms' AS method, {none} FROM ({measures.accuracy_sql('SELECT * FROM ms', by)})")
    if "mi" in methods:
        parts.append(f"e AS (SELECT *, {_BLOCK_SQL} AS b, {_slots_sql('al', 'm')} AS slots, md5(concat_ws(':', seed, key)) AS ord, ceil(m / blocks)::BIGINT AS size FROM b)")
        parts.append("""s AS (SELECT cfg, seed, b, list_reduce(list(list_concat([f], slots) ORDER BY ord), lambda cells, x: list_transform(cells, lambda v, i:
          CASE WHEN list_contains(x[2:], i - 1) THEN greatest(v, x[1] + list_min(list_transform(x[2:], lambda q: cells[q + 1]))) ELSE v END), list_transform(range(any_value(size)), lambda z: 0::BIGINT)) AS cells FROM e GROUP BY 1, 2, 3)""")
        parts.append("mi AS (SELECT e.*, list_min(list_transform(slots, lambda q: cells[q + 1])) AS est FROM e JOIN s USING (cfg, seed, b))")
        out.append(f"SELECT *, 'mi' AS method, {none} FROM ({measures.accuracy_sql('SELECT * FROM mi', by)})")
    if "rm" in methods:
        parts.append(f"one AS ({minimum('b', 'al', 'm1', 'data, gamma, k, f, al2, a0, blocks, m2')})")
        parts.append("mv AS (SELECT cfg, seed, key, data, gamma, k, f, al2, a0, blocks, m2, est AS e1, n_min AS n1, CASE WHEN n_min = 1 THEN f END AS fs FROM one)")
        parts.append(f"two AS ({minimum('mv', 'al2', 'm2', 'data, gamma, k, f, e1, n1', 'fs')})")
        parts.append("rm AS (SELECT cfg, seed, data, gamma, k, key, f, n1, e1, CASE WHEN n1 = 1 AND est > 0 THEN est ELSE e1 END AS est FROM two)")
        parts.append("pr AS (SELECT cfg, seed, round(avg((n1 > 1)::INT), 6) AS p_recurring, round(avg((e1 <> f)::INT) FILTER (n1 > 1), 6) AS p_error_recurring FROM rm GROUP BY 1, 2)")
        out.append(f"SELECT a.*, 'rm' AS method, p_recurring, p_error_recurring FROM ({measures.accuracy_sql('SELECT * FROM rm', by)}) a JOIN pr USING (cfg, seed)")
    return ", ".join(parts) + " " + mean_of_runs_sql(" UNION ALL BY NAME ".join(out), ", ".join(BY))


# Sequential experiments -------------------------------------------------------------------------------------------------


def _two_parts(m: int, k: int, share: float) -> tuple[int, int]:
    second = max(k, round(m * share))
    return max(k, m - second), second


def walk_one_by_one(key: np.ndarray, w: np.ndarray, seed: int, m: int, k: int, share: float) -> dict[str, np.ndarray]:
    """key, f and the estimates of every method after the events of a block, in order."""
    a1, a2 = alphas(seed)[:k], alphas(seed + 500)[:k]
    keys = pd.unique(key)
    spots = lambda a, m: {v: sorted({int(m * (x * v - np.floor(x * v))) for x in a}) for v in keys}
    m1, m2 = _two_parts(m, k, share)
    pm, p1, p2, p3 = spots(a1, m), spots(a1, m1), spots(a2, m2), spots(alphas(seed + 900)[:k], m)
    ms, mi, one, two, kept, marks = [0] * m, [0] * m, [0] * m1, [0] * m2, [0] * m2, [0] * m
    true: dict[int, int] = dict.fromkeys(keys, 0)
    for v, w in zip(key, w):
        true[v] += w
        for i in pm[v]:
            ms[i] += w
        if w > 0:
            low = min(mi[i] for i in pm[v]) + w
            for i in pm[v]:
                mi[i] = max(mi[i], low)
        else:
            for i in pm[v]:
                mi[i] = max(0, mi[i] + w)
        for i in p1[v]:
            one[i] += w
        cells = [one[i] for i in p1[v]]
        low = min(cells)
        alone, marked = cells.count(low) == 1, all(marks[i] for i in p3[v])
        for second, moves in ((two, alone), (kept, alone or marked)):
            if not moves:
                continue
            held = min(second[i] for i in p2[v])
            if w > 0:
                for i in p2[v]:
                    second[i] += w if held else low
            elif held:
                for i in p2[v]:
                    second[i] = max(0, second[i] + w)
        if alone and w > 0:
            for i in p3[v]:
                marks[i] = 1
    rows = []
    for v in keys:
        cells = [one[i] for i in p1[v]]
        low, other = min(cells), min(two[i] for i in p2[v])
        rm = low if cells.count(low) > 1 or not other else other
        marked, own = all(marks[i] for i in p3[v]), min(kept[i] for i in p2[v])
        stays = min(low, own) if marked and own else low
        rows.append((v, true[v], min(ms[i] for i in pm[v]), min(mi[i] for i in pm[v]), rm, stays))
    return dict(zip(("key", "f", "ms", "mi", "rm", "rm_marked"), np.array(rows, np.int64).T))


def _walked(seed: int, m: int, k: int, share: float) -> Walk:
    return Walk(*(alphas(s)[:k] for s in (seed, seed + 500, seed + 900)), m, *_two_parts(m, k, share))


def walk_in_chunks(key: np.ndarray, w: np.ndarray, seed: int, m: int, k: int, share: float) -> dict[str, np.ndarray]:
    """walk_one_by_one() by chunks of insertions and of deletions; w is 1 or -1."""
    one = _walked(seed, m, k, share)
    cuts = [0, *(np.flatnonzero(np.diff(w)) + 1).tolist(), len(w)]
    for a, b in zip(cuts, cuts[1:]):
        one.feed(key[a:b], int(w[a]))
    return {"key": one.keys, "f": one.net, **one.estimates()}


ESTIMATES = "cfg int, seed int, method string, key long, f long, est long"


def _estimates(cfg: int, seed: int, got: dict[str, np.ndarray], methods: tuple[str, ...]) -> pd.DataFrame:
    parts = [pd.DataFrame({"cfg": cfg, "seed": seed, "method": x, "key": got["key"], "f": got["f"], "est": got[x]}) for x in methods]
    return pd.concat(parts, ignore_index=True)


def _walks_of_keys(events: DataFrame, k: int, gamma: float, share: float, seeds: tuple[int, ...], methods: tuple[str, ...]) -> DataFrame:
    """A key goes to its block once a seed, with all its events in one value."""
    size = events.groupBy(F.col("cfg").alias("_g")).agg(F.count_distinct("key").alias("n"))
    size = size.withColumn("blocks", F.greatest(F.lit(1), F.floor(F.col("n") / BLOCK_KEYS)).cast("long")).withColumn("m", F.ceil(F.col("n") * k / gamma / F.col("blocks")))
    at = (F.col("seq") * 2 + (F.col("w") < 0).cast("long")).alias("at")
    keys = events.where(F.col("key").isNotNull()).select("cfg", "key", at).groupBy("cfg", "key").agg(F.collect_list("at").alias("at"))
    seeded = F.explode(F.array(*[F.struct(F.lit(s).alias("seed"), F.lit(alphas(s)[MOST_K]).alias("a0")) for s in seeds])).alias("_r")
    runs = keys.join(F.broadcast(size), F.col("cfg") == F.col("_g")).select("cfg", "key", "at", "blocks", "m", seeded).select("cfg", "key", "at", "blocks", "m", "_r.*")
    runs = runs.withColumn("block", _block()).drop("a0", "blocks")

    def walk(pdf: pd.DataFrame) -> pd.DataFrame:
        cfg, seed, m = int(pdf.cfg.iloc[0]), int(pdf.seed.iloc[0]), int(pdf.m.iloc[0])
        at, key = np.concatenate(pdf["at"].to_list()), np.repeat(pdf.key.to_numpy(np.int64), pdf["at"].map(len))
        order = np.argsort(at)
        key, w = key[order], 1 - 2 * (at[order] & 1)
        long = np.count_nonzero(np.diff(w)) * LONG < len(w)
        return _estimates(cfg, seed, (walk_in_chunks if long else walk_one_by_one)(key, w, seed, m, k, share), methods)

    return runs.groupBy("cfg", "seed", "block").applyInPandas(walk, ESTIMATES)


def packed(draws: DataFrame, streams: dict[int, tuple[Column, Column]], phases: int, deletions: bool) -> DataFrame:
    """The events of streams over the same rows in pieces of neighbours in their order. draws: o, a number evenly spread below
    1 << 40; streams: by configuration the key of a row, below 1 << 16, and the phase after which the key is deleted (if it is
    one of the phases). A row is inserted in the phase o % phases; a phase's deletions follow it, of all rows so far. Only
    the rows of draws are shuffled; a piece has its keys in two planes of bytes. Columns cfg, part, gone, keys."""
    parts = int(draws.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = draws.repartitionById(parts, F.floor(F.col("o") * parts / (1 << 40)).cast("int")).sortWithinPartitions(*draws.columns)
    cfgs = list(streams)
    rows = rows.select("o", *[c.cast("int").alias(f"{x}{cfg}") for cfg, pair in streams.items() for x, c in zip(("key", "at"), pair)])

    def pieces(pdf: pd.DataFrame):
        o = pdf["o"].to_numpy()
        phase = o % phases
        for cfg in cfgs:
            key, at = pdf[f"key{cfg}"].to_numpy(np.uint16), pdf[f"at{cfg}"].to_numpy()
            for i in range(phases):
                for gone, which in ((False, phase == i), *[(True, (at == i) & (phase <= i))] * deletions):
                    if which.any():
                        yield cfg, ((2 * i + gone) << 40) + int(o[0]), gone, zlib.compress(key[which].view(np.uint8).reshape(-1, 2).T.tobytes(), 1)

    def pack(batches):
        held, n = [], 0
        for pdf in batches:
            held, n = [*held, pdf], n + len(pdf)
            if n >= PIECE:
                yield pd.DataFrame(list(pieces(pd.concat(held))), columns=["cfg", "part", "gone", "keys"])
                held, n = [], 0
        if n:
            yield pd.DataFrame(list(pieces(pd.concat(held))), columns=["cfg", "part", "gone", "keys"])

    return rows.mapInPandas(pack, "cfg int, part long, gone boolean, keys binary")


def _unpacked(piece: bytes) -> np.ndarray:
    return np.frombuffer(zlib.decompress(piece), np.uint8).reshape(2, -1).T.copy().view(np.uint16).ravel().astype(np.int64)


def _walks_of_pieces(pieces: DataFrame, k: int, gamma: float, share: float, seeds: tuple[int, ...], methods: tuple[str, ...]) -> DataFrame:
    """A configuration and seed is walked by one task, which reads its pieces in order and holds a chunk of them."""

    def distinct(batches):
        found: dict[int, set] = {}
        for pdf in batches:
            for cfg, piece in zip(pdf["cfg"], pdf["keys"]):
                found.setdefault(cfg, set()).update(np.unique(_unpacked(piece)).tolist())
        yield pd.DataFrame([(c, x) for c, some in found.items() for x in some], columns=["cfg", "key"])

    pieces = tables.written(pieces)
    counts = pieces.where("NOT gone").mapInPandas(distinct, "cfg int, key long").groupBy("cfg").agg(F.count_distinct("key").alias("n"))
    size = {r["cfg"]: math.ceil(r["n"] * k / gamma) for r in counts.collect()}
    runs = [(cfg, s) for cfg in sorted(size) for s in seeds]
    number = F.create_map(*[F.lit(x) for i, cfg in enumerate(sorted(size)) for x in (cfg, i * len(seeds))]) if runs else F.create_map(F.lit(0), F.lit(0))
    run = F.explode(F.transform(F.sequence(F.lit(0), F.lit(len(seeds) - 1)), lambda i: (number[F.col("cfg")] + i).cast("int")))
    rows = pieces.select(run.alias("run"), "part", "gone", "keys").repartitionById(max(1, len(runs)), F.col("run")).sortWithinPartitions("run", "part")

    def walk(batches):
        at, one, held, gone = None, None, [], False

        def feed():
            if held:
                one.feed(np.concatenate(held), -1 if gone else 1)
                held.clear()

        for pdf in batches:
            for r, now, piece in zip(pdf["run"], pdf["gone"], pdf["keys"]):
                if r != at or now != gone or sum(map(len, held)) >= FED:
                    feed()
                if r != at:
                    if one:
                        yield _estimates(*runs[at], {"key": one.keys, "f": one.net, **one.estimates()}, methods)
                    at, one = r, _walked(runs[r][1], size[runs[r][0]], k, share)
                gone = now
                held.append(_unpacked(piece))
        feed()
        if one:
            yield _estimates(*runs[at], {"key": one.keys, "f": one.net, **one.estimates()}, methods)

    return rows.mapInPandas(walk, ESTIMATES)


def ordered_run(events: DataFrame, k: int = 5, gamma: float = 0.7, share: float = 1 / 3, seeds: tuple[int, ...] = SEEDS, methods: tuple[str, ...] = ("ms", "mi", "rm", "rm_marked"), pieces: DataFrame | None = None) -> DataFrame:
    """Experiments with deletions: events has cfg, key, seq, w, which is 1 or -1. Every method has m = n * k / gamma counters in all, n being the
    configuration's keys, cut into blocks of about BLOCK_KEYS keys, and a block of a run is walked alone in the order of
    seq; rm_marked has a marker of m bits on top, by which a key that has moved stays in the secondary. pieces: more configurations, of
    one block each, by packed(). Returns cfg, method, runs and the means over the seeds of the accuracy over the keys ever seen."""
    seen = _walks_of_keys(events, k, gamma, share, seeds, methods)
    if pieces is not None:
        seen = seen.unionByName(_walks_of_pieces(pieces, k, gamma, share, seeds, methods))
    none = [F.lit(None).cast("double").alias(c) for c in ("p_recurring", "p_error_recurring")]
    return mean_of_runs(measures.accuracy(seen, ("cfg", "seed", "method")).select("*", *none), ["cfg"]).drop("p_recurring", "p_error_recurring")
