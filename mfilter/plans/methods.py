"""Queries of the methods, applications, baselines, measures and workloads, each with its SQL where there is one."""

from __future__ import annotations

import functools
from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..codec import packed, string_array
from ..functions import codes
from ..functions.params import FilterParams, bloom_error, load_for_error, optimum_error
from ..operators import apps, filters, ordered
from ..sources import tables
from . import measures, sql, sweeps

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def add(f):
        QUERIES[name] = f
        if oracle is not None:
            ORACLES[name] = oracle
        return f

    return add


def keys(spark: SparkSession, sf: str, name: str) -> DataFrame:
    t = lambda n, c: tables.table(spark, sf, n).select(F.col(c).alias("key"))
    return {
        "part": lambda: t("lineitem", "l_partkey"), "order": lambda: t("lineitem", "l_orderkey"), "supp": lambda: t("lineitem", "l_suppkey"),
        "cust": lambda: t("orders", "o_custkey"), "user": lambda: t("events", "user_id"),
        "odate": lambda: tables.table(spark, sf, "orders").select(F.col("o_orderdate").cast("date").cast("string").alias("key")),
        "word": lambda: tables.words(tables.table(spark, sf, "documents")), "line": lambda: tables.lines(tables.table(spark, sf, "documents")),
    }[name]()


FAMILY = {"word": "md5", "line": "md5", "odate": "md5"}


def kind(name: str, **more) -> FilterParams:
    """The parameters without their size, which the data give."""
    return FilterParams(0, 5, family=FAMILY.get(name, "frac"), **more)


def sized(df: DataFrame, name: str, **more) -> FilterParams:
    return FilterParams.exactly_for(df, family=FAMILY.get(name, "frac"), **more)


def counted(spark, sf, name) -> tuple[DataFrame, FilterParams]:
    """The key counts and the parameters that their number gives. Counts of keys cut out of texts are written once, as each
    use would cut the texts again."""
    counts = filters.key_counts(keys(spark, sf, name))
    counts = tables.written(counts) if name in FAMILY else counts
    return counts, FilterParams.for_load(max(1, counts.count()), family=FAMILY.get(name, "frac"))


def _ms(spark, sf, name):
    counts, p = counted(spark, sf, name)
    return counts, p, filters.build(counts, p, weight="f")


def _ms_sql(name: str) -> tuple[str, str, str, str]:
    """counts, size, cells, estimates."""
    k, m = sql.KEYS[name], sql.size(sql.KEYS[name])
    c = sql.cells(sql.counts(k), kind(name), m)
    return sql.counts(k), m, c, sql.estimates(k, c, kind(name), m)


# Minimum selection and Bloom filters ------------------------------------------------------------------------------------

for _n in ("part", "word"):

    @query(f"ms_build_{_n}", _ms_sql(_n)[2])
    def _(spark, sf, name=_n):
        return _ms(spark, sf, name)[2]


for _n in ("part", "word", "order", "line"):

    @query(f"ms_estimate_{_n}", f"SELECT key, f, est, n_min FROM ({_ms_sql(_n)[0]}) JOIN ({_ms_sql(_n)[3]}) USING (key)")
    def _(spark, sf, name=_n):
        counts, p, cells = _ms(spark, sf, name)
        return filters.estimate(counts, cells, p)


for _s in ("array", "broadcast", "join"):

    @query(f"ms_lookup_{_s}", f"SELECT key, f, est, n_min FROM ({_ms_sql('cust')[0]}) JOIN ({_ms_sql('cust')[3]}) USING (key)")
    def _(spark, sf, how=_s):
        counts, p, cells = _ms(spark, sf, "cust")
        return filters.estimate(counts, cells, p, strategy=how)


for _n in ("part", "order", "cust", "user", "word", "odate"):

    @query(f"ms_one_sided_{_n}", "SELECT 0::BIGINT AS violations")
    def _(spark, sf, name=_n):
        counts, p, cells = _ms(spark, sf, name)
        return filters.estimate(counts, cells, p).agg(F.count_if(F.col("est") < F.col("f")).alias("violations"))


for _op, _sign in (("ge", ">="), ("gt", ">"), ("eq", "=")):

    @query(f"ms_threshold_{_op}", f"SELECT key, est FROM ({_ms_sql('cust')[3]}) WHERE est {_sign} 12")
    def _(spark, sf, op=_sign):
        counts, p, cells = _ms(spark, sf, "cust")
        return filters.at_least(counts, cells, p, 12, op).select("key", "est")


_LATE = "l_shipdate >= TIMESTAMP '1998-01-01'"


@query("ms_delete_late", f"SELECT * FROM ({sql.cells(sql.counts('SELECT l_partkey AS key FROM lineitem WHERE NOT ' + _LATE), kind('part'), sql.size(sql.KEYS['part']))})")
def _(spark, sf):
    df = tables.table(spark, sf, "lineitem")
    p = sized(keys(spark, sf, "part"), "part")
    late = F.col("l_shipdate") >= F.expr("TIMESTAMP_NTZ '1998-01-01 00:00:00'")
    return filters.delete(filters.build(df, p, "l_partkey"), df.where(late), p, "l_partkey")


@query("ms_update_moves", f"SELECT * FROM ({sql.cells(sql.counts('SELECT CASE WHEN ' + _LATE + ' THEN l_suppkey ELSE l_partkey END AS key FROM lineitem'), kind('part'), sql.size(sql.KEYS['part']))})")
def _(spark, sf):
    df = tables.table(spark, sf, "lineitem")
    p = sized(keys(spark, sf, "part"), "part")
    late = df.where(F.col("l_shipdate") >= F.expr("TIMESTAMP_NTZ '1998-01-01 00:00:00'"))
    return filters.union(filters.delete(filters.build(df, p, "l_partkey"), late, p, "l_partkey"), filters.build(late, p, "l_suppkey"))


_OK = "SELECT o_orderkey AS key FROM orders"
_OP, _OM = kind("order", seed=3), sql.size(_OK)
_OB = sql.cells(f"SELECT DISTINCT key, 1 AS f FROM ({_OK})", _OP, _OM)


def _orders(spark, sf):
    df = tables.table(spark, sf, "orders").select(F.col("o_orderkey").alias("key"))
    return df, FilterParams.exactly_for(df, seed=3)


@query("bloom_build_orders", f"SELECT pos FROM ({_OB})")
def _(spark, sf):
    df, p = _orders(spark, sf)
    return filters.bloom(df, p)


@query("bloom_probe_parts", f"SELECT key, est > 0 AS maybe FROM ({sql.estimates('SELECT p_partkey + 1000000 AS key FROM part', _OB, _OP, _OM)})")
def _(spark, sf):
    df, p = _orders(spark, sf)
    probe = tables.table(spark, sf, "part").select((F.col("p_partkey") + 1000000).alias("key"))
    return filters.maybe(probe, filters.bloom(df, p), p)


@query("bloom_no_false_negative", "SELECT 0::BIGINT AS violations")
def _(spark, sf):
    df, p = _orders(spark, sf)
    return filters.maybe(df, filters.bloom(df, p), p).agg(F.count_if(~F.col("maybe")).alias("violations"))


@query("bloom_error_formula", "SELECT c, round(pow(1 - exp(-k / c::DOUBLE), k), 9) AS error, round(pow(0.6185, c), 9) AS optimum FROM (VALUES (4, 3), (8, 6), (16, 11)) v(c, k)")
def _(spark, sf):
    rows = [(c, round(bloom_error(1, k, c), 9), round(optimum_error(c, 1), 9)) for c, k in ((4, 3), (8, 6), (16, 11))]
    return spark.createDataFrame(rows, "c int, error double, optimum double")


# Minimal increase -------------------------------------------------------------------------------------------------------

MI = FilterParams(128, 5, seed=2, family="frac", blocks=32)


def _mi_sql(p: FilterParams, events: str, bulk: bool) -> str:
    """events: key, seq, w. The fold of each block's insertions as a list reduction; the weight leads the positions."""
    src = f"SELECT key, min(seq) AS seq, sum(w)::BIGINT AS w FROM ({events}) GROUP BY key" if bulk else events
    return f"""WITH e AS (SELECT {p.block_sql('key')} AS block_id, seq, list_concat([w::BIGINT], list_transform({FilterParams.positions_sql(p, 'key')}, lambda q: q - {p.block_sql('key')} * {p.m})) AS x FROM ({src})),
    s AS (SELECT block_id, list_reduce(list(x ORDER BY seq), lambda cells, x: list_transform(cells, lambda v, i:
        CASE WHEN NOT list_contains(x[2:], i - 1) THEN v WHEN x[1] < 0 THEN greatest(0, v + x[1]) ELSE greatest(v, x[1] + list_min(list_transform(x[2:], lambda q: cells[q + 1]))) END), list_transform(range({p.m}), lambda z: 0::BIGINT)) AS cells FROM e GROUP BY block_id)
    SELECT block_id * {p.m} + i - 1 AS pos, cells[i] AS cnt FROM s, range(1, {p.m} + 1) g(i) WHERE cells[i] > 0"""


_CUST_EVENTS = "SELECT o_custkey AS key, o_orderkey AS seq, 1 AS w FROM orders"


def _cust_events(spark, sf):
    return tables.table(spark, sf, "orders").select(F.col("o_custkey").alias("key"), F.col("o_orderkey").alias("seq"))


for _mode in ("bulk", "occurrence"):
    _c = _mi_sql(MI, _CUST_EVENTS, _mode == "bulk")

    @query(f"mi_{_mode}_build", _c)
    def _(spark, sf, mode=_mode):
        return ordered.minimal_increase(_cust_events(spark, sf), MI, mode=mode)

    @query(f"mi_{_mode}_estimate", f"SELECT key, est, n_min FROM ({sql.estimates(sql.KEYS['cust'], _c, MI, str(MI.m))})")
    def _(spark, sf, mode=_mode):
        df = _cust_events(spark, sf)
        return filters.estimate(df.select("key").distinct(), ordered.minimal_increase(df, MI, mode=mode), MI)


@query("mi_bounds", "SELECT 0::BIGINT AS below_true, 0::BIGINT AS above_ms")
def _(spark, sf):
    df = _cust_events(spark, sf)
    counts = filters.key_counts(df)
    mi = filters.estimate(counts, ordered.minimal_increase(df, MI), MI).drop("n_min").withColumnRenamed("est", "mi")
    both = filters.estimate(mi, filters.build(df, MI), MI)
    return both.agg(F.count_if(F.col("mi") < F.col("f")).alias("below_true"), F.count_if(F.col("mi") > F.col("est")).alias("above_ms"))


def _user_events(spark, sf):
    return tables.table(spark, sf, "events").select(F.col("user_id").alias("key"), F.unix_micros(F.col("ts").cast("timestamp")).alias("seq"), F.col("event_id"))


MI_DEL = FilterParams(16, 5, seed=2, blocks=64)
_SIGNED = "SELECT user_id AS key, epoch_us(ts) AS seq, 1 AS w FROM events UNION ALL SELECT user_id, epoch_us(ts) + (1::BIGINT << 52), -1 FROM events WHERE user_id % 4 = 0"


@query("mi_delete_false_negatives", measures.accuracy_sql(f"SELECT key, f, est FROM (SELECT key, sum(w)::BIGINT AS f FROM ({_SIGNED}) GROUP BY key) JOIN ({sql.estimates(sql.KEYS['user'], _mi_sql(MI_DEL, _SIGNED, False), MI_DEL, str(MI_DEL.m))}) USING (key)"))
def _(spark, sf):
    df = _user_events(spark, sf)
    gone = df.where("key % 4 = 0").select("key", (F.col("seq") + (1 << 52)).alias("seq"), F.lit(-1).alias("w"))
    signed = df.select("key", "seq", F.lit(1).alias("w")).unionByName(gone)
    counts = filters.key_counts(signed, "key", "w")
    return measures.accuracy(filters.estimate(counts, ordered.minimal_increase(signed, MI_DEL, weight="w"), MI_DEL))


_ROW = "('0x' || substr(md5('{i}:' || key), 1, 8))::BIGINT % (m // 5)"
_ROWS_SQL = f"""WITH c AS (SELECT key, f, m FROM ({_ms_sql('part')[0]}), (SELECT {_ms_sql('part')[1]} AS m)), e AS (
    {' UNION ALL '.join(f"SELECT {i} AS r, {_ROW.format(i=i)} AS c, key, f FROM c" for i in range(5))}), s AS (SELECT r, c, sum(f)::BIGINT AS cnt FROM e GROUP BY 1, 2)
    SELECT key, any_value(f) AS f, min(cnt) AS est, 'rows' AS method FROM e JOIN s USING (r, c) GROUP BY key"""


@query("count_min_comparator", measures.accuracy_sql(f"({_ROWS_SQL}) UNION ALL BY NAME SELECT key, f, est, 'ms' AS method FROM ({_ms_sql('part')[0]}) JOIN ({_ms_sql('part')[3]}) USING (key)", "method"))
def _(spark, sf):
    """A sketch with rows of its own per hash function, of the same number of counters."""
    counts, p, cells = _ms(spark, sf, "part")
    cell = lambda i: F.conv(F.substring(F.md5(F.concat(F.lit(f"{i}:"), F.col("key").cast("string"))), 1, 8), 16, 10).cast("long") % (p.m // p.k)
    every = functools.reduce(DataFrame.unionByName, [counts.select(F.lit(i).alias("r"), cell(i).alias("c"), "key", "f") for i in range(p.k)])
    sums = every.groupBy(F.col("r").alias("_r"), F.col("c").alias("_c")).agg(F.sum("f").alias("cnt"))
    est = every.join(sums, (F.col("r") == F.col("_r")) & (F.col("c") == F.col("_c"))).groupBy("key", "f").agg(F.min("cnt").alias("est"))
    ours = filters.estimate(counts, cells, p).drop("n_min")
    return measures.accuracy(est.withColumn("method", F.lit("rows")).unionByName(ours.withColumn("method", F.lit("ms"))), ("method",))


# Recurring minimum ------------------------------------------------------------------------------------------------------


def _rm_batch(spark, sf, name):
    counts, p = counted(spark, sf, name)
    q = p.reseed(m=-(-p.m // 2))
    one = filters.build(counts, p, weight="f")
    single = filters.estimate(counts, one, p).where("n_min = 1")
    two = filters.build(single.select("key", "f"), q, weight="f")
    return counts, p, q, one, two


def _rm_batch_sql(name: str) -> str:
    counts, m, one, est = _ms_sql(name)
    p = kind(name)
    q, m2 = p.reseed(), f"(SELECT ceil({m} / 2.0)::BIGINT)"
    two = sql.cells(f"SELECT key, f FROM ({counts}) JOIN ({est}) USING (key) WHERE n_min = 1", q, m2)
    return f"SELECT key, f, est, from_side FROM ({counts}) JOIN ({sql.recurring_estimates(sql.KEYS[name], one, two, p, m, q, m2)}) USING (key)"


for _n in ("part", "word"):

    @query(f"rm_batch_estimate_{_n}", _rm_batch_sql(_n))
    def _(spark, sf, name=_n):
        counts, p, q, one, two = _rm_batch(spark, sf, name)
        return ordered.estimate_recurring(counts, one, two, p, q)


def _rm_options_sql(name: str, probe: str, option: str) -> str:
    counts, m, one, est = _ms_sql(name)
    p = kind(name)
    q, m2 = p.reseed(), f"(SELECT ceil({m} / 2.0)::BIGINT)"
    two = sql.cells(f"SELECT key, f FROM ({counts}) JOIN ({est}) USING (key) WHERE n_min = 1", q, m2)
    use = "a.n_min = 1" if option == "trust_zero" else "a.n_min = 1 AND b.est > 0 AND b.est < a.est"
    return f"""SELECT a.key, CASE WHEN {use} THEN b.est ELSE a.est END AS est, CASE WHEN {use} THEN 'secondary' ELSE 'primary' END AS from_side
      FROM ({sql.estimates(probe, one, p, m)}) a JOIN ({sql.estimates(probe, two, q, m2)}) b USING (key)"""


_ABSENT = "SELECT p_partkey + 1000000 AS key FROM part UNION SELECT p_partkey FROM part"
for _o in ("trust_zero", "tighten"):

    @query(f"rm_batch_{_o}", _rm_options_sql("part", _ABSENT, _o))
    def _(spark, sf, option=_o):
        """Keys inside and outside, with a secondary whose zero proves absence, or with the least of both sides."""
        _, p, q, one, two = _rm_batch(spark, sf, "part")
        part = tables.table(spark, sf, "part")
        probe = part.select((F.col("p_partkey") + 1000000).alias("key")).union(part.select("p_partkey")).distinct()
        return ordered.estimate_recurring(probe, one, two, p, q, **{option: True})


@query("rm_batch_one_sided", "SELECT 0::BIGINT AS violations")
def _(spark, sf):
    counts, p, q, one, two = _rm_batch(spark, sf, "part")
    return ordered.estimate_recurring(counts, one, two, p, q).agg(F.count_if(F.col("est") < F.col("f")).alias("violations"))


RM1, RM2, RM3 = FilterParams(1072, 5, seed=4), FilterParams(536, 5, seed=105), FilterParams(1072, 5, seed=206)
_E_SQL = "SELECT user_id AS key, epoch_us(ts) AS seq FROM events"


def _rm_online_sql(marker: bool) -> str:
    flagged = f"""SELECT seq, key, min(c) AS m_x, count(*) FILTER (c = low) = 1 AS single FROM (SELECT *, min(c) OVER (PARTITION BY seq, key) AS low FROM (
        SELECT seq, key, count(*) OVER (PARTITION BY pos ORDER BY seq) AS c FROM (SELECT seq, key, unnest({RM1.positions_sql('key')}) AS pos FROM ({_E_SQL})))) GROUP BY seq, key"""
    weighed = f"""SELECT key, CASE WHEN seq = first THEN m_x WHEN {'first IS NOT NULL' if marker else 'single'} THEN 1 ELSE 0 END AS f FROM (
        SELECT *, min(seq) FILTER (single) OVER (PARTITION BY key ORDER BY seq) AS first FROM ({flagged}))"""
    one = sql.cells(sql.counts(_E_SQL), RM1, str(RM1.m))
    two = sql.cells(f"SELECT key, sum(f)::BIGINT AS f FROM ({weighed}) WHERE f > 0 GROUP BY key", RM2, str(RM2.m))
    if not marker:
        return sql.recurring_estimates(_E_SQL, one, two, RM1, str(RM1.m), RM2, str(RM2.m))
    marks = sql.estimates(_E_SQL, sql.cells(f"SELECT DISTINCT key, 1 AS f FROM ({weighed}) WHERE f > 0", RM3, str(RM3.m)), RM3, str(RM3.m))
    return sql.recurring_estimates(_E_SQL, one, two, RM1, str(RM1.m), RM2, str(RM2.m), "c.est = 0", f"JOIN ({marks}) c USING (key)")


@query("rm_online_estimate", _rm_online_sql(False))
def _(spark, sf):
    df = _user_events(spark, sf)
    f = ordered.recurring_minimum(df, RM1, RM2)
    return ordered.estimate_recurring(df.select("key").distinct(), f["primary"], f["secondary"], RM1, RM2)


@query("rm_online_marker", _rm_online_sql(True))
def _(spark, sf):
    df = _user_events(spark, sf)
    f = ordered.recurring_minimum(df, RM1, RM2, marker=RM3)
    return ordered.estimate_recurring(df.select("key").distinct(), f["primary"], f["secondary"], RM1, RM2, marked=(f["marker"], RM3))


def _rm_forms_sql() -> str:
    one = sql.cells(sql.counts(_E_SQL), RM1, str(RM1.m))
    single = f"SELECT key FROM ({sql.estimates(_E_SQL, one, RM1, str(RM1.m))}) WHERE n_min = 1"
    two = sql.cells(f"SELECT key, f FROM ({sql.counts(_E_SQL)}) SEMI JOIN ({single}) USING (key)", RM2, str(RM2.m))
    forms = {"two_pass": sql.recurring_estimates(_E_SQL, one, two, RM1, str(RM1.m), RM2, str(RM2.m)), "online": _rm_online_sql(False), "marked": _rm_online_sql(True)}
    rows = " UNION ALL ".join(f"SELECT '{n}' AS method, key, f, est FROM ({sql.counts(_E_SQL)}) JOIN ({x}) USING (key)" for n, x in forms.items())
    return measures.accuracy_sql(rows, "method")


@query("rm_forms", _rm_forms_sql())
def _(spark, sf):
    """The two-pass, the online and the marked form on the same events and counters."""
    df = _user_events(spark, sf)
    counts = filters.key_counts(df)
    one, two = ordered.secondary_batch(df, RM1, RM2)
    seen = [ordered.estimate_recurring(counts, one, two, RM1, RM2).withColumn("method", F.lit("two_pass"))]
    for name, marker in (("online", None), ("marked", RM3)):
        f = ordered.recurring_minimum(df, RM1, RM2, marker=marker)
        marked = (f["marker"], marker) if marker else None
        seen.append(ordered.estimate_recurring(counts, f["primary"], f["secondary"], RM1, RM2, marked=marked).withColumn("method", F.lit(name)))
    return measures.accuracy(functools.reduce(DataFrame.unionByName, seen), ("method",))


@query("rm_insert_cost", f"""SELECT round(avg(single::INT), 6) AS share_single FROM (SELECT count(*) FILTER (c = low) = 1 AS single FROM (SELECT *, min(c) OVER (PARTITION BY seq, key) AS low FROM (
    SELECT seq, key, count(*) OVER (PARTITION BY pos ORDER BY seq) AS c FROM (SELECT seq, key, unnest({RM1.positions_sql('key')}) AS pos FROM ({_E_SQL})))) GROUP BY seq, key)""")
def _(spark, sf):
    """Share of the insertions that touch the secondary."""
    return ordered.flagged_events(_user_events(spark, sf), RM1).agg(F.round(F.avg(F.col("single").cast("int")), 6).alias("share_single"))


@query("rm_walk_measures")
def _(spark, sf):
    """The strict event-by-event form with and without deletions and a marker."""
    p = FilterParams(64, 5, seed=4, blocks=24, family="md5")
    q = p.reseed(m=32)
    df = _user_events(spark, sf)
    gone = F.pmod(F.xxhash64("key"), F.lit(20)) == 0
    ins = df.select("key", "seq", F.lit(1).alias("w"))
    signed = ins.unionByName(df.where(gone).select("key", (F.col("seq") + (1 << 52)).alias("seq"), F.lit(-1).alias("w")))
    out = None
    marker = p.reseed(by=303)
    for name, events, marking in (("inserts", ins, None), ("deletes", signed, None), ("marked_inserts", ins, marker), ("marked_deletes", signed, marker)):
        walked = ordered.recurring_walk(events, p, q, marker=marking)
        counts = filters.key_counts(events, "key", "w")
        part = lambda x: walked.where(F.col("part") == x).select("pos", "cnt")  # noqa: E731, B023
        marked = (part("marker"), marker) if marking else None
        seen = ordered.estimate_recurring(counts, part("primary"), part("secondary"), p, q, marked=marked)
        one = measures.accuracy(seen).withColumn("run", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


# Windows ----------------------------------------------------------------------------------------------------------------

WIN = FilterParams(1072, 5, seed=6)


def _numbered(spark, sf):
    return tables.table(spark, sf, "events").select(F.col("user_id").alias("key"), F.col("event_id").alias("seq"))


_W_SQL = "SELECT user_id AS key, event_id AS seq FROM events"


@query("window_last_fifth_ms", f"""WITH w AS (SELECT key FROM ({_W_SQL}) WHERE seq > (SELECT max(event_id) FROM events) - (SELECT count(*) // 5 FROM events))
  SELECT key, f, est FROM ({sql.counts('SELECT key FROM w')}) JOIN ({sql.estimates('SELECT key FROM w', sql.cells(sql.counts('SELECT key FROM w'), WIN, str(WIN.m)), WIN, str(WIN.m))}) USING (key)""")
def _(spark, sf):
    df = _numbered(spark, sf)
    size = df.count() // 5
    moved = ordered.window_deltas(df, size)
    cells = filters.build(moved, WIN, "key", "w")
    counts = filters.key_counts(ordered.last_events(df, size))
    return filters.estimate(counts, cells, WIN).drop("n_min")


@query("window_rolling_estimates", f"""SELECT seq, key, min(c) AS est FROM (SELECT seq, key, count(*) OVER (PARTITION BY pos ORDER BY seq RANGE BETWEEN 1999 PRECEDING AND CURRENT ROW) AS c
  FROM (SELECT seq, key, unnest({WIN.positions_sql('key')}) AS pos FROM ({_W_SQL}))) GROUP BY seq, key""")
def _(spark, sf):
    return ordered.rolling_estimates(_numbered(spark, sf), WIN, 2000)


# Algebra ----------------------------------------------------------------------------------------------------------------


@query("union_by_partition", _ms_sql("part")[2])
def _(spark, sf):
    df = tables.table(spark, sf, "lineitem")
    p = sized(keys(spark, sf, "part"), "part")
    return filters.union(*[filters.build(df.where(F.col("l_returnflag") == x), p, "l_partkey") for x in ("A", "N", "R")])


_LO = sql.cells(sql.counts(sql.KEYS["order"]), _OP, _OM)
_OO = sql.cells(sql.counts(_OK), _OP, _OM)
_PROD = f"SELECT pos, a.cnt * b.cnt AS cnt FROM ({_OO}) a JOIN ({_LO}) b USING (pos)"


def _join_sides(spark, sf):
    r, s = tables.table(spark, sf, "orders"), tables.table(spark, sf, "lineitem")
    return r, s, FilterParams.exactly_for(r, "o_orderkey", seed=3)


@query("product_orders_lineitem", _PROD)
def _(spark, sf):
    r, s, p = _join_sides(spark, sf)
    return filters.product(filters.build(r, p, "o_orderkey"), filters.build(s, p, "l_orderkey"))


@query("product_density", f"""SELECT (SELECT count(*) FROM ({_OO})) AS left_cells, (SELECT count(*) FROM ({_LO})) AS right_cells, (SELECT count(*) FROM ({_PROD})) AS product_cells""")
def _(spark, sf):
    r, s, p = _join_sides(spark, sf)
    a, b = filters.build(r, p, "o_orderkey"), filters.build(s, p, "l_orderkey")
    n = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    return n(a, "left_cells").crossJoin(n(b, "right_cells")).crossJoin(n(filters.product(a, b), "product_cells"))


_JE_EARLY = sql.estimates(_OK, _PROD, _OP, _OM)
_JOINED = f"""SELECT o_orderkey AS key, coalesce(f, 0) AS f FROM orders LEFT JOIN (SELECT l_orderkey, count(*) AS f FROM lineitem GROUP BY 1) ON o_orderkey = l_orderkey"""
_PE = f"""SELECT key, a.est * b.est AS est_factors, c.est AS est FROM ({sql.estimates(_OK, _OO, _OP, _OM)}) a JOIN ({sql.estimates(_OK, _LO, _OP, _OM)}) b USING (key) JOIN ({sql.estimates(_OK, _PROD, _OP, _OM)}) c USING (key)"""


def _products(spark, sf):
    r, s, p = _join_sides(spark, sf)
    keys_ = r.select(F.col("o_orderkey").alias("key"))
    return filters.product_estimates(keys_, filters.build(r, p, "o_orderkey"), filters.build(s, p, "l_orderkey"), p)


@query("product_estimates", f"SELECT key, est_factors, est FROM ({_PE})")
def _(spark, sf):
    return _products(spark, sf).select("key", "est_factors", "est")


@query("product_error", measures.accuracy_sql(f"SELECT 'product' AS method, key, f, est FROM ({_JOINED}) JOIN ({_PE}) USING (key) UNION ALL SELECT 'factors', key, f, est_factors FROM ({_JOINED}) JOIN ({_PE}) USING (key) UNION ALL SELECT 'detail', key, f, est FROM ({_JOINED}) JOIN ({sql.estimates(_OK, _LO, _OP, _OM)}) USING (key)", "method"))
def _(spark, sf):
    """Error of the product filter, of the product of the factors' estimates, and of the detail table's filter alone."""
    r, s, p = _join_sides(spark, sf)
    exact = filters.key_counts(s, "l_orderkey").select(F.col("key").alias("_k"), F.col("f").alias("_f"))
    seen = _products(spark, sf).withColumnRenamed("est", "product").withColumnRenamed("est_factors", "factors")
    seen = filters.estimate(seen, filters.build(s, p, "l_orderkey"), p).withColumnRenamed("est", "detail")
    seen = seen.join(exact, F.col("key") == F.col("_k"), "left").withColumn("f", F.coalesce("_f", F.lit(0)))
    each = F.explode(F.array(*[F.struct(F.lit(n).alias("method"), F.col(n).alias("est")) for n in ("product", "factors", "detail")])).alias("x")
    return measures.accuracy(seen.select("f", each).select("f", "x.*"), ("method",))


@query("filters_must_agree", "SELECT 4::BIGINT AS refused, (SELECT count(*) FROM lineitem) AS total")
def _(spark, sf):
    """Filters of other parameters are refused by every combination; equal ones add up, also after a round trip to disk."""
    from .surface import work_folder

    df = keys(spark, sf, "part")
    p = sized(df, "part")
    half = F.col("key") % 2 == 0
    a, b, other = filters.Filter.of(df.where(half), p), filters.Filter.of(df.where(~half), p), filters.Filter.of(df, p.reseed())
    refused = 0
    for combine in (a.union, a.product, a.intersect_bound, a.difference):
        try:
            combine(other)
        except ValueError:
            refused += 1
    path = work_folder(spark)
    a.union(b).save(path)
    back = filters.Filter.load(spark, path)
    key_share = back.estimate(filters.key_counts(df)).agg(F.count_if(F.col("est") < F.col("f")).alias("low"))
    every = filters.key_counts(df).agg(F.sum("f").alias("total"))
    return every.crossJoin(key_share).select(F.lit(refused).cast("long").alias("refused"), (F.col("total") + F.col("low")).alias("total"))


@query("sized_by_estimate", "SELECT true AS within, 0::BIGINT AS violations")
def _(spark, sf):
    """A filter sized by an approximate distinct count: within 5 percent of the exact size, and one-sided."""
    df = keys(spark, sf, "part")
    exact, p = sized(df, "part"), FilterParams.for_keys(df, "key")
    seen = filters.estimate(filters.key_counts(df), filters.build(df, p), p)
    return seen.agg(F.lit(abs(p.m - exact.m) <= 0.05 * exact.m).alias("within"), F.count_if(F.col("est") < F.col("f")).alias("violations"))


@query("blocks_lookup_part", f"SELECT key, f, est, n_min FROM ({sql.counts(sql.KEYS['part'])}) JOIN ({sql.estimates(sql.KEYS['part'], sql.cells(sql.counts(sql.KEYS['part']), FilterParams(1024, 5, seed=5, blocks=16), '1024'), FilterParams(1024, 5, seed=5, blocks=16), '1024')}) USING (key)")
def _(spark, sf):
    """The lookup for filters beyond a broadcast: one equi-join on the block."""
    df = keys(spark, sf, "part")
    return filters.estimate(filters.key_counts(df), filters.build(df, BLK), BLK, strategy="blocks")


_UC = kind("cust", seed=3)


@query("intersect_bound_customers", f"SELECT pos, least(a.cnt, b.cnt) AS cnt FROM ({sql.cells(sql.counts(sql.KEYS['cust']), _UC, sql.size(sql.KEYS['cust']))}) a JOIN ({sql.cells(sql.counts(sql.KEYS['user']), _UC, sql.size(sql.KEYS['cust']))}) b USING (pos)")
def _(spark, sf):
    a, b = keys(spark, sf, "cust"), keys(spark, sf, "user")
    p = FilterParams.exactly_for(a, seed=3)
    return filters.intersect_bound(filters.build(a, p), filters.build(b, p))


@query("difference_after_delete", "SELECT 0::BIGINT AS cells_left")
def _(spark, sf):
    _, p, cells = _ms(spark, sf, "cust")
    return filters.difference(cells, filters.build(keys(spark, sf, "cust"), p)).agg(F.count(F.lit(1)).alias("cells_left"))


BLK = FilterParams(1024, 5, seed=5, blocks=16)


@query("blocked_estimate_part", f"SELECT key, f, est FROM ({sql.counts(sql.KEYS['part'])}) JOIN ({sql.estimates(sql.KEYS['part'], sql.cells(sql.counts(sql.KEYS['part']), BLK, str(BLK.m)), BLK, str(BLK.m))}) USING (key)")
def _(spark, sf):
    df = keys(spark, sf, "part")
    return filters.estimate_blocks(filters.key_counts(df), filters.build_blocks(df, BLK), BLK)


# Codes and packed storage -----------------------------------------------------------------------------------------------

_QTY = "SELECT CAST(l_quantity AS BIGINT) AS v, count(*) AS n FROM lineitem GROUP BY 1"


@query("elias_codes_small", f"SELECT v, {codes.elias_sql('(v + 1)')} AS code, length({codes.elias_sql('(v + 1)')}) AS bits FROM ({_QTY})")
def _(spark, sf):
    v = tables.table(spark, sf, "lineitem").select(F.col("l_quantity").cast("long").alias("v")).distinct()
    return v.select("v", codes.elias(F.col("v") + 1).alias("code"), codes.elias_length(F.col("v") + 1).cast("long").alias("bits"))


@query("steps_codes_small", "SELECT v, " + ", ".join(f"{codes.steps_sql('v', w)} AS {n}" for n, w in codes.STEPS.items()) + " FROM (SELECT v - 1 AS v FROM (" + _QTY + "))")
def _(spark, sf):
    v = tables.table(spark, sf, "lineitem").select((F.col("l_quantity").cast("long") - 1).alias("v")).distinct()
    return v.select("v", *[codes.steps(F.col("v"), w).alias(n) for n, w in codes.STEPS.items()])


def _bits_sql(name: str) -> str:
    c = "cnt"
    lens = {
        "binary": f"length({codes.bits_sql(c)})", "log": f"log2({c}::DOUBLE)", "elias": f"length({codes.elias_sql(f'({c} + 1)')})",
        **{n: f"length({codes.steps_sql(c, w)})" for n, w in codes.STEPS.items()},
    }
    zero = {"binary": 1, "log": 0, "elias": 1, **{n: 1 + w[0] for n, w in codes.STEPS.items()}}
    counts, m, cells, _ = _ms_sql(name)
    rows = [f"SELECT '{n}' AS encoding, round(sum({e}) + (any_value(m) - count(*)) * {zero[n]}, 3)::DOUBLE AS bits, round((round(sum({e}) + (any_value(m) - count(*)) * {zero[n]}, 3) / any_value(m))::DOUBLE, 6) AS bits_per_counter FROM c" for n, e in lens.items()]
    fixed = f"greatest(1, ceil(log2(greatest(2, (SELECT count(*) FROM ({sql.KEYS[name]}))))))"
    rows.append(f"SELECT 'fixed' AS encoding, (any_value(m) * {fixed})::DOUBLE AS bits, {fixed}::DOUBLE AS bits_per_counter FROM c")
    return f"WITH c AS (SELECT cnt, m FROM ({cells}), (SELECT {m} AS m)) {' UNION ALL '.join(rows)}"


for _n in ("line", "odate", "order", "word", "cust", "part", "user", "supp"):

    @query(f"counter_bits_{_n}", _bits_sql(_n))
    def _(spark, sf, name=_n):
        counts, p, cells = _ms(spark, sf, name)
        return measures.encoded_bits(cells, p.m, counts.agg(F.sum("f")).first()[0])


def _bounds_sql(name: str) -> str:
    counts, _, cells, _ = _ms_sql(name)
    return f"""SELECT '{name}' AS key_set, (SELECT sum(length({codes.bits_sql('cnt')})) FROM ({cells}))::BIGINT AS bits, round((5 * (n - 1 + log2(total::DOUBLE)))::DOUBLE, 3) AS low,
      round((5 * n * log2(total::DOUBLE / n))::DOUBLE, 3) AS high FROM (SELECT count(*) AS n, sum(f) AS total FROM ({counts}))"""


@query("bits_bounds", " UNION ALL ".join(_bounds_sql(n) for n in ("order", "cust", "part", "user", "supp")))
def _(spark, sf):
    """Bits of the counters that are not 0, beside the bounds for all ways to spread the occurrences over the keys."""
    out = []
    for name in ("order", "cust", "part", "user", "supp"):
        counts, _, cells = _ms(spark, sf, name)
        size = counts.agg(F.count(F.lit(1)).alias("n"), F.sum("f").alias("total"))
        bits = cells.agg(F.sum(codes.bit_length(F.col("cnt"))).cast("long").alias("bits"))
        n, total = F.col("n"), F.col("total").cast("double")
        out.append(bits.crossJoin(size).select(F.lit(name).alias("key_set"), "bits", F.round(5 * (n - 1 + F.log2(total)), 3).alias("low"), F.round(5 * n * F.log2(total / n), 3).alias("high")))
    return functools.reduce(DataFrame.unionByName, out)


@query("base_array_roundtrip", "SELECT 0::BIGINT AS different")
def _(spark, sf):
    blocks = filters.build_blocks(keys(spark, sf, "part"), BLK)
    back = packed.unpack(packed.pack(blocks)).select("block_id", F.col("cells").alias("again"))
    return blocks.join(back, "block_id", "left").agg(F.count_if(~F.col("cells").eqNullSafe(F.col("again"))).alias("different"))


@query("packed_estimate_part", ORACLES["blocked_estimate_part"].replace("SELECT key, f, est", "SELECT key, est", 1))
def _(spark, sf):
    df = keys(spark, sf, "part")
    blocks = filters.build_blocks(df, BLK)
    return packed.estimate(df.distinct(), packed.pack(blocks), BLK)


@query("string_array_access", "SELECT 0::BIGINT AS different")
def _(spark, sf):
    """All items of all blocks read through each form of the index and through the serial scan."""
    blocks = filters.build_blocks(keys(spark, sf, "part"), BLK)

    def check(batches):
        import pandas as pd

        for pdf in batches:
            bad = 0
            for cells in pdf.cells:
                cells = [int(c) for c in cells]
                forms = [string_array.CounterArray(cells), string_array.CounterArray(cells, levels=1), string_array.CounterArray(cells, leaf="scan")]
                forms.append(string_array.ScannedCounters(cells, lambda c: codes.encode_elias(c + 1), lambda b, at: (lambda v: (v[0] - 1, v[1]))(codes.decode_elias(b, at))))
                forms.append(string_array.ScannedCounters(cells, lambda c: codes.encode_steps(c, (0, 0)), lambda b, at: codes.decode_steps(b, (0, 0), at)))
                bad += sum(f.count(i) != c for f in forms for i, c in enumerate(cells))
            yield pd.DataFrame({"bad": [bad]})

    return blocks.select("cells").mapInPandas(check, "bad long").agg(F.sum("bad").alias("different"))


@query("index_bits")
def _(spark, sf):
    """Bits of the index whose sizes follow log N, by component, and of the plain vector of offsets."""
    return packed.model_bits(filters.build_blocks(keys(spark, sf, "part"), BLK))


@query("index_below_offset_vector", "SELECT 0::BIGINT AS not_smaller")
def _(spark, sf):
    """Blocks of which the index is not smaller than the vector of the offsets of all items."""
    bits = packed.model_bits(filters.build_blocks(keys(spark, sf, "part"), FilterParams(16384, 5, seed=5)))
    own = bits.groupBy("block_id").agg(F.sum(F.when(F.col("component") != "offset_vector", F.col("bits"))).alias("own"), F.max(F.when(F.col("component") == "offset_vector", F.col("bits"))).alias("plain"))
    return own.agg(F.count_if(F.col("own") >= F.col("plain")).alias("not_smaller"))


def _stored(spark, sf, name: str) -> DataFrame:
    df = keys(spark, sf, name)
    p = sized(df, name)
    return packed.pack_segments(df, p)


@query("stored_bits", f"""SELECT * FROM (VALUES {', '.join(f"('{n}')" for n in ('line', 'odate', 'order', 'cust', 'part', 'user', 'supp', 'word'))}) v(key_set), (SELECT true AS below_fixed)""")
def _(spark, sf):
    """Whether what is stored, the index included, is below counters of fixed width, for every key set."""
    out = []
    for name in ("line", "odate", "order", "cust", "part", "user", "supp", "word"):
        total = keys(spark, sf, name).agg(F.greatest(F.lit(1), F.ceil(F.log2(F.greatest(F.lit(2), F.count(F.lit(1)))))).alias("width"))
        parts = ("base_bits", "coarse_bits", "chunk_bits", "code_bits", "table_bits")
        sums = packed.stored_bits(_stored(spark, sf, name)).agg(F.sum(functools.reduce(lambda a, b: a + b, [F.col(c) for c in parts])).alias("bits"), F.sum("n_counters").alias("m"))
        out.append(sums.crossJoin(total).select(F.lit(name).alias("key_set"), (F.col("bits") < F.col("m") * F.col("width")).alias("below_fixed")))
    return functools.reduce(DataFrame.unionByName, out)


@query("stored_components")
def _(spark, sf):
    """Bits of each stored component, in all, by key set."""
    parts = ("base_bits", "coarse_bits", "chunk_bits", "code_bits", "table_bits", "n_counters")
    out = [packed.stored_bits(_stored(spark, sf, n)).agg(*[F.sum(c).alias(c) for c in parts]).withColumn("key_set", F.lit(n)) for n in ("line", "order", "part", "user")]
    return functools.reduce(DataFrame.unionByName, out)


def _slack_parts(spark, sf):
    """Blocks of half of the rows, and the insertions of the other half with the deletion of a tenth of them after it."""
    df = tables.table(spark, sf, "lineitem").select(F.col("l_partkey").alias("key"), F.xxhash64(*tables.LINE_ORDER).alias("seq"))
    first = F.pmod(F.col("seq"), F.lit(2)) == 0
    blocks = filters.build_blocks(df.where(first), BLK).select("block_id", "cells")
    slot = F.explode(F.array_distinct(F.array(*[s.cast("long") for s in BLK.slots(F.col("key"))])))
    late = df.where(~first)
    signed = late.select("key", F.shiftright("seq", 2).alias("seq"), F.lit(1).alias("w")).unionByName(
        late.where(F.pmod(F.col("seq"), F.lit(20)) == 1).select("key", (F.shiftright("seq", 2) + (1 << 62)).alias("seq"), F.lit(-1).alias("w"))
    )
    return blocks, signed.select(BLK.block(F.col("key")).alias("block_id"), "seq", slot.alias("slot"), "w")


@query("slack_push_distance")
def _(spark, sf):
    """Insertions and deletions in blocks with slack, by slack density."""
    blocks, deltas = _slack_parts(spark, sf)
    mean = F.round(F.sum("distance") / F.greatest(F.sum("pushes"), F.lit(1)), 6)
    return packed.insert_with_slack(blocks, deltas, 0.25, 0.5, 1.0).groupBy("eps").agg(
        F.sum("pushes").alias("pushes"), mean.alias("mean_distance"), F.sum("moved_bits").alias("moved_bits"), F.sum("refreshes").alias("refreshes"),
        (mean <= 2 / F.col("eps")).alias("within_bound"),
    )


@query("slack_roundtrip", "SELECT 0::BIGINT AS different")
def _(spark, sf):
    """The counters read back from the moved bits against plain sums."""
    blocks, deltas = _slack_parts(spark, sf)
    got = packed.insert_with_slack(blocks, deltas, 0.5).select("block_id", F.posexplode("cells").alias("slot", "cnt"))
    sums = deltas.groupBy(F.col("block_id").alias("_b"), F.col("slot").alias("_s")).agg(F.sum("w").alias("_w"))
    was = blocks.select(F.col("block_id").alias("_b0"), F.posexplode("cells").alias("_s0", "_was"))
    both = got.join(was, (F.col("block_id") == F.col("_b0")) & (F.col("slot") == F.col("_s0"))).join(sums, (F.col("block_id") == F.col("_b")) & (F.col("slot") == F.col("_s")), "left")
    return both.agg(F.count_if(F.col("cnt") != F.col("_was") + F.coalesce("_w", F.lit(0))).alias("different"))


# Applications -----------------------------------------------------------------------------------------------------------


@query("agg_count_of_value", f"SELECT key, est FROM ({_ms_sql('part')[3]}) WHERE key = 17")
def _(spark, sf):
    _, p, cells = _ms(spark, sf, "part")
    return apps.count_of(spark, cells, p, 17)


@query("agg_over_items", f"""SELECT count(*) FILTER (est > 0) AS n_items, sum(est)::BIGINT AS sum_est, round(avg(est), 6) AS avg_est, max(est) AS max_est, min(est) AS min_est,
  round(sum(key::DOUBLE * est) / sum(est), 6) AS avg_value FROM ({_ms_sql('part')[3]}) JOIN part ON key = p_partkey WHERE p_brand = (SELECT min(p_brand) FROM part)""")
def _(spark, sf):
    _, p, cells = _ms(spark, sf, "part")
    part = tables.table(spark, sf, "part")
    brand = part.agg(F.min("p_brand").alias("b"))
    items = part.join(F.broadcast(brand), F.col("p_brand") == F.col("b")).select(F.col("p_partkey").alias("key"))
    return apps.over_items(items, cells, p)


@query("agg_error_size", measures.accuracy_sql(ORACLES["ms_estimate_part"]))
def _(spark, sf):
    counts, p, cells = _ms(spark, sf, "part")
    return measures.accuracy(filters.estimate(counts, cells, p))


for _v in (False, True):

    @query("iceberg_verified" if _v else "iceberg_candidates", "SELECT l_orderkey AS key, count(*) AS cnt FROM lineitem GROUP BY 1 HAVING count(*) >= 8" if _v else f"SELECT key, est AS cnt FROM ({_ms_sql('order')[3]}) WHERE est >= 8")
    def _(spark, sf, verify=_v):
        _, p, cells = _ms(spark, sf, "order")
        return apps.iceberg(keys(spark, sf, "order"), cells, p, 8, verify=verify)


@query("fixed_threshold_rescan", "SELECT l_orderkey AS key, count(*) AS cnt FROM lineitem GROUP BY 1 HAVING count(*) >= 8")
def _(spark, sf):
    return apps.iceberg_rescan(keys(spark, sf, "order"), 8, 5000)


TRIG = FilterParams(1072, 5, seed=8)


def rules(spark: SparkSession) -> DataFrame:
    """Thresholds and the times from which they hold."""
    return spark.sql("SELECT TIMESTAMP_NTZ '2024-01-01 00:00:00' AS ts_from, 10L AS threshold UNION ALL SELECT TIMESTAMP_NTZ '2024-01-08 00:00:00', 30L UNION ALL SELECT TIMESTAMP_NTZ '2024-01-15 00:00:00', 20L UNION ALL SELECT TIMESTAMP_NTZ '2024-01-22 00:00:00', 50L")


@query("trigger_alerts", f"""WITH rules(ts_from, threshold) AS (VALUES (TIMESTAMP '2024-01-01', 10), (TIMESTAMP '2024-01-08', 30), (TIMESTAMP '2024-01-15', 20), (TIMESTAMP '2024-01-22', 50)),
  s AS (SELECT event_id, ts, user_id, min(c) AS est FROM (SELECT *, count(*) OVER (PARTITION BY pos ORDER BY ts ROWS UNBOUNDED PRECEDING) AS c FROM (
    SELECT event_id, ts, user_id, unnest({TRIG.positions_sql('user_id')}) AS pos FROM events)) GROUP BY ALL)
  SELECT event_id, ts, user_id, est, max_by(threshold, ts_from)::BIGINT AS threshold FROM s JOIN rules ON ts_from <= ts GROUP BY event_id, ts, user_id, est HAVING est >= max_by(threshold, ts_from)""")
def _(spark, sf):
    return apps.alerts(tables.table(spark, sf, "events"), rules(spark), TRIG)


@query("bloomjoin_classic", "SELECT o_orderkey, o_custkey, l_linenumber, l_partkey FROM orders JOIN lineitem ON o_orderkey = l_orderkey WHERE o_orderpriority = (SELECT min(o_orderpriority) FROM orders)")
def _(spark, sf):
    r, s, p = _join_sides(spark, sf)
    first = r.join(F.broadcast(r.agg(F.min("o_orderpriority").alias("b"))), F.col("o_orderpriority") == F.col("b"))
    return apps.bloom_join(first, s, "o_orderkey", "l_orderkey", p).select("o_orderkey", "o_custkey", "l_linenumber", "l_partkey")


_JE = sql.estimates(_OK, _PROD, _OP, _OM)
for _name, _op, _t in (("ge", ">=", 8), ("gt", ">", 8), ("eq", "=", 8)):

    @query(f"join_having_{_name}", f"SELECT key, est AS cnt FROM ({_JE}) WHERE est {_op} {_t}")
    def _(spark, sf, op=_op, t=_t):
        r, s, p = _join_sides(spark, sf)
        return apps.join_counts(r, s, "o_orderkey", "l_orderkey", p, t, op)


@query("join_having_verified", "SELECT o_orderkey AS key, count(*) AS cnt FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1 HAVING count(*) >= 8")
def _(spark, sf):
    r, s, p = _join_sides(spark, sf)
    return apps.join_counts(r, s, "o_orderkey", "l_orderkey", p, 8, verify=True)


@query("join_counts", f"SELECT key, est AS cnt FROM ({_JE}) WHERE est > 0")
def _(spark, sf):
    r, s, p = _join_sides(spark, sf)
    return apps.join_counts(r, s, "o_orderkey", "l_orderkey", p)


@query("join_counts_exact", "SELECT o_custkey AS key, count(*) AS cnt FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY 1")
def _(spark, sf):
    r, s = tables.table(spark, sf, "customer"), tables.table(spark, sf, "orders")
    return apps.join_counts(r, s, "c_custkey", "o_custkey", FilterParams.exactly_for(r, "c_custkey", seed=3), verify=True)


@query("join_having_sweep", f"""SELECT t AS threshold, (SELECT count(*) FROM ({_JE}) WHERE est >= t) AS candidates, (SELECT count(*) FROM (SELECT 1 FROM lineitem SEMI JOIN orders ON l_orderkey = o_orderkey GROUP BY l_orderkey HAVING count(*) >= t)) AS true_rows
  FROM (VALUES (1), (2), (4), (8), (10), (12)) v(t)""")
def _(spark, sf):
    """Result sizes by threshold: candidates of the product filter and true rows; their difference are the extra accesses."""
    r, s, p = _join_sides(spark, sf)
    found = apps.join_counts(r, s, "o_orderkey", "l_orderkey", p)
    exact = filters.key_counts(s.join(r, F.col("l_orderkey") == F.col("o_orderkey"), "left_semi"), "l_orderkey")
    t = F.explode(F.array(*[F.lit(x) for x in (1, 2, 4, 8, 10, 12)])).alias("threshold")
    a = found.select(t, "cnt").groupBy("threshold").agg(F.count_if(F.col("cnt") >= F.col("threshold")).alias("candidates"))
    b = exact.select(t, "f").groupBy("threshold").agg(F.count_if(F.col("f") >= F.col("threshold")).alias("true_rows"))
    return a.join(b, "threshold")


@query("validated_reports", f"""WITH f AS (SELECT key, min(seq) AS seq FROM (SELECT o_custkey AS key, o_orderkey AS seq FROM orders) GROUP BY key),
  c AS (SELECT key, seq, unnest({_UC.positions_sql('key', 'm')}) AS pos FROM f, (SELECT {sql.size(sql.KEYS['cust'])} AS m)), o AS (SELECT pos, min(seq) AS open FROM c GROUP BY pos)
  SELECT key FROM c JOIN o USING (pos) GROUP BY key, seq HAVING max(open) >= seq""")
def _(spark, sf):
    df = tables.table(spark, sf, "orders")
    return apps.first_reports(df, FilterParams.exactly_for(df, "o_custkey", seed=3), "o_custkey", "o_orderkey")


_BITS = f"SELECT key, est FROM ({sql.estimates(sql.KEYS['order'], _OB, _OP, _OM)})"
#: Keys of lineitem that pass the Bloom filter of orders, those of orders that pass the one of what is left, and the answers.
_THIN_S = f"SELECT key FROM ({_BITS}) WHERE est > 0"
_THIN_R = f"SELECT key FROM ({sql.estimates(_OK, sql.cells(f'SELECT key, 1 AS f FROM ({_THIN_S})', _OP, _OM), _OP, _OM)}) WHERE est > 0"
_LINE_BYTES = "(3 * 8 + 4 + 4 * 8 + 8 + coalesce(octet_length(encode(l_returnflag)), 0) + coalesce(octet_length(encode(l_linestatus)), 0))"
_TRAFFIC = f"""WITH t AS (SELECT {_OM} AS m, ceil({_OM} / 8.0)::BIGINT AS bits, (SELECT sum({_LINE_BYTES}) FROM lineitem)::BIGINT AS all_rows,
    (SELECT sum({_LINE_BYTES}) FROM lineitem SEMI JOIN ({_THIN_S}) x ON l_orderkey = x.key)::BIGINT AS thin_rows, (SELECT count(*) FROM ({_THIN_R})) AS thin_keys,
    (SELECT ceil((sum(length({codes.elias_sql('(cnt + 1)')})) + {_OM} - count(*)) / 8.0)::BIGINT FROM ({_LO})) AS counters,
    (SELECT count(*) FROM ({_JE_EARLY}) WHERE est > 0) AS answers, (SELECT count(*) FROM ({_JE_EARLY}) WHERE est >= 8) AS candidates)
  SELECT scheme, rounds, synopsis_bytes, row_bytes FROM t, LATERAL (VALUES ('ship_rows', 1, 0::BIGINT, all_rows), ('classic_join', 2, bits, thin_rows), ('classic_counts', 4, 2 * bits, thin_keys * 24),
    ('filter_counts', 1, counters, 0::BIGINT), ('filter_counts_other_site', 2, counters, answers * 16), ('filter_having_verified', 3, counters, candidates * 24)) v(scheme, rounds, synopsis_bytes, row_bytes)"""


@query("join_traffic", _TRAFFIC)
def _(spark, sf):
    r, s, p = _join_sides(spark, sf)
    return apps.traffic(r, s, "o_orderkey", "l_orderkey", p, 8)


@query("classic_counts", "SELECT o_orderkey AS key, count(*) AS cnt FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def _(spark, sf):
    r, s, p = _join_sides(spark, sf)
    return apps.classic_counts(r, s, "o_orderkey", "l_orderkey", p)


_SHARE = "round({}::DOUBLE / nullif({}, 0), 6)"
_HM = f"SELECT f, coalesce(est, 0) AS est FROM (SELECT key, f FROM ({_JOINED}) WHERE f > 0) FULL JOIN (SELECT key, est FROM ({_JE_EARLY}) WHERE est > 0) USING (key)"
_HM_OPS = {">=": ("est >= t", "f >= t"), "=": ("est = t", "f = t")}
_HM_SQL = " UNION ALL ".join(
    f"SELECT '{op}' AS op, t AS threshold, count(*) FILTER ({a}) AS candidates, count(*) FILTER ({b}) AS true_rows, count(*) FILTER (({a}) AND ({b})) AS hits FROM (SELECT coalesce(f, 0) AS f, est FROM ({_HM})), (VALUES (1), (2), (4), (8), (10), (12)) v(t) GROUP BY t"
    for op, (a, b) in _HM_OPS.items()
)


@query("join_having_measures", f"SELECT op, threshold, candidates, true_rows, hits, {_SHARE.format('hits', 'candidates')} AS precision, {_SHARE.format('hits', 'true_rows')} AS recall, candidates * 16 AS answer_bytes, candidates * 24 AS recount_bytes FROM ({_HM_SQL})")
def _(spark, sf):
    r, s, p = _join_sides(spark, sf)
    return apps.having_measures(r, s, "o_orderkey", "l_orderkey", p, (1, 2, 4, 8, 10, 12))


_CC = f"SELECT c_custkey AS key FROM customer"
_CM = sql.size("SELECT o_custkey AS key FROM orders")
_VP = f"SELECT pos, a.cnt * b.cnt AS cnt FROM ({sql.cells(sql.counts(sql.KEYS['cust']), _UC, _CM)}) a JOIN ({sql.cells(sql.counts(_CC), _UC, _CM)}) b USING (pos)"


@query("join_counts_validated", f"SELECT key, est AS cnt FROM ({sql.estimates(sql.KEYS['cust'], _VP, _UC, _CM)}) SEMI JOIN ({ORACLES['validated_reports']}) USING (key) WHERE est > 0")
def _(spark, sf):
    """Counts of a join whose left side repeats its keys, each reported as a validating filter lets it through."""
    r, s = tables.table(spark, sf, "orders"), tables.table(spark, sf, "customer")
    p = FilterParams.exactly_for(r, "o_custkey", seed=3)
    return apps.join_counts(r, s, "o_custkey", "c_custkey", p, validate=(p, "o_orderkey"))


_SAMPLE = "('0x' || substr(md5('{}' || {}), 1, 8))::BIGINT % 100 < {}"
_LID = "concat_ws('|', l_orderkey, l_linenumber, l_partkey, l_suppkey, date_diff('day', DATE '1970-01-01', l_shipdate::DATE))"


def _lines(spark, sf):
    days = F.datediff(F.col("l_shipdate").cast("date"), F.lit("1970-01-01").cast("date")).cast("string")
    ident = F.concat_ws("|", *[F.col(c).cast("string") for c in ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")], days)
    return tables.table(spark, sf, "lineitem").select(F.col("l_partkey").alias("key"), ident.alias("ident"))


def _sampled(salt: str, percent: int = 10):
    return F.conv(F.substring(F.md5(F.concat(F.lit(salt), F.col("ident"))), 1, 8), 16, 10).cast("long") % 100 < percent


_ZIPF = {"part": "l_partkey", "zipf": tables.zipf_sql(tables.LINE_U_SQL, 0.8, 1000)}


def _bifocal_sql(index: str, rows: str = "part", percent: int = 10) -> str:
    k = f"SELECT {_ZIPF[rows]} AS key FROM lineitem"
    c, m = sql.counts(k), sql.size(k)
    look = f"SELECT key, est AS f FROM ({sql.estimates(k, sql.cells(c, kind('part'), m), kind('part'), m)})" if index == "filter" else c
    rate = f"{percent / 100!r}::DOUBLE"
    return f"""WITH l AS (SELECT {_ZIPF[rows]} AS key, {_LID} AS ident FROM lineitem),
    a AS (SELECT key, count(*) AS a FROM l WHERE {_SAMPLE.format('r', 'ident', percent)} GROUP BY 1), b AS (SELECT key, count(*) AS b FROM l WHERE {_SAMPLE.format('s', 'ident', percent)} GROUP BY 1),
    j AS (SELECT key, coalesce(a, 0) AS a, coalesce(b, 0) AS b FROM a FULL JOIN b USING (key)), x AS (SELECT j.*, f FROM j LEFT JOIN ({look}) USING (key)),
    t AS (SELECT round(sum(CASE WHEN a >= 4 AND b >= 4 THEN a * b ELSE 0 END) / ({rate} * {rate}), 3) AS dense_dense, round(sum(CASE WHEN a < 4 THEN a * f ELSE 0 END) / {rate}, 3) AS sparse_any,
      round(sum(CASE WHEN a >= 4 AND b < 4 THEN b * f ELSE 0 END) / {rate}, 3) AS dense_sparse FROM x)
    SELECT *, round(dense_dense + sparse_any + dense_sparse, 3) AS estimate FROM t"""


def _bifocal_rows(spark, sf, rows: str) -> DataFrame:
    if rows == "part":
        return _lines(spark, sf)
    df = _lines(spark, sf)
    u = F.conv(F.substring(F.md5("ident"), 1, 8), 16, 10).cast("double") / 4294967296.0
    return df.select(tables.zipf_rank(u, 0.8, 1000).alias("key"), "ident")


for _i in ("filter", "exact"):

    @query(f"bifocal_{_i}", _bifocal_sql(_i))
    def _(spark, sf, index=_i):
        df = _lines(spark, sf)
        return apps.bifocal(df, df, 0.1, 4, sized(df, "part"), _sampled("r"), _sampled("s"), index)


for _r in ("part", "zipf"):
    _parts = " UNION ALL ".join(f"SELECT {p} AS percent, '{i}' AS index, estimate FROM ({_bifocal_sql(i, _r, p)})" for p in (5, 10, 20) for i in ("filter", "exact"))

    @query(f"bifocal_rates_{_r}", f"SELECT percent, index, estimate, true_size, round(abs(estimate - true_size) / true_size, 6) AS relative_error FROM ({_parts}), (SELECT sum(f * f)::BIGINT AS true_size FROM (SELECT count(*) AS f FROM lineitem GROUP BY {_ZIPF[_r]}))")
    def _(spark, sf, rows=_r):
        """Relative error of the join size by sampling rate, with a filter and with an exact index."""
        df = _bifocal_rows(spark, sf, rows)
        p, out = FilterParams.exactly_for(df), []
        for percent in (5, 10, 20):
            for index in ("filter", "exact"):
                one = apps.bifocal(df, df, percent / 100, 4, p, _sampled("r", percent), _sampled("s", percent), index)
                out.append(one.select(F.lit(percent).alias("percent"), F.lit(index).alias("index"), "estimate"))
        true = filters.key_counts(df).agg(F.sum(F.col("f") * F.col("f")).alias("true_size"))
        error = F.round(F.abs(F.col("estimate") - F.col("true_size")) / F.col("true_size"), 6)
        return functools.reduce(DataFrame.unionByName, out).crossJoin(true).withColumn("relative_error", error)


for _i in ("filter", "exact"):
    _f = "SELECT key, est AS f FROM (" + _ms_sql("part")[3] + ")" if _i == "filter" else _ms_sql("part")[0]

    @query(f"frequency_index_{_i}", f"SELECT p_partkey AS key, coalesce(f, 0) AS f FROM part LEFT JOIN ({_f}) ON p_partkey = key")
    def _(spark, sf, index=_i):
        """What any join that looks up frequencies needs: the number of rows of every part, by a filter or exactly."""
        probe = tables.table(spark, sf, "part").select(F.col("p_partkey").alias("key"))
        df = keys(spark, sf, "part")
        return apps.frequency(probe, df, sized(df, "part"), index)


@query("frequency_profile", f"SELECT length({codes.bits_sql('est')}) - 1 AS bin, count(*) AS n_keys, sum(est)::BIGINT AS sum_est FROM ({_ms_sql('word')[3]}) GROUP BY 1")
def _(spark, sf):
    counts, p, cells = _ms(spark, sf, "word")
    return apps.profile(counts, cells, p)


@query("histogram_error", measures.accuracy_sql("SELECT key, f, avg(f) OVER (PARTITION BY floor(key / 50)) AS est FROM (" + sql.counts(sql.KEYS["part"]) + ")"))
def _(spark, sf):
    return measures.accuracy(apps.bucket_histogram(keys(spark, sf, "part"), 50))


@query("range_count_dyadic", "SELECT count(*) AS f, true AS not_below, true AS near FROM lineitem WHERE l_partkey BETWEEN 13 AND 97")
def _(spark, sf):
    """The exact count, whether the estimate is not below it, and whether it is at most a hundredth above. The filter has
    1 << 16 counters or more: a node of the range errs with a probability of one in a million, however many nodes there are."""
    df = keys(spark, sf, "part")
    p = FilterParams.for_load(apps.range_nodes(df, 12).count(), gamma=load_for_error(1e-6, 5), family="xx")
    p = replace(p, m=max(1 << 16, p.m))
    est = apps.range_count(spark, apps.range_filters(df, p, 12), p, 13, 97, 12)
    exact = df.where("key BETWEEN 13 AND 97").agg(F.count(F.lit(1)).alias("f"))
    return est.crossJoin(exact).select("f", (F.col("est") >= F.col("f")).alias("not_below"), (F.col("est") <= 1.01 * F.col("f") + 1).alias("near"))


# Workloads --------------------------------------------------------------------------------------------------------------

T1 = [(10 * i + j, d, g, 5, 0.5, 0.5) for i, d in enumerate(("z0.5", "part", "word")) for j, g in enumerate((1.0, 0.83, 0.7, 0.625, 0.5))]
#: Table 2: the extra memory, and the hash functions with which minimum selection makes use of it.
EXTRA = ((1.0, 10), (0.5, 7), (0.33, 6), (0.25, 6), (0.2, 6), (0.1, 5))
T2 = [(10 * i + j, d, 0.7, 5, 0.5, x) for i, d in enumerate(("z0.5", "part", "word")) for j, (x, _) in enumerate(EXTRA)]
#: The filters that take the extra memory themselves: loads n * k / (m * (1 + extra)).
T2_LARGER = [(10 * i + j, d, 0.7 * k / 5 / (1 + x), k, 0.5, 0.5) for i, d in enumerate(("z0.5", "part", "word")) for j, (x, k) in enumerate(EXTRA)]
SKEW = [(i, d, 0.7, 5, 1 / 3, 0.0) for i, d in enumerate(("z0.0", "z0.4", "z0.8", "z1.2", "z1.6", "z2.0", "part", "word"))]
GAMMAS, MOST = (0.12, 0.25, 0.5, 0.7, 1.0, 1.5, 2.0), 9
GAMMA = {d: [(i, d, g, 5, 1 / 3, 0.0) for i, g in enumerate(GAMMAS)] for d in ("z0.5", "part", "cust")}
KS = {d: [(i, d, 0.7, k, 1 / 3, 0.0) for i, k in enumerate(range(1, MOST))] for d in ("z0.5", "part")}
SPLIT = [(i, "z0.5", 0.7, 5, s, 0.0) for i, s in enumerate((0.2, 0.25, 0.33, 0.5))]
SIZES = [(i, d, 0.7, 5, 1 / 3, 0.0) for i, d in enumerate(("z0.5/8", "z0.5/4", "z0.5/2", "z0.5"))]

_ALL = ("ms", "mi", "rm")
for _name, _rows, _which, _blocked in (
    ("table1_rows", T1, ("ms", "rm"), False), ("table2_rows", T2, ("ms", "rm"), False), ("table2_larger_ms", T2_LARGER, ("ms",), False),
    ("sweep_skew", SKEW, _ALL, True), ("sweep_gamma", GAMMA["z0.5"], _ALL, True), ("sweep_gamma_part", GAMMA["part"], _ALL, True),
    ("sweep_gamma_cust", GAMMA["cust"], _ALL, True), ("sweep_k", KS["z0.5"], _ALL, True), ("sweep_k_part", KS["part"], _ALL, True),
    ("sweep_split", SPLIT, ("rm",), True), ("sweep_occurrences", SIZES, _ALL, True),
):

    @query(_name, sweeps.run_sql(_rows, _which, blocked=_blocked))
    def _(spark, sf, rows=_rows, which=_which, blocked=_blocked):
        return sweeps.run(spark, sf, rows, which, blocked=blocked)


@query("table2_ratio", f"""SELECT a.cfg, a.data, a.k, b.error_ratio AS ms_error, a.error_ratio AS rm_error, round(b.error_ratio / nullif(a.error_ratio, 0), 4) AS ratio
  FROM ({sweeps.run_sql(T2, ('rm',), blocked=False)}) a JOIN ({sweeps.run_sql(T2_LARGER, ('ms',), blocked=False)}) b USING (cfg)""")
def _(spark, sf):
    """Error of minimum selection with the extra memory over that of the recurring minimum; above 1 favours the latter."""
    a = sweeps.run(spark, sf, T2, ("rm",), blocked=False)
    b = sweeps.run(spark, sf, T2_LARGER, ("ms",), blocked=False).select(F.col("cfg").alias("_c"), F.col("error_ratio").alias("ms_error"))
    ratio = F.round(F.col("ms_error") / F.nullif(F.col("error_ratio"), F.lit(0.0)), 4)
    return a.join(b, F.col("cfg") == F.col("_c")).select("cfg", "data", "k", "ms_error", F.col("error_ratio").alias("rm_error"), ratio.alias("ratio"))


_T1_SQL = sweeps.run_sql(T1, ("rm",), blocked=False)


@query("table1_formulas", f"""SELECT cfg, data, gamma, round(eb, 6) AS e_b, p_recurring, p_error_recurring, round(gs, 6) AS gamma_s, round(es, 9) AS e_b_s, round(erm, 9) AS e_rm, round(eb / nullif(erm, 0), 3) AS gain FROM (
  SELECT *, p_recurring * p_error_recurring + (1 - p_recurring) * es AS erm FROM (SELECT *, pow(1 - exp(-gs), 5) AS es FROM (
    SELECT *, pow(1 - exp(-gamma), 5) AS eb, gamma * (1 - p_recurring) * 2 AS gs FROM ({_T1_SQL}))))""")
def _(spark, sf):
    """What follows in closed form from the measured shares of table1_rows."""
    rows = sweeps.run(spark, sf, T1, ("rm",), blocked=False).select("cfg", "data", "gamma", "p_recurring", "p_error_recurring")
    e_b = F.pow(1 - F.exp(-F.col("gamma")), 5)
    gs = F.col("gamma") * (1 - F.col("p_recurring")) * 2
    es = F.pow(1 - F.exp(-gs), 5)
    erm = F.col("p_recurring") * F.col("p_error_recurring") + (1 - F.col("p_recurring")) * es
    return rows.select("cfg", "data", "gamma", F.round(e_b, 6).alias("e_b"), "p_recurring", "p_error_recurring", F.round(gs, 6).alias("gamma_s"), F.round(es, 9).alias("e_b_s"), F.round(erm, 9).alias("e_rm"), F.round(e_b / F.nullif(erm, F.lit(0.0)), 3).alias("gain"))


_SKEWS = (0.0, 0.4, 0.8, 1.2, 1.6, 2.0)


def _natural(spark, sf):
    """cfg, key, o: users by event and customers by order."""
    natural = (("events", "user_id", "event_id"), ("orders", "o_custkey", "o_orderkey"))
    every = [tables.table(spark, sf, t).select(F.lit(len(_SKEWS) + i).alias("cfg"), F.col(k).alias("key"), F.col(o).cast("long").alias("o")) for i, (t, k, o) in enumerate(natural)]
    return functools.reduce(DataFrame.unionByName, every)


def _gone_after(key):
    """The phase after which a key is deleted, if it is one of the five."""
    return F.pmod(F.xxhash64(key), F.lit(20))


def _phases(spark, sf, deletions=True):
    """Five rounds of insertions, each followed by the deletion of all occurrences so far of one key in twenty: natural keys as
    events, and the Zipf keys of lineitem in the order of a digest in pieces."""
    df = _natural(spark, sf).withColumn("phase", F.col("o") % 5)
    ins = df.select("cfg", "key", (F.col("phase") * (1 << 42) + F.col("o")).alias("seq"), F.lit(1).alias("w"))
    gone = df.withColumn("at", _gone_after("key")).where("at < 5 AND phase <= at")
    gone = gone.select("cfg", "key", (F.col("at") * (1 << 42) + (1 << 41) + F.col("o")).alias("seq"), F.lit(-1).alias("w"))
    lines = tables.table(spark, sf, "lineitem").select(tables.line_digest().alias("d"))
    lines = lines.select(F.conv(F.substring("d", 9, 10), 16, 10).cast("long").alias("o"), tables.digits(F.col("d"), 1).alias("u"))
    zipf = {i: tables.zipf_rank(F.col("u").cast("double") / 4294967296.0, t, 1000) for i, t in enumerate(_SKEWS)}
    pieces = sweeps.packed(lines, {i: (key, _gone_after(key)) for i, key in zipf.items()}, 5, deletions)
    return ins.unionByName(gone) if deletions else ins, pieces


@query("sweep_delete")
def _(spark, sf):
    events, pieces = _phases(spark, sf)
    return sweeps.ordered_run(events, pieces=pieces)


@query("sweep_insert_order")
def _(spark, sf):
    events, pieces = _phases(spark, sf, deletions=False)
    return sweeps.ordered_run(events, pieces=pieces)


@query("sweep_window")
def _(spark, sf):
    """Windows of the last fifth of 100,000 Zipf keys, of the events and of the orders."""
    every = [tables.zipf_range(spark, t, 1000, 100_000, i).select(F.lit(i).alias("cfg"), "key", "seq") for i, t in enumerate(_SKEWS)]
    every += [tables.table(spark, sf, t).select(F.lit(len(_SKEWS) + i).alias("cfg"), F.col(k).alias("key"), F.col(o).cast("long").alias("seq")) for i, (t, k, o) in enumerate((("events", "user_id", "event_id"), ("orders", "o_custkey", "o_orderkey")))]
    return sweeps.ordered_run(functools.reduce(DataFrame.unionByName, [_last_fifth(x) for x in every]))


def _last_fifth(df: DataFrame) -> DataFrame:
    """The insertions and deletions of a window of a fifth of the places."""
    top = df.agg(F.floor(F.max("seq") / 5).cast("long").alias("_size"), F.max("seq").alias("_top"))
    both = df.crossJoin(F.broadcast(top))
    ins = both.select("cfg", "key", (F.col("seq") * 2 + 1).alias("seq"), F.lit(1).alias("w"))
    out = both.where(F.col("seq") + F.col("_size") <= F.col("_top"))
    return ins.unionByName(out.select("cfg", "key", ((F.col("seq") + F.col("_size")) * 2).alias("seq"), F.lit(-1).alias("w")))


@query("nonmember_probes", f"SELECT count(*) AS probes, count(*) FILTER (est > 0) AS wrong FROM ({sql.estimates('SELECT o_orderkey AS key FROM orders ANTI JOIN lineitem ON o_orderkey = l_orderkey', _LO, _OP, _OM)})")
def _(spark, sf):
    r, s, p = _join_sides(spark, sf)
    probe = r.join(s, F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select(F.col("o_orderkey").alias("key"))
    return filters.estimate(probe, filters.build(s, p, "l_orderkey"), p).agg(F.count(F.lit(1)).alias("probes"), F.count_if(F.col("est") > 0).alias("wrong"))


@query("exact_counts_part", sql.counts(sql.KEYS["part"]))
def _(spark, sf):
    return filters.key_counts(keys(spark, sf, "part"))
