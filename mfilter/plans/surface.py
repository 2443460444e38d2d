"""Queries of the operators around the methods: scans, predicates, joins, aggregates, windows, sets, functions, streams."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.params import FilterParams
from ..operators import filters
from ..sources.tables import WORD, work_folder
from ..streaming import streams
from . import sql

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "pages", "conversations")


def t(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


def query(name: str, oracle: str | None = None):
    def add(f):
        QUERIES[name] = f
        if oracle is not None:
            ORACLES[name] = oracle
        return f

    return add


def both(name: str, text: str, oracle: str | None = None) -> None:
    """A query that is one statement, the same in both engines unless another form is given."""

    def run(spark, sf):
        return spark.sql(text, **{n: t(spark, sf, n) for n in TABLES if "{" + n + "}" in text})

    query(name, oracle or text.replace("{", "").replace("}", ""))(run)


# Sources ------------------------------------------------------------------------------------------------------------

both("op_scan_project_lineitem", "SELECT l_orderkey, l_partkey, l_quantity FROM {lineitem} WHERE l_quantity < 5")
for _fmt in ("csv", "json", "orc"):

    @query(f"op_scan_{_fmt}_roundtrip", "SELECT n_nationkey, n_name, n_regionkey FROM nation")
    def _(spark, sf, fmt=_fmt):
        path = f"{work_folder(spark)}"
        df = t(spark, sf, "nation")
        df.write.format(fmt).option("header", True).save(path)
        return spark.read.format(fmt).schema(df.schema).option("header", True).load(path)


@query("op_scan_text_roundtrip", "SELECT n_name AS value FROM nation")
def _(spark, sf):
    path = work_folder(spark)
    t(spark, sf, "nation").select("n_name").write.text(path)
    return spark.read.text(path)


@query("op_store_bucketed_filter", "SELECT 0::BIGINT AS different")
def _(spark, sf):
    """A filter stored in partitions of block ranges with its parameters beside it, and read back."""
    p = FilterParams(2048, 5, seed=5, blocks=16)
    cells = filters.build(t(spark, sf, "lineitem"), p, "l_partkey")
    path = work_folder(spark)
    cells.withColumn("part", F.floor(F.col("pos") / (4 * p.m))).repartition("part").write.partitionBy("part").parquet(f"{path}/cells")
    spark.createDataFrame([(p.to_json(),)], "value string").write.text(f"{path}/params")
    again = FilterParams.from_json(spark.read.text(f"{path}/params").first()[0])
    p.require_compatible(again)
    left = cells.unionByName(spark.read.parquet(f"{path}/cells").select("pos", (-F.col("cnt")).alias("cnt")))
    return left.groupBy("pos").agg(F.sum("cnt").alias("d")).agg(F.count_if(F.col("d") != 0).alias("different"))


# Predicates and expressions -------------------------------------------------------------------------------------------

both("op_filter_compound", "SELECT l_orderkey, l_linenumber, l_quantity FROM {lineitem} WHERE (l_quantity >= 30 AND l_discount < 0.05) OR NOT (l_returnflag <> 'R')")
both("op_filter_in_like_between", "SELECT p_partkey, p_brand FROM {part} WHERE p_size BETWEEN 5 AND 20 AND (p_brand LIKE '%1%' OR p_type IN ('x', 'y') OR p_name IS NOT NULL)")
both("op_case_when", "SELECT l_returnflag, CASE WHEN l_quantity < 10 THEN 'low' WHEN l_quantity < 30 THEN 'mid' ELSE 'high' END AS band, count(*) AS n FROM {lineitem} GROUP BY 1, 2")

# Joins ------------------------------------------------------------------------------------------------------------------

for _h, _l, _r, _on in (("broadcast", "customer", "nation", ("c_nationkey", "n_nationkey")), ("merge", "orders", "lineitem", ("o_orderkey", "l_orderkey")), ("shuffle_hash", "orders", "lineitem", ("o_orderkey", "l_orderkey"))):

    @query(f"op_join_inner_{_h}", f"SELECT {_on[0]}, count(*) AS n FROM {_l} JOIN {_r} ON {_on[0]} = {_on[1]} GROUP BY 1")
    def _(spark, sf, h=_h, a=_l, b=_r, on=_on):
        return t(spark, sf, a).join(t(spark, sf, b).hint(h), F.col(on[0]) == F.col(on[1])).groupBy(on[0]).agg(F.count(F.lit(1)).alias("n"))


for _how in ("left", "right", "full"):
    both(f"op_join_{_how}", f"SELECT o_orderkey, l_orderkey, l_linenumber FROM {{orders}} {_how.upper()} JOIN (SELECT * FROM {{lineitem}} WHERE l_quantity > 45) x ON o_orderkey = l_orderkey")
both("op_join_semi", "SELECT o_orderkey FROM {orders} LEFT SEMI JOIN {lineitem} ON o_orderkey = l_orderkey", "SELECT o_orderkey FROM orders SEMI JOIN lineitem ON o_orderkey = l_orderkey")
both("op_join_anti", "SELECT o_orderkey FROM {orders} LEFT ANTI JOIN {lineitem} ON o_orderkey = l_orderkey", "SELECT o_orderkey FROM orders ANTI JOIN lineitem ON o_orderkey = l_orderkey")
both("op_join_cross", "SELECT r_name, n_name FROM {region} CROSS JOIN {nation}")


@query("op_join_range_price", "SELECT lo, count(*) AS n FROM part JOIN (VALUES (1, 10), (5, 15), (20, 45)) v(lo, hi) ON p_size >= lo AND p_size < hi GROUP BY 1")
def _(spark, sf):
    v = spark.createDataFrame([(1, 10), (5, 15), (20, 45)], "lo int, hi int")
    return t(spark, sf, "part").join(F.broadcast(v), (F.col("p_size") >= F.col("lo")) & (F.col("p_size") < F.col("hi"))).groupBy("lo").agg(F.count(F.lit(1)).alias("n"))


@query("op_join_interval_events", "SELECT a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def _(spark, sf):
    """Pairs within an hour, by hour buckets: an equi-join on user and bucket, each event also standing in the next one."""
    e = t(spark, sf, "events").select("event_id", "user_id", "ts").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    hour = 3_600_000_000
    a = e.select(F.col("event_id").alias("first_id"), F.col("user_id").alias("u"), F.col("us").alias("us1"), F.explode(F.array(F.floor(F.col("us") / hour), F.floor(F.col("us") / hour) + 1)).alias("h"))
    b = e.select(F.col("event_id").alias("second_id"), "user_id", F.col("us").alias("us2"), F.floor(F.col("us") / hour).alias("hb"))
    near = (F.col("u") == F.col("user_id")) & (F.col("h") == F.col("hb")) & (F.col("us2") > F.col("us1")) & (F.col("us2") <= F.col("us1") + hour)
    return a.join(b, near).select("first_id", "second_id")


@query("op_join_asof", "SELECT o.o_orderkey, (SELECT max(e.event_id) FROM events e WHERE e.user_id = o.o_custkey AND e.event_id <= o.o_orderkey) AS event_id FROM orders o")
def _(spark, sf):
    """The newest event at or before each order, on a shared axis, by one window over the union."""
    o = t(spark, sf, "orders").select(F.col("o_custkey").alias("k"), F.col("o_orderkey").alias("at"), F.lit(1).alias("side"), F.lit(None).cast("long").alias("e"), "o_orderkey")
    e = t(spark, sf, "events").select(F.col("user_id").alias("k"), F.col("event_id").alias("at"), F.lit(0).alias("side"), F.col("event_id").alias("e"), F.lit(None).cast("long").alias("o_orderkey"))
    w = Window.partitionBy("k").orderBy("at", "side").rowsBetween(Window.unboundedPreceding, 0)
    return o.unionByName(e).withColumn("event_id", F.last("e", ignorenulls=True).over(w)).where("side = 1").select("o_orderkey", "event_id")


# Aggregates ---------------------------------------------------------------------------------------------------------------

both("op_agg_hash", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_extendedprice), 2) AS total, round(avg(l_discount), 6) AS disc, min(l_quantity) AS least, max(l_quantity) AS most, round(stddev_samp(l_quantity), 6) AS dev FROM {lineitem} GROUP BY 1, 2")
both("op_agg_distinct", "SELECT o_orderpriority, count(DISTINCT o_custkey) AS n FROM {orders} GROUP BY 1")
both("op_agg_having", "SELECT l_partkey, count(*) AS n FROM {lineitem} GROUP BY 1 HAVING count(*) > 35")
both("op_agg_filter_clause", "SELECT l_suppkey, count(*) FILTER (WHERE l_returnflag = 'R') AS n_r, sum(l_quantity) FILTER (WHERE l_linestatus = 'O') AS q_o FROM {lineitem} GROUP BY 1")


@query("op_agg_max_by", "SELECT o_custkey, max_by(o_totalprice, o_orderkey) AS newest FROM orders GROUP BY 1")
def _(spark, sf):
    return t(spark, sf, "orders").groupBy("o_custkey").agg(F.max_by("o_totalprice", "o_orderkey").alias("newest"))


@query("op_agg_approx_distinct", "SELECT count(DISTINCT o_custkey) AS n, true AS near FROM orders")
def _(spark, sf):
    """The exact number, and whether the sketch comes within a tenth of it."""
    both_ = t(spark, sf, "orders").agg(F.count_distinct("o_custkey").alias("n"), F.approx_count_distinct("o_custkey", 0.02).alias("a"))
    return both_.select("n", (F.abs(F.col("a") - F.col("n")) <= 0.1 * F.col("n")).alias("near"))


both("op_grouping_sets", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM {lineitem} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
both("op_cube", "SELECT l_returnflag, l_linestatus, grouping_id(l_returnflag, l_linestatus) AS g, count(*) AS n FROM {lineitem} GROUP BY CUBE (l_returnflag, l_linestatus)")
both("op_rollup", "SELECT l_returnflag, l_linestatus, sum(l_quantity) AS q FROM {lineitem} GROUP BY ROLLUP (l_returnflag, l_linestatus)")


@query("op_pivot_types", "SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS view FROM events GROUP BY 1")
def _(spark, sf):
    return t(spark, sf, "events").groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).na.fill(0)


# Windows --------------------------------------------------------------------------------------------------------------------

both("op_window_rank", "SELECT o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rn, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS rk, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS dr FROM {orders}")
both("op_window_lag_lead", "SELECT event_id, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts) AS before, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts) AS after FROM {events}")
both("op_window_running_sum", "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 2) AS total FROM {orders}")
both("op_window_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 500 PRECEDING AND CURRENT ROW) AS n FROM {events}")
both("op_window_ntile", "SELECT o_orderkey, ntile(4) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS q, first_value(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS f FROM {orders}")
both("op_topk_global", "SELECT o_orderkey, o_totalprice FROM {orders} ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
both("op_topk_per_group", "SELECT * FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rn FROM {orders}) x WHERE rn <= 3")
both("op_sort_multi", "SELECT n_name, n_regionkey FROM {nation} ORDER BY n_regionkey DESC, n_name")

# Sets -----------------------------------------------------------------------------------------------------------------------

_SETS = (("union_all", "UNION ALL"), ("union_distinct", "UNION"), ("intersect", "INTERSECT"), ("intersect_all", "INTERSECT ALL"), ("except", "EXCEPT"), ("except_all", "EXCEPT ALL"))
for _n, _o in _SETS:
    both(f"op_{_n}", f"SELECT o_custkey AS k FROM {{orders}} {_o} SELECT user_id AS k FROM {{events}}")

# Functions ------------------------------------------------------------------------------------------------------------------

both("op_string_words", f"SELECT key, count(*) AS n FROM (SELECT explode(regexp_extract_all(lower(text), '{WORD}', 0)) AS key FROM {{documents}}) x GROUP BY 1", f"SELECT key, count(*) AS n FROM (SELECT unnest(regexp_extract_all(lower(text), '{WORD}')) AS key FROM documents) GROUP BY 1")
both("op_string_lines", "SELECT key, count(*) AS n FROM (SELECT explode(split(text, '\\n')) AS key FROM {documents}) x WHERE key <> '' GROUP BY 1", "SELECT key, count(*) AS n FROM (SELECT unnest(string_split(text, chr(10))) AS key FROM documents) WHERE key <> '' GROUP BY 1")
both("op_url_host", "SELECT regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host, count(*) AS n FROM {pages} GROUP BY 1")
both("op_string_functions", "SELECT n_name, lower(n_name) AS lo, substr(n_name, 1, 3) AS s3, length(n_name) AS n, md5(n_name) AS h, lpad(n_name, 20, '*') AS p, instr(n_name, 'A') AS a FROM {nation}")
both("op_date_bucket", "SELECT date_trunc('month', o_orderdate) AS m, count(*) AS n FROM {orders} GROUP BY 1")
both("op_date_diff", "SELECT o_orderkey, datediff(CAST(l_shipdate AS DATE), CAST(o_orderdate AS DATE)) AS days FROM {orders} JOIN {lineitem} ON o_orderkey = l_orderkey", "SELECT o_orderkey, date_diff('day', o_orderdate::DATE, l_shipdate::DATE) AS days FROM orders JOIN lineitem ON o_orderkey = l_orderkey")
both("op_math_bits", "SELECT l_orderkey, l_linenumber, floor(l_extendedprice / 7) AS f, round(log2(l_quantity + 1), 6) AS lg, round(sqrt(l_extendedprice), 6) AS sq, greatest(l_quantity, 25) AS g, l_orderkey & 5 AS b FROM {lineitem}")


@query("op_array_hof", "SELECT l_orderkey, list_sum([q FOR q IN list(l_quantity) IF q > 10]) AS big, list_min(list(l_quantity)) AS least FROM lineitem GROUP BY 1")
def _(spark, sf):
    a = t(spark, sf, "lineitem").groupBy("l_orderkey").agg(F.collect_list("l_quantity").alias("q"))
    big = F.filter("q", lambda x: x > 10)
    return a.select("l_orderkey", F.when(F.size(big) > 0, F.aggregate(big, F.lit(0.0), lambda s, x: s + x)).alias("big"), F.array_min("q").alias("least"))


@query("op_map_counts", "SELECT user_id, count(*) FILTER (event_type = 'click') AS clicks, count(DISTINCT event_type) AS kinds FROM events GROUP BY 1")
def _(spark, sf):
    c = t(spark, sf, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))
    m = c.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.coalesce(F.try_element_at("m", F.lit("click")), F.lit(0)).alias("clicks"), F.size("m").cast("long").alias("kinds"))


both("op_json_prop", "SELECT CAST(get_json_object(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM {events} GROUP BY 1", "SELECT json_extract(props, '$.k')::BIGINT AS k, count(*) AS n FROM events GROUP BY 1")
both("op_sample_hash", "SELECT l_orderkey, l_linenumber FROM {lineitem} WHERE CAST(conv(substr(md5(CAST(l_orderkey AS STRING)), 1, 8), 16, 10) AS BIGINT) % 20 = 0", "SELECT l_orderkey, l_linenumber FROM lineitem WHERE ('0x' || substr(md5(l_orderkey::VARCHAR), 1, 8))::BIGINT % 20 = 0")


@query("op_composite_key", "SELECT count(*) AS n, sum(f)::BIGINT AS total FROM (SELECT count(*) AS f FROM lineitem GROUP BY l_partkey, l_suppkey)")
def _(spark, sf):
    c = t(spark, sf, "lineitem").groupBy(F.struct("l_partkey", "l_suppkey").alias("key")).agg(F.count(F.lit(1)).alias("f"))
    return c.agg(F.count(F.lit(1)).alias("n"), F.sum("f").alias("total"))


# Time windows -----------------------------------------------------------------------------------------------------------------

both("op_tumbling", "SELECT w.start AS start, n FROM (SELECT window(ts, '1 day') AS w, count(*) AS n FROM {events} GROUP BY 1) x", "SELECT date_trunc('day', ts) AS start, count(*) AS n FROM events GROUP BY 1")
both("op_sliding", "SELECT w.start AS start, n FROM (SELECT window(ts, '1 day', '12 hours') AS w, count(*) AS n FROM {events} GROUP BY 1) x", "SELECT start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 12 HOUR, ts), time_bucket(INTERVAL 12 HOUR, ts) - INTERVAL 12 HOUR]) AS start FROM events) GROUP BY 1")


@query("op_session_windows", """SELECT user_id, count(*) AS n_sessions FROM (SELECT user_id, ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS gap FROM events) WHERE gap IS NULL OR gap >= INTERVAL 6 HOUR GROUP BY 1""")
def _(spark, sf):
    s = t(spark, sf, "events").groupBy("user_id", F.session_window("ts", "6 hours")).agg(F.count(F.lit(1)).alias("n"))
    return s.groupBy("user_id").agg(F.count(F.lit(1)).alias("n_sessions"))


# Functions for SQL ----------------------------------------------------------------------------------------------------------

_P = FilterParams(4096, 5, seed=9)
_CELLS = f"SELECT pos, count(*) AS cnt FROM (SELECT unnest({_P.positions_sql('l_partkey')}) AS pos FROM lineitem) GROUP BY 1"


@query("op_udf_scalar", f"SELECT p_partkey, list_sum({_P.positions_sql('p_partkey')})::BIGINT AS s FROM part")
def _(spark, sf):
    from ..functions import registry

    registry.register(spark, _P)
    return spark.sql("SELECT p_partkey, aggregate(mf_positions(p_partkey), 0L, (a, x) -> a + x) AS s FROM {part}", part=t(spark, sf, "part"))


_EST = sql.estimates("SELECT p_partkey AS key FROM part", _CELLS, _P, str(_P.m))


@query("op_udf_estimate", f"SELECT key AS p_partkey, est FROM ({_EST}) WHERE est >= 20")
def _(spark, sf):
    """A filter in a parameterised statement."""
    from ..functions import registry

    registry.register(spark, _P, filters.build(t(spark, sf, "lineitem"), _P, "l_partkey"))
    return spark.sql("SELECT p_partkey, mf_estimate(p_partkey) AS est FROM {part} WHERE mf_estimate(p_partkey) >= :least", {"least": 20}, part=t(spark, sf, "part"))


@query("op_udf_codes", "SELECT p_partkey, p_size::BIGINT AS by_elias, p_size::BIGINT AS by_steps FROM part")
def _(spark, sf):
    """Codes there and back again."""
    from ..functions import registry

    registry.register(spark, _P)
    return spark.sql("SELECT p_partkey, mf_elias_decode(mf_elias(p_size)) AS by_elias, mf_steps_decode(mf_steps(p_size)) AS by_steps FROM {part}", part=t(spark, sf, "part"))


@query("op_sink_bucketed", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1")
def _(spark, sf):
    """A table bucketed by its key, which is then counted without an exchange."""
    name = f"mf_{uuid.uuid4().hex}"
    t(spark, sf, "orders").select("o_custkey", "o_orderkey").write.bucketBy(8, "o_custkey").option("path", work_folder(spark)).saveAsTable(name)
    return spark.table(name).groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"))


@query("op_udaf_filter", f"SELECT l_returnflag, sum(cnt)::BIGINT AS total FROM (SELECT l_returnflag, count(*) AS cnt FROM (SELECT l_returnflag, unnest({_P.positions_sql('l_partkey')}) AS pos FROM lineitem) GROUP BY l_returnflag, pos) GROUP BY 1")
def _(spark, sf):
    from ..functions import registry

    groups = registry.build_groups(t(spark, sf, "lineitem").select("l_returnflag", F.col("l_partkey").alias("key")), "l_returnflag", _P)
    return groups.select("l_returnflag", F.aggregate("cells", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"))


@query("op_udtf_cells", _CELLS)
def _(spark, sf):
    from ..functions import registry

    registry.register(spark, _P)
    df = t(spark, sf, "lineitem").select(F.lit("all").alias("g"), F.col("l_partkey").alias("key"))
    registry.build_groups(df, "g", _P).createOrReplaceTempView("mf_filters")
    return spark.sql("SELECT c.pos, c.cnt FROM mf_filters f, LATERAL mf_cells(f.cells) c")


_BLOCKS = FilterParams(512, 5, seed=9, family="md5", blocks=8)


@query("op_udtf_items", f"SELECT pos, count(*) AS cnt FROM (SELECT unnest({_BLOCKS.positions_sql('l_partkey')}) AS pos FROM lineitem) GROUP BY 1")
def _(spark, sf):
    """The counters of stored blocks as rows."""
    from ..codec import packed
    from ..functions import registry

    registry.register(spark, _BLOCKS)
    stored = packed.pack(filters.build_blocks(t(spark, sf, "lineitem"), _BLOCKS, "l_partkey"))
    columns = ", ".join(f"b.{c}" for c in packed.COLUMNS[1:])
    return spark.sql(f"SELECT b.block_id * {_BLOCKS.m} + i.slot AS pos, i.cnt FROM {{blocks}} b, LATERAL mf_items({columns}) i WHERE i.cnt > 0", blocks=stored)


# Streams ------------------------------------------------------------------------------------------------------------------------

_S = FilterParams(1072, 5, seed=12)
_S_SQL = f"SELECT pos, count(*) AS cnt FROM (SELECT unnest({_S.positions_sql('user_id')}) AS pos FROM events) GROUP BY 1"


def _split(spark, sf) -> str:
    """events as ten files in the order of ts."""
    path = work_folder(spark)
    e = t(spark, sf, "events")
    e.repartitionByRange(10, "ts").sortWithinPartitions("ts").write.parquet(path)
    return path


_FIRST = "ts < TIMESTAMP '2024-01-03'"


def _with_late(spark, sf, run) -> None:
    """Runs a stream over all events, then lets the rows of the first days arrive once more and runs it on."""
    path = _split(spark, sf)
    run(path)
    t(spark, sf, "events").where("ts < TIMESTAMP_NTZ '2024-01-03 00:00:00'").write.mode("append").parquet(path)
    run(path)


@query("stream_ms_build", _S_SQL)
def _(spark, sf):
    return streams.run_to_memory(streams.counter_stream(streams.events_stream(spark, _split(spark, sf)), _S), "complete")


@query("stream_batches", _S_SQL)
def _(spark, sf):
    store = work_folder(spark)
    streams.merge_batches(streams.events_stream(spark, _split(spark, sf)), _S, store)
    return streams.read_batches(spark, store)


@query("stream_window_filters", f"SELECT start, pos, count(*) AS cnt FROM (SELECT date_trunc('day', ts) AS start, unnest({_S.positions_sql('user_id')}) AS pos FROM events) GROUP BY 1, 2")
def _(spark, sf):
    """All windows, as in update mode's last state; days are cut in UTC."""
    events = streams.events_stream(spark, _split(spark, sf))
    rows = streams.run_to_memory(streams.window_counters(events, _S, late="40 days"), "update")
    last = rows.groupBy("start", "pos").agg(F.max("cnt").alias("cnt"))
    return last.select(F.col("start").cast("timestamp_ntz").alias("start"), "pos", "cnt")


@query("stream_signed_deltas", f"SELECT pos, count(*) AS cnt FROM (SELECT unnest({_S.positions_sql('user_id')}) AS pos FROM events WHERE event_id % 4 <> 0) GROUP BY 1")
def _(spark, sf):
    """Insertions and, for a quarter of the events, their deletion in the same stream."""
    e = streams.events_stream(spark, _split(spark, sf))
    signs = F.when(F.col("event_id") % 4 == 0, F.array(F.lit(1), F.lit(-1))).otherwise(F.array(F.lit(1)))
    out = streams.run_to_memory(streams.counter_stream(e.withColumn("w", F.explode(signs)), _S, weight="w"), "complete")
    return out.where("cnt <> 0")


@query("stream_late_rows", f"SELECT start, pos, count(*) AS cnt FROM (SELECT date_trunc('day', ts) AS start, unnest({_S.positions_sql('user_id')}) AS pos FROM events) GROUP BY 1, 2")
def _(spark, sf):
    """Filters per day behind a watermark: rows of days that are over change nothing."""
    store, checkpoint = work_folder(spark), work_folder(spark)

    def run(path: str) -> None:
        events = streams.events_stream(spark, path, 1000)
        streams.store_updates(streams.window_counters(events, _S, late="2 hours"), store, checkpoint)

    _with_late(spark, sf, run)
    last = spark.read.parquet(store).groupBy("start", "pos").agg(F.max("cnt").alias("cnt"))
    return last.select(F.col("start").cast("timestamp_ntz").alias("start"), "pos", "cnt")


@query("stream_late_applied", f"SELECT pos, count(*) AS cnt FROM (SELECT unnest({_S.positions_sql('user_id')}) AS pos FROM (SELECT * FROM events UNION ALL SELECT * FROM events WHERE {_FIRST})) GROUP BY 1")
def _(spark, sf):
    """Without a watermark the same rows count, as the counters are free of order."""
    store, checkpoint = work_folder(spark), work_folder(spark)
    _with_late(spark, sf, lambda path: streams.merge_batches(streams.events_stream(spark, path, 1000), _S, store, checkpoint=checkpoint))
    return streams.read_batches(spark, store)


def _alerts_oracle() -> str:
    from . import methods

    return methods.ORACLES["trigger_alerts"]


def _in_parts(spark, sf, run) -> None:
    """Runs a stream on after each of four parts of the events, in the order of ts, has arrived."""
    path, e = work_folder(spark), t(spark, sf, "events")
    cuts = ["2024-01-01", "2024-01-08", "2024-01-15", "2024-01-22", "2100-01-01"]
    for low, high in zip(cuts, cuts[1:]):
        early = F.col("ts") >= F.expr(f"TIMESTAMP_NTZ '{low} 00:00:00'") if low != cuts[0] else F.lit(True)
        e.where(early & (F.col("ts") < F.expr(f"TIMESTAMP_NTZ '{high} 00:00:00'"))).write.mode("append").parquet(path)
        run(streams.events_stream(spark, path, 1000))


@query("stream_trigger", _alerts_oracle())
def _(spark, sf):
    """Alerts over a stream that arrives in four parts, with thresholds that change with time."""
    from . import methods

    store, checkpoint = work_folder(spark), work_folder(spark)
    rules = methods.rules(spark).withColumn("ts_from", F.col("ts_from").cast("timestamp"))
    _in_parts(spark, sf, lambda events: streams.alert_batches(events, rules, methods.TRIG, store, checkpoint))
    found = spark.read.parquet(f"{store}/alerts")
    return found.select("event_id", F.col("ts").cast("timestamp_ntz").alias("ts"), "user_id", "est", "threshold")


_MI = FilterParams(48, 5, seed=13, family="md5", blocks=16)


def _mi_oracle() -> str:
    from . import methods

    return methods._mi_sql(_MI, "SELECT user_id AS key, epoch_us(ts) AS seq, 1 AS w FROM events", False)


@query("stream_minimal_increase", _mi_oracle())
def _(spark, sf):
    """Minimal increase with the counters of each block as state, over a stream in four parts."""
    store, checkpoint = work_folder(spark), work_folder(spark)
    _in_parts(spark, sf, lambda events: streams.store_updates(streams.increase_stream(events, _MI), store, checkpoint))
    last = spark.read.parquet(store).groupBy("block_id").agg(F.max_by("cells", "batch").alias("cells"))
    cells = last.select("block_id", F.posexplode("cells").alias("slot", "cnt")).where("cnt > 0")
    return cells.select((F.col("block_id") * _MI.m + F.col("slot")).alias("pos"), "cnt")


@query("stream_sliding_filters", f"SELECT start, pos, count(*) AS cnt FROM (SELECT unnest([time_bucket(INTERVAL 12 HOUR, ts), time_bucket(INTERVAL 12 HOUR, ts) - INTERVAL 12 HOUR]) AS start, pos FROM (SELECT ts, unnest({_S.positions_sql('user_id')}) AS pos FROM events)) GROUP BY 1, 2")
def _(spark, sf):
    """One filter per sliding window of a day, every twelve hours."""
    store, checkpoint = work_folder(spark), work_folder(spark)
    events = streams.events_stream(spark, _split(spark, sf), 1000)
    streams.store_updates(streams.window_counters(events, _S, late="40 days", slide="12 hours"), store, checkpoint)
    last = spark.read.parquet(store).groupBy("start", "pos").agg(F.max("cnt").alias("cnt"))
    return last.select(F.col("start").cast("timestamp_ntz").alias("start"), "pos", "cnt")
