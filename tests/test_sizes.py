"""Queries on tables with more keys than those of the smallest tables, and the shortened forms of walks against plain ones."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from mfilter import catalogue
from mfilter.codec import packed
from mfilter.codec.string_array import SlackArray
from mfilter.functions.params import FilterParams
from mfilter.operators import filters
from mfilter.plans import sweeps, walks


def test_range_count_is_near_with_many_parts(spark, tmp_path):
    spark.range(60_000).select((F.col("id") % 20_000).alias("l_partkey")).write.parquet(f"{tmp_path}/lineitem.parquet")
    row = catalogue.QUERIES["range_count_dyadic"](spark, str(tmp_path)).first()
    assert (row["f"], row["not_below"], row["near"]) == (255, True, True)


@pytest.mark.parametrize("name", ["sweep_gamma_cust", "sweep_gamma_part", "sweep_k_part"])
def test_sweeps_in_blocks_shuffle_keys_and_no_positions(spark, sf, name):
    plan = catalogue.QUERIES[name](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan and plan.count("Generate explode") <= 1


def test_sweeps_in_blocks_equal_the_joined_form(spark, tmp_path):
    spark.range(9_000).select((F.col("id") * F.col("id") % 3_500).alias("l_partkey")).write.parquet(f"{tmp_path}/lineitem.parquet")
    rows = [(0, "part", 0.7, 5, 1 / 3, 0.0), (1, "part", 2.0, 7, 0.5, 0.5), (2, "part", 1.0, 1, 1 / 3, 0.0)]
    ours, plain = (sorted(map(tuple, f(spark, str(tmp_path), rows).collect()), key=repr) for f in (sweeps.run, sweeps.run_joined))
    assert len(ours) == 9 and ours == plain


@pytest.mark.parametrize("name", ["table1_rows", "table2_rows"])
def test_sweeps_without_blocks_shuffle_keys_and_no_positions(spark, sf, name):
    plan = catalogue.QUERIES[name](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan and plan.count("Generate explode") <= 1


def test_sweeps_without_blocks_equal_the_joined_form(spark, tmp_path):
    spark.range(9_000).select((F.col("id") * F.col("id") % 3_500).alias("l_partkey")).write.parquet(f"{tmp_path}/lineitem.parquet")
    rows = [(0, "part", 0.7, 5, 0.5, 0.5), (1, "part", 2.0, 10, 0.5, 0.1)]
    run = lambda most: sorted(map(tuple, sweeps.run(spark, str(tmp_path), rows, ("ms", "rm"), blocked=False, task_keys=most).collect()), key=repr)
    assert len(run(0)) == 4 and run(0) == run(10_000)


@pytest.mark.parametrize("segment", [128, 1024, 1 << 20])
def test_packed_segments_have_the_bits_of_one_row(spark, segment):
    df = spark.range(40_000).select((F.col("id") * F.col("id") % 997).alias("key"))
    p = FilterParams.exactly_for(df)
    parts = ["base_bits", "coarse_bits", "chunk_bits", "code_bits", "table_bits", "n_counters"]
    sums = lambda x: x.agg(*[F.sum(c).alias(c) for c in parts]).first()
    rows = packed.pack_segments(df, p, segment=segment)
    assert sums(packed.stored_bits(rows)) == sums(packed.stored_bits(packed.pack(filters.build_blocks(df, p))))
    held = sorted(rows.collect(), key=lambda r: r["segment"])
    assert max(r["n_counters"] for r in held) <= segment
    cells = [c for r in held for c in packed.Block(*[held[0]["table"] if n == "table" else r[n] for n in packed.COLUMNS[1:]]).all()]
    assert cells == filters.build_blocks(df, p).first()["cells"]


def test_packed_segments_of_few_keys_hold_the_empty_ones(spark):
    df = spark.range(3).select(F.col("id").alias("key"))
    p = FilterParams(5000, 2)
    rows = packed.pack_segments(df, p, segment=128)
    assert rows.count() == 40 and rows.agg(F.sum("n_counters")).first()[0] == 5000
    assert packed.pack_segments(df.where("key < 0"), p, segment=128).count() == 0


@pytest.mark.parametrize("eps", [0.25, 0.5, 1.0])
@pytest.mark.parametrize("mixed", [False, True])
def test_many_insertions_with_slack_equal_single_ones(eps, mixed):
    rng = np.random.default_rng(5)
    start, slots = rng.integers(0, 400, 256), rng.integers(0, 256, 8000)
    w = np.where(rng.random(8000) < 0.12, -1, 1)
    w = w * rng.integers(1, 4, 8000) if mixed else -np.sort(-w)
    one, many = SlackArray(start, eps), SlackArray(start, eps)
    for i, x in zip(slots.tolist(), w.tolist()):
        one.add(i, x)
    many.add_many(slots, w)
    assert vars(one) == vars(many)


def test_slack_spreads_once_for_many_insertions_that_need_no_room(monkeypatch):
    array, done = SlackArray([1 << 20] * 1024, 0.5), []
    spread = SlackArray._spread
    monkeypatch.setattr(SlackArray, "_spread", lambda self, counters: (done.append(1), spread(self, counters)))
    array.add_many(np.arange(100_000) % 1024, np.ones(100_000, np.int64))
    assert len(done) < 100 < array.refreshes and array.counts()[0] == (1 << 20) + 98


def _phased(rng, n, total, skew, share):
    """Keys and weights of five rounds of insertions, after each of which some keys lose a share of their occurrences."""
    p = np.arange(1, n + 1.0) ** -skew
    key, w, held = [], [], np.zeros(0, np.int64)
    for phase in range(5):
        more = rng.choice(n, total // 5, p=p / p.sum()) + 1
        held = rng.permutation(np.append(held, more))
        out = np.flatnonzero(held % 7 == phase)
        out = out[: int(len(out) * share)]
        key += [more, held[out]]
        w += [np.ones(len(more), np.int64), -np.ones(len(out), np.int64)]
        held = np.delete(held, out)
    return np.concatenate(key), np.concatenate(w)


@pytest.mark.parametrize("chunk", [300, walks.CHUNK])
@pytest.mark.parametrize(("n", "skew", "gamma", "share", "k"), [(1000, 0.0, 0.7, 1, 5), (1000, 0.8, 3.0, 0.5, 5), (200, 2.0, 0.7, 1, 5), (20, 1.6, 1.5, 0.5, 5), (1000, 0.5, 0.7, 1, 2), (800, 0.5, 1.0, 0.5, 3)])
def test_walks_in_chunks_equal_those_one_by_one(monkeypatch, chunk, n, skew, gamma, share, k):
    monkeypatch.setattr(walks, "CHUNK", chunk)
    key, w = _phased(np.random.default_rng(n), n, 10_000, skew, share)
    one, many = (f(key, w, 23, int(n * k / gamma), k, 1 / 3) for f in (sweeps.walk_one_by_one, sweeps.walk_in_chunks))
    assert {k: v.tolist() for k, v in one.items()} == {k: v.tolist() for k, v in many.items()}


def test_packed_streams_equal_their_events_and_are_shuffled_once(spark):
    draws = spark.range(20_000).select((F.xxhash64("id").bitwiseAND(F.lit((1 << 40) - 1))).alias("o"), (F.col("id") * F.col("id") % 977).alias("u"))
    keys = {0: F.col("u") % 700 + 1, 1: F.floor(F.sqrt("u")).cast("long")}
    after = lambda c: c % 20
    pieces = sweeps.packed(draws, {i: (c, after(c)) for i, c in keys.items()}, 5, True)
    assert pieces._jdf.queryExecution().executedPlan().toString().count("Exchange") == 1
    rows = draws.select("o", (F.col("o") % 5).alias("phase"), F.explode(F.array(*[F.struct(F.lit(i).alias("cfg"), c.alias("key")) for i, c in keys.items()])).alias("x")).select("o", "phase", "x.*")
    ins = rows.select("cfg", "key", (F.col("phase") * (1 << 42) + F.col("o")).alias("seq"), F.lit(1).alias("w"))
    gone = rows.where((after(F.col("key")) < 5) & (F.col("phase") <= after(F.col("key"))))
    events = ins.unionByName(gone.select("cfg", "key", (after(F.col("key")) * (1 << 42) + (1 << 41) + F.col("o")).alias("seq"), F.lit(-1).alias("w")))
    got = lambda *a, **b: sorted(map(tuple, sweeps.ordered_run(*a, seeds=(11, 23), **b).collect()), key=repr)
    assert len(got(events)) == 8 and got(events) == got(events.where("false"), pieces=pieces)
