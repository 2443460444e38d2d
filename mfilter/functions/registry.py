"""The methods as SQL functions: scalar, grouped build and table function."""

from __future__ import annotations

import hashlib
import struct

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..codec import packed
from . import codes
from .params import FilterParams

#: Counters of a filter that may travel with a function.
CELLS = 1 << 20


def _spark_hash(value: int | str, seed: int, kind: str) -> int:
    """The JVM's 64-bit hash of one value, unsigned. kind: i (32 bits), q (64 bits) or s (text)."""
    raw = value.encode() if kind == "s" else struct.pack("<" + kind, value)
    return xxhash.xxh64_intdigest(raw, seed=seed)


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def _digits(text: str, part: int) -> int:
    return int(hashlib.md5(text.encode()).hexdigest()[8 * part : 8 * part + 8], 16)


def _place(key: int | str, p: FilterParams) -> list[int]:
    """Distinct positions of one whole number or text, as the column form has them."""
    kind = "s" if isinstance(key, str) else "q"
    if p.family == "xx":
        one, two = (_spark_hash(key, _spark_hash(s, 42, "i"), kind) for s in (p.seed, p.seed + 7))
        hashes = [one, two | 1] + [_spark_hash(i, _spark_hash(_signed(one), 42, "q"), "i") for i in range(2, p.k)]
        slots = [_signed(h) % p.m for h in hashes[: p.k]]
        block = _signed(_spark_hash(key, _spark_hash(p._block_seed - 1, 42, "i"), kind)) % p.blocks
    else:
        if p.family == "md5":
            slots = [_digits(f"{p.seed}:{i // 4}:{key}", i % 4) % p.m for i in range(p.k)]
        else:
            v = float(key)
            slots = [int(np.floor(p.m * (a * v - np.floor(a * v)))) for a in p.alphas]
        block = _digits(f"{p._block_seed}:block:{key}", 0) % p.blocks
    base = block * p.m if p.blocks > 1 else 0
    return list(dict.fromkeys(base + s for s in slots))


def positions(values: pd.Series, params: FilterParams) -> pd.Series:
    """Positions of keys, for callers that hold no column expression: whole numbers, texts too unless the family is frac; null
    has none."""
    if params.family == "frac" and params.blocks == 1 and not values.hasnans:
        v = values.astype("float64").to_numpy()
        columns = [(params.m * (a * v - np.floor(a * v))).astype("int64") for a in params.alphas]
        return pd.Series([list(dict.fromkeys(row)) for row in zip(*(c.tolist() for c in columns))], dtype=object)
    whole = lambda x: x if isinstance(x, str) else int(x)
    return pd.Series([None if pd.isna(x) else _place(whole(x), params) for x in values], dtype=object)


def register(spark: SparkSession, params: FilterParams, cells: DataFrame | None = None) -> None:
    """mf_positions(key), mf_elias(n), mf_elias_decode(text), mf_steps(n), mf_steps_decode(text), the table functions
    mf_cells(cells) and mf_items(the stored columns of a block, from base to n_counters), and, with the counters of a filter of
    at most CELLS counters, mf_estimate(key)."""

    @F.pandas_udf("array<long>")
    def mf_positions(key: pd.Series) -> pd.Series:
        return positions(key, params)

    @F.pandas_udf("string")
    def mf_elias(n: pd.Series) -> pd.Series:
        return n.map(lambda x: codes.encode_elias(int(x)))

    @F.pandas_udf("long")
    def mf_elias_decode(text: pd.Series) -> pd.Series:
        return text.map(lambda x: codes.decode_elias(x)[0])

    @F.pandas_udf("string")
    def mf_steps(n: pd.Series) -> pd.Series:
        return n.map(lambda x: codes.encode_steps(int(x), (0, 0)))

    @F.pandas_udf("long")
    def mf_steps_decode(text: pd.Series) -> pd.Series:
        return text.map(lambda x: codes.decode_steps(x, (0, 0))[0])

    @F.udtf(returnType="pos long, cnt long")
    class Cells:
        def eval(self, cells: list):
            for i, c in enumerate(cells):
                if c:
                    yield i, c

    @F.udtf(returnType="slot long, cnt long")
    class Items:
        def eval(self, base, base_bits, c1, c2, codes_, code_bits, table, n_counters):
            block = packed.Block(base, base_bits, c1, c2, codes_, code_bits, table, n_counters)
            yield from enumerate(block.all())

    for f in (mf_positions, mf_elias, mf_elias_decode, mf_steps, mf_steps_decode):
        spark.udf.register(f.__name__ if hasattr(f, "__name__") else f.func.__name__, f)
    spark.udtf.register("mf_cells", Cells)
    spark.udtf.register("mf_items", Items)
    if cells is None:
        return
    size = params.m * params.blocks
    if size > CELLS:
        raise ValueError(f"a filter of {size} counters is too large for a function; use filters.estimate")
    dense = np.zeros(size, np.int64)
    for r in cells.collect():  # at most CELLS rows
        dense[r["pos"]] = r["cnt"]
    held = spark.sparkContext.broadcast(dense)

    @F.pandas_udf("long")
    def mf_estimate(key: pd.Series) -> pd.Series:
        all_cells = held.value
        return positions(key, params).map(lambda p: None if p is None else int(all_cells[p].min()))

    spark.udf.register("mf_estimate", mf_estimate)


def build_groups(df: DataFrame, group: str, params: FilterParams) -> DataFrame:
    """One dense filter per group: group, cells. Sums per position first, so a group's rows never meet in one task."""
    cells = df.where(F.col("key").isNotNull()).select(group, F.explode(params.positions(F.col("key"))).alias("pos"))
    cells = cells.groupBy(group, "pos").agg(F.count(F.lit(1)).alias("cnt"))

    def dense(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        out = [0] * (params.m * params.blocks)
        for p, c in zip(pdf.pos, pdf.cnt):
            out[p] = int(c)
        return pd.DataFrame([(key[0], out)], columns=[group, "cells"])

    kind = dict(df.dtypes)[group]
    return cells.groupBy(group).applyInPandas(dense, f"{group} {kind}, cells array<long>")
