"""Blocks of counters as packed bits with a stored index, and reads from them.

A block's counters stand in their minimal binary forms in one array of bits (base). What it takes to find one is stored
beside them: the coarse offsets of groups (c1), the offsets of chunks in their group (c2), and the counters' lengths
in a prefix code of their own (codes, with the code's table). A read adds two offsets and decodes at most a chunk's
length codes; nothing is rebuilt. A counter has at most 63 bits, so that a group's offsets always fit into c2 and no
group needs a full vector of offsets.
"""

from __future__ import annotations

import heapq
from itertools import count

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.params import FilterParams
from ..operators import filters
from ..sources import tables
from .string_array import SlackArray, StringArrayIndex

PACKED = "block_id long, base binary, base_bits long, c1 binary, c2 binary, codes binary, code_bits long, table binary, n_counters long"
COLUMNS = [c.split()[0] for c in PACKED.split(", ")]
GROUP, CHUNK = 128, 16
#: Counters of a large block that are packed at once.
SEGMENT = 1 << 20
#: Types of the stored offsets: of groups, into the base and the codes; of chunks, likewise.
C1, C2 = np.dtype(">u4"), np.dtype(">u2")


def read_bits(raw: bytes, at: int, n: int) -> int:
    """n bits from bit `at` on, as a number."""
    end = at + n
    part = int.from_bytes(raw[at >> 3 : (end + 7) >> 3], "big")
    return part >> (-end & 7) & ((1 << n) - 1)


def join_bits(values: list[int], lengths: list[int]) -> bytes:
    """The values' bits, each in its length, one after the other."""
    value, length = np.asarray(values, np.int64), np.asarray(lengths, np.int64)
    out = np.zeros(int(length.sum()), np.uint8)
    ends = np.cumsum(length)
    for bit in range(int(length.max(initial=0))):  # the last bits of all values, those before them, and so on
        some = length > bit
        out[ends[some] - 1 - bit] = value[some] >> bit & 1
    return np.packbits(out).tobytes()


def code_lengths(lengths: list[int]) -> dict[int, int]:
    """Length of the prefix code of each symbol, by the frequencies of the symbols."""
    seen, times = np.unique(lengths, return_counts=True)
    return depths(dict(zip(seen.tolist(), times.tolist())))


def depths(times: dict[int, int]) -> dict[int, int]:
    """The same from the frequencies."""
    if len(times) == 1:
        return dict.fromkeys(times, 1)
    order = count()
    heap = [(n, next(order), [s]) for s, n in sorted(times.items())]
    heapq.heapify(heap)
    depth = dict.fromkeys(sorted(times), 0)
    while len(heap) > 1:
        (n1, _, a), (n2, _, b) = heapq.heappop(heap), heapq.heappop(heap)
        for s in a + b:
            depth[s] += 1
        heapq.heappush(heap, (n1 + n2, next(order), a + b))
    return depth


def prefix_codes(depth: dict[int, int]) -> dict[int, tuple[int, int]]:
    """symbol -> (code, its length): codes of equal length follow each other in the order of the symbols."""
    out, code, last = {}, 0, 0
    for n, s in sorted((n, s) for s, n in depth.items()):
        code <<= n - last
        out[s] = (code, n)
        code, last = code + 1, n
    return out


def bit_lengths(cells: np.ndarray) -> np.ndarray:
    """Bits of the plain binary forms; at least one."""
    return np.maximum(1, np.searchsorted(np.int64(1) << np.arange(63), cells, side="right"))


def encode(cells, depth: dict[int, int] | None = None) -> tuple:
    """The stored columns of a block's counters, from base to n_counters. depth: the lengths of the codes, if not those
    that these counters give."""
    cells = np.asarray(cells, np.int64)
    lengths = bit_lengths(cells)
    depth = depth or code_lengths(lengths)
    number, size = np.zeros((2, max(depth) + 1), np.int64)
    for n, (c, bits) in prefix_codes(depth).items():
        number[n], size[n] = c, bits
    sizes = size[lengths]
    starts = np.stack([np.r_[0, np.cumsum(x)[:-1]] for x in (lengths, sizes)], axis=1)
    groups = starts[::GROUP]
    chunks = starts[::CHUNK] - np.repeat(groups, GROUP // CHUNK, axis=0)[: len(starts[::CHUNK])]
    table = bytes(depth.get(n, 0) for n in range(max(depth) + 1))
    return (
        join_bits(cells, lengths), int(lengths.sum()), groups.astype(C1).tobytes(), chunks.astype(C2).tobytes(),
        join_bits(number[lengths], sizes), int(sizes.sum()), table, len(cells),
    )


class Block:
    """Reads of a stored block."""

    def __init__(self, base, base_bits, c1, c2, codes, code_bits, table, n_counters):
        self.base, self.codes, self.n = base, codes, int(n_counters)
        self.c1, self.c2 = np.frombuffer(c1, C1).reshape(-1, 2), np.frombuffer(c2, C2).reshape(-1, 2)
        self.symbols = {v: s for s, v in prefix_codes({s: n for s, n in enumerate(table) if n}).items()}

    def _lengths(self, at: int, times: int) -> list[int]:
        out, code, n = [], 0, 0
        while len(out) < times:
            code, n, at = code << 1 | read_bits(self.codes, at, 1), n + 1, at + 1
            if (code, n) in self.symbols:
                out.append(self.symbols[code, n])
                code = n = 0
        return out

    def count(self, i: int) -> int:
        if not 0 <= i < self.n:
            raise IndexError(i)
        base, code = (int(a) + int(b) for a, b in zip(self.c1[i // GROUP], self.c2[i // CHUNK]))
        *before, own = self._lengths(code, i % CHUNK + 1)
        return read_bits(self.base, base + sum(before), own)

    def all(self) -> list[int]:
        at, out = 0, []
        for n in self._lengths(0, self.n):
            out.append(read_bits(self.base, at, n))
            at += n
        return out


def pack(blocks: DataFrame) -> DataFrame:
    """block_id, cells -> the stored form, PACKED."""

    def run(batches):
        for pdf in batches:
            yield pd.DataFrame([(b, *encode(c)) for b, c in zip(pdf.block_id, pdf.cells)], columns=COLUMNS)

    return blocks.select("block_id", "cells").mapInPandas(run, PACKED)


def pack_segments(df: DataFrame, params: FilterParams, key: str = "key", segment: int = SEGMENT) -> DataFrame:
    """The stored form of a filter of one block of any size, PACKED with `segment`: a row per so many counters, a multiple of
    GROUP, which hold offsets of their own. All are in the prefix code of the whole block, whose table the first row holds, so
    that the components have the bits of the block packed as one row. Only the frequencies of the lengths reach the driver."""
    if params.blocks != 1:
        raise ValueError("the filter has blocks of its own")
    spark, m = df.sparkSession, params.m
    size = lambda i: min(segment, m - i * segment)

    def fill(group: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        cells = np.zeros(size(int(group[0])), np.int64)
        np.add.at(cells, pdf["slot"].to_numpy(), pdf["w"].to_numpy())
        width = next(w for w in (1, 2, 4, 8) if int(cells.max()) < 1 << (8 * w - 1))
        return pd.DataFrame({"segment": [group[0]], "width": [width], "cells": [cells.astype(f"<i{width}").tobytes()]})

    def lengths(batches):
        for pdf in batches:
            for width, raw in zip(pdf.width, pdf.cells):
                seen, times = np.unique(bit_lengths(np.frombuffer(raw, f"<i{width}").astype(np.int64)), return_counts=True)
                yield pd.DataFrame({"length": seen, "n": times})

    rows = filters.spread(filters.key_counts(df, key), params)
    rows = rows.select(F.floor(F.col("pos") / segment).cast("long").alias("segment"), (F.col("pos") % segment).alias("slot"), "w")
    held = tables.written(rows.groupBy("segment").applyInPandas(fill, "segment long, width int, cells binary"))
    times = {r["length"]: r["n"] for r in held.mapInPandas(lengths, "length int, n long").groupBy("length").agg(F.sum("n").alias("n")).collect()}
    if not times:
        return spark.createDataFrame([], f"segment long, {PACKED}")
    if absent := m - sum(times.values()):  # segments without a key
        times[1] = times.get(1, 0) + absent
        every = spark.range(-(-m // segment)).select(F.col("id").alias("segment")).join(held.select("segment"), "segment", "left_anti")
        held = held.unionByName(every.select("segment", F.lit(0).alias("width"), F.lit(b"").alias("cells")))
    depth = depths(times)

    def run(batches):
        for pdf in batches:
            for i, width, raw in zip(pdf.segment, pdf.width, pdf.cells):
                cells = np.frombuffer(raw, f"<i{width}") if width else np.zeros(size(int(i)), np.int64)
                row = dict(zip(COLUMNS, (0, *encode(cells, depth))))
                yield pd.DataFrame([{"segment": i, **row, "table": b"" if i else row["table"]}])

    return held.mapInPandas(run, f"segment long, {PACKED}")


def unpack(packed: DataFrame) -> DataFrame:
    """Back to block_id, cells."""

    def run(batches):
        for pdf in batches:
            yield pd.DataFrame([(r[0], Block(*r[1:]).all()) for r in pdf[COLUMNS].itertuples(index=False)], columns=["block_id", "cells"])

    return packed.mapInPandas(run, "block_id long, cells array<long>")


def stored_bits(packed: DataFrame) -> DataFrame:
    """block_id and the bits of each stored component."""
    of = lambda c: 8 * F.octet_length(c).cast("long")
    return packed.select("block_id", "n_counters", "base_bits", of("c1").alias("coarse_bits"), of("c2").alias("chunk_bits"), "code_bits", of("table").alias("table_bits"))


def model_bits(blocks: DataFrame) -> DataFrame:
    """block_id, component, bits: the components of the index whose group and chunk sizes follow log N, and of the plain
    vector of the offsets of all items (offset_vector), with which it competes."""

    def run(batches):
        for pdf in batches:
            rows = []
            for block, cells in zip(pdf.block_id, pdf.cells):
                lengths = [max(1, int(c).bit_length()) for c in cells]
                parts = StringArrayIndex(lengths).bits()
                parts["offset_vector"] = len(lengths) * max(1, (sum(lengths) - 1).bit_length())
                rows += [(block, c, n) for c, n in parts.items()]
            yield pd.DataFrame(rows, columns=["block_id", "component", "bits"])

    return blocks.select("block_id", "cells").mapInPandas(run, "block_id long, component string, bits long")


def estimate(probe: DataFrame, packed: DataFrame, params: FilterParams, key: str = "key") -> DataFrame:
    """Estimates by direct reads of the stored bits: probes meet their block."""
    asked = probe.where(F.col(key).isNotNull()).select(
        params.block(F.col(key)).alias("block_id"), F.col(key).alias("key"), F.array(*[s.cast("int") for s in params.slots(F.col(key))]).alias("p")
    )
    kind = dict(asked.dtypes)["key"]

    def read(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if not len(right):
            return pd.DataFrame({"key": left.key, "est": [0] * len(left)})
        block = Block(*right[COLUMNS].iloc[0].tolist()[1:])
        return pd.DataFrame({"key": left.key, "est": [min(block.count(int(i)) for i in p) for p in left.p]})

    return asked.groupBy("block_id").cogroup(packed.groupBy("block_id")).applyInPandas(read, f"key {kind}, est long")


def insert_with_slack(blocks: DataFrame, deltas: DataFrame, *eps: float) -> DataFrame:
    """Insertions and deletions in the blocks' arrays with slack of every eps. deltas: block_id, seq, slot, w. Returns eps,
    block_id, cells (read back from the bits), the pushes' number and total distance, the bits moved, and the refreshes."""
    names = ["eps", "block_id", "cells", "pushes", "distance", "moved_bits", "refreshes"]

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if not len(left):
            return pd.DataFrame({c: [] for c in names})
        order = np.argsort(right["seq"].to_numpy(), kind="stable")
        slots, w, out = right["slot"].to_numpy()[order], right["w"].to_numpy()[order], []
        for e in eps:
            a = SlackArray(left.iloc[0].cells, e)
            a.add_many(slots, w)
            out.append((e, left.iloc[0].block_id, a.counts(), len(a.pushes), sum(a.pushes), a.moved, a.refreshes))
        return pd.DataFrame(out, columns=names)

    return blocks.groupBy("block_id").cogroup(deltas.groupBy("block_id")).applyInPandas(
        run, "eps double, block_id long, cells array<long>, pushes long, distance long, moved_bits long, refreshes long"
    )
