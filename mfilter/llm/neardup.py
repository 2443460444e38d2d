"""Embedding near-duplicates: a subspace pigeonhole join.

Unit vectors are rotated by a seeded orthogonal matrix and split into blocks of few dimensions. Two vectors within the
squared distance t lie within t * (block dims / dims) of each other in at least one block, so a range join of each
block under that budget finds every pair. A block's range join is a grid on its first coordinates: a vector is at home
in one cell and visits those cells before it that its range meets, so that each pair of cells meets once. What the blocks find is verified on the original vectors in
double precision, once, in the first block that can find it.

Defined cases: vectors that are null, zero, or hold null or non-finite components, and rows without an id, link with
nothing; vectors of different lengths never link; repeated vectors are one class while joining and count one by one in
the results; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import itertools
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

COSINE = 0.9
BLOCK_DIMS = 16
#: The cell's side in ranges. The grid has one coordinate of the block up to so many vectors, and one more for each further
#: factor of four, at most so many: each prunes some pairs and adds about half a copy of every vector and block.
CELL_RANGES = 2.0
GRID_ROWS = 1 << 20
MOST_GRID_DIMS = 5
#: Vectors of one side in a tile: larger cells are cut into tiles, each pair of home and visiting tiles a task.
TILE = 1 << 16
SEED = 20_011
SLACK = 1e-6


class Layout:
    """Rotation, blocks, budgets and grids for vectors of one length."""

    def __init__(self, dims: int, cosine: float, block_dims: int, grid_dims: int, cell_ranges: float):
        self.dims = dims
        q, r = np.linalg.qr(np.random.default_rng(SEED).standard_normal((dims, dims)))
        self.rotation = q * np.sign(np.diag(r))
        n = max(1, round(dims / block_dims))
        self.edges = [dims * i // n for i in range(n + 1)]
        self.limit = 2 - 2 * cosine + SLACK
        self.budget = [self.limit * (b - a) / dims for a, b in zip(self.edges, self.edges[1:])]
        self.grid = min(grid_dims, block_dims)
        self.side = [cell_ranges * math.sqrt(b) for b in self.budget]

    def rotated(self, x: np.ndarray) -> np.ndarray:
        """Unit vectors in rotated coordinates. Column by column, so that a row's result does not depend on the rows
        beside it and every task sees the same coordinates."""
        norm = np.zeros(len(x))
        out = np.zeros_like(x)
        for j in range(self.dims):
            norm += x[:, j] * x[:, j]
            out += x[:, j : j + 1] * self.rotation[j]
        return out / np.sqrt(norm)[:, None]

    def cells(self, z: np.ndarray):
        """For each block: its number, the home cell of every row, and (rows, cells) of the visits to earlier cells."""
        for b, (lo, hi) in enumerate(zip(self.edges, self.edges[1:])):
            g = min(self.grid, hi - lo)
            c, r, side = z[:, lo : lo + g], math.sqrt(self.budget[b]), self.side[b]
            span = 2 * math.ceil(1 / side) + 3
            at = np.floor(c / side).astype(np.int64) + span // 2
            low, high = np.floor((c - r) / side).astype(np.int64) + span // 2, np.floor((c + r) / side).astype(np.int64) + span // 2
            weight = span ** np.arange(g)
            steps = range(int((high - low).max(initial=0)) + 1)
            home, rows, cells = (at * weight).sum(axis=1), [], []
            for step in itertools.product(steps, repeat=g):
                to = low + np.array(step)
                cell = (to * weight).sum(axis=1)
                ok = np.flatnonzero((to <= high).all(axis=1) & (cell < home))
                rows.append(ok)
                cells.append(cell[ok])
            yield b, home, np.concatenate(rows), np.concatenate(cells)


def _matrix(column: pa.ChunkedArray | pa.Array, dims: int) -> np.ndarray:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    x = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, dims)
    # Each row times a power of two, which changes no cosine, so that no square overflows or vanishes.
    _, top = np.frexp(np.abs(x).max(axis=1, initial=0))
    return np.ldexp(x, -top[:, None])


def _by_length(batch: pa.RecordBatch):
    lengths = batch.column("dims").to_numpy(zero_copy_only=False)
    for dims in np.unique(lengths):
        yield int(dims), batch.filter(pa.array(lengths == dims))


def _counter(shape: tuple):
    def count(batches):
        for batch in batches:
            rows = []
            for dims, part in _by_length(batch):
                layout = Layout(dims, *shape)
                for b, home, _, cells in layout.cells(layout.rotated(_matrix(part.column("embedding"), dims))):
                    for side, values in ((0, home), (1, cells)):
                        rows += [(dims, b, int(c), side, int(n)) for c, n in zip(*np.unique(values, return_counts=True))]
            cols = list(zip(*rows)) if rows else [[]] * 5
            yield pa.record_batch([pa.array(c, pa.int64()) for c in cols], ["dims", "block", "cell", "side", "n"])

    return count


def _dealer(shape: tuple, counts: dict, tile: int):
    def deal(batches):
        for batch in common.slices(batches, 10_000):
            for dims, part in _by_length(batch):
                layout = Layout(dims, *shape)
                rid = part.column("rid").to_numpy()
                salt = (rid.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(33)
                for b, home, rows, cells in layout.cells(layout.rotated(_matrix(part.column("embedding"), dims))):
                    # Side 0 are homes, 1 visitors; where a cell has several tiles, 3 are homes as one side and 2 as the other.
                    everyone = np.arange(len(rid))
                    for side, who, where in ((0, everyone, home), (1, rows, cells), (2, everyone, home)):
                        keys, inverse = np.unique(where, return_inverse=True)
                        homes = np.array([counts.get((dims, b, int(k), 0), 0) for k in keys], np.int64)[inverse]
                        others = homes + np.array([counts.get((dims, b, int(k), 1), 0) for k in keys], np.int64)[inverse]
                        homes, others = -(-homes // tile), -(-others // tile)
                        own, other = (homes, others) if side == 0 else (others, homes)
                        if side == 2:
                            other = np.where(others > 1, other, 0)
                        mine = (salt[who] % np.maximum(own, 1).astype(np.uint64)).astype(np.int64)
                        for t in range(int(other.max(initial=0))):
                            ok = np.flatnonzero(other > t)
                            theirs = np.full(len(ok), t, np.int64)
                            first, second = (mine[ok], theirs) if side == 0 else (theirs, mine[ok])
                            sides = np.where(other > 1, 3, 0) if side == 0 else np.full(len(other), side)
                            n = len(ok)
                            for lo in range(0, n, 20_000):
                                at = slice(lo, lo + 20_000)
                                taken = part.take(pa.array(who[ok[at]]))
                                size = len(ok[at])
                                yield pa.record_batch(
                                    [
                                        pa.array(np.full(size, dims)), pa.array(np.full(size, b)), pa.array(where[ok[at]]),
                                        pa.array(first[at]), pa.array(second[at]), pa.array(sides[ok[at]]),
                                        taken.column("rid"), taken.column("size"), taken.column("embedding"),
                                    ],
                                    ["dims", "block", "cell", "t0", "t1", "side", "rid", "size", "embedding"],
                                )

    return deal


def merge_labels(n: int, a: np.ndarray, b: np.ndarray, label: np.ndarray | None = None) -> np.ndarray:
    """Least index of each node's component under the edges a-b, on top of given labels."""
    label = np.arange(n) if label is None else label
    while True:
        la, lb = label[a], label[b]
        low = np.minimum(la, lb)
        if not (la != lb).any():
            return label
        np.minimum.at(label, la, low)
        np.minimum.at(label, lb, low)
        while True:
            up = label[label]
            if (up == label).all():
                break
            label = up


def _joiner(shape: tuple, cosine: float):
    def join(key: tuple[pa.Scalar, ...], group: pa.Table) -> pa.Table:
        dims, block = key[0].as_py(), key[1].as_py()
        layout = Layout(dims, *shape)
        side = group.column("side").to_numpy()
        rid, size = group.column("rid").to_numpy(), group.column("size").to_numpy()
        names = ["rid", "n", "root"]
        nothing = pa.table([pa.array([], pa.int64())] * 3, names)
        hs, vs = np.flatnonzero((side == 0) | (side == 3)), np.flatnonzero(side != 3)
        whole = bool((side == 0).any())
        if whole:  # the homes are on both sides: in the order of their ids, each is held against those after it
            hs = hs[np.argsort(rid[hs], kind="stable")]
            vs = np.concatenate([hs, np.flatnonzero(side == 1)])
        if not len(hs) or len(vs) < 2:
            return nothing
        ahead = np.where(side[vs] == 1, np.iinfo(np.int64).max, rid[vs])  # a pair of homes counts from its lesser id
        x = _matrix(group.column("embedding"), dims)
        unit = x / np.sqrt((x * x).sum(axis=1))[:, None]
        lo, hi = layout.edges[block], layout.edges[block + 1]
        f = unit.astype(np.float32) @ layout.rotation.astype(np.float32)  # for the filters, which allow for its error
        near = f[:, lo:hi]
        sq, one = (near * near).sum(axis=1, keepdims=True), np.ones((len(near), 1), np.float32)
        # Squared distances in the block as one product: [x, |x|^2, 1] . [-2 y, 1, |y|^2].
        left, right = np.hstack([near, sq, one]), np.ascontiguousarray(np.hstack([-2 * near, one, sq])[vs].T)
        ids, index = np.unique(rid, return_inverse=True)  # a vector is there as home and as visitor
        counts, label = np.zeros(len(ids), np.int64), np.arange(len(ids))
        sizes = np.zeros(len(ids), np.int64)
        sizes[index] = size
        # Other blocks whose partial sums drop most pairs before the exact steps.
        rest = [i for i in range(dims) if not lo <= i < hi][:16]
        far = np.ascontiguousarray(f[:, rest])
        budget = layout.budget
        step = max(16, (1 << 20) // len(vs))  # the products of a step stay in the cache
        most = np.float32(budget[block] + 1e-5)
        for at in range(0, len(hs), step):
            h = hs[at : at + step]
            first = at if whole else 0
            hit = np.flatnonzero(left[h] @ right[:, first:] <= most)
            i, j = np.divmod(hit, len(vs) - first)
            j += first
            ok = rid[h[i]] < ahead[j]
            i, j = h[i[ok]], vs[j[ok]]
            for cut in range(0, len(i), 400_000):
                p, q = i[cut : cut + 400_000], j[cut : cut + 400_000]
                ok = ((far[p] - far[q]) ** 2).sum(axis=1) <= layout.limit + 1e-4
                p, q = p[ok], q[ok]
                ok = (unit[p] * unit[q]).sum(axis=1) >= cosine
                p, q = p[ok], q[ok]
                mine = np.ones(len(p), bool)
                used, both = np.unique(np.concatenate([p, q]), return_inverse=True)
                z = layout.rotated(x[used])
                zp, zq = z[both[: len(p)]], z[both[len(p) :]]
                for b in range(block + 1):
                    part = np.zeros(len(p))
                    for c in range(layout.edges[b], layout.edges[b + 1]):
                        part += (zp[:, c] - zq[:, c]) ** 2
                    mine &= (part <= budget[b]) == (b == block)
                p, q = index[p[mine]], index[q[mine]]
                np.add.at(counts, p, sizes[q])
                np.add.at(counts, q, sizes[p])
                label = merge_labels(len(ids), p, q, label)
        some = np.flatnonzero(counts)
        return pa.table([pa.array(ids[some]), pa.array(counts[some]), pa.array(ids[label[some]])], names)

    return join


def near_duplicates(
    vectors: DataFrame,
    cosine: float = COSINE,
    block_dims: int = BLOCK_DIMS,
    grid_dims: int | None = None,
    cell_ranges: float = CELL_RANGES,
    tile: int = TILE,
) -> DataFrame:
    """vectors: vec_id (long), embedding (array of float or double). Returns vec_id, n_links, component_id, kept.

    The counts of home and visiting vectors by cell go through the driver: a grid on coordinates of unit vectors has a
    number of cells that depends on dims, cosine and grid_dims only.
    """
    fine = F.forall("embedding", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf"))) & F.exists("embedding", lambda v: v != 0)
    rows = vectors.select(
        "vec_id", "embedding", (F.col("vec_id").isNotNull() & F.coalesce(fine, F.lit(False))).alias("fine"),
        F.xxhash64("embedding").alias("h1"), F.xxhash64(F.lit(SEED), "embedding").alias("h2"),
    )
    kind = vectors.schema["embedding"].dataType.simpleString()
    classes = rows.where("fine").groupBy("h1", "h2").agg(
        F.min("vec_id").alias("rid"), F.count(F.lit(1)).alias("size"), F.first("embedding").alias("embedding")
    ).withColumn("dims", F.size("embedding").cast("long"))
    classes = common.materialize(classes, "vectors")
    base = classes.select("dims", "rid", "size", "embedding")
    if grid_dims is None:
        grid_dims = min(MOST_GRID_DIMS, 1 + max(0, math.ceil(math.log(max(1, base.count()) / GRID_ROWS, 4))))
    shape = (cosine, block_dims, grid_dims, cell_ranges)
    counted = base.mapInArrow(_counter(shape), "dims long, block long, cell long, side long, n long")
    counts = {tuple(r[:4]): r[4] for r in counted.groupBy("dims", "block", "cell", "side").agg(F.sum("n")).collect()}
    dealt = base.mapInArrow(
        _dealer(shape, counts, tile),
        f"dims long, block long, cell long, t0 long, t1 long, side long, rid long, size long, embedding {kind}",
    )
    found = dealt.groupBy("dims", "block", "cell", "t0", "t1").applyInArrow(_joiner(shape, cosine), "rid long, n long, root long")
    found = common.materialize(found, "links")
    comp = common.components(found.select(F.col("rid").alias("a"), F.col("root").alias("b")))
    links = found.groupBy("rid").agg(F.sum("n").alias("n"))
    per_class = classes.select("h1", "h2", "rid", "size").join(links, "rid", "left").join(
        comp, F.col("rid") == F.col("node"), "left"
    ).select(
        F.col("h1").alias("g1"), F.col("h2").alias("g2"),
        (F.coalesce("n", F.lit(0)) + F.col("size") - 1).alias("n_links"), F.coalesce("component", "rid").alias("component_id"),
    )
    same = F.col("fine") & (F.col("h1") == F.col("g1")) & (F.col("h2") == F.col("g2"))
    return rows.select("vec_id", "fine", "h1", "h2").join(per_class, same, "left").select(
        "vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"),
        F.coalesce("component_id", "vec_id").alias("component_id"),
        F.coalesce(F.col("component_id") == F.col("vec_id"), F.lit(True)).alias("kept"),
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(common.table(spark, sf_dir, "embeddings"))
