"""N-gram Jaccard join: chosen paths.

A text's set is its word shingles. The set is embedded in a fixed number of tokens: token i is the least of the set's
hashes under seeded function i, so two sets agree in it with the probability of their Jaccard similarity. A
run sends every set down the tokens that the node's own hash samples, 1 / similarity of them on average, and again, with
somewhat more of them, below each node that still holds many sets; small nodes are brute-forced on the tokens. Runs repeat until a pair at the
threshold is found with the target recall. What the nodes link, by a wide margin, forms candidate groups, and inside a
group every pair is verified exactly on the whole shingle sets, so that a link which no node found is still found if
the group holds both sets.

A group of near copies fills a node of every run. Before a large node is split further, each of its sets is held against
one of them, its leader: those that agree with it widely are its cluster, are linked to it and go no deeper from this
node, so that a group costs about its size. What may be similar to a member of the cluster without being so to its
leader (the ring, by the triangle inequality of the tokens in which sets differ) is held against the whole cluster and goes deeper.

Texts with equal shingle sets are one class while joining and count one by one in the results. Groups beyond a tile are
cut into tiles, each pair of tiles a task; no pair leaves a task, only counts and a spanning forest.

Defined cases: null texts and texts without a word link with nothing; a text of fewer words than a shingle is one
shingle; texts of any length are taken whole; rows without an id link with nothing; rows that share an id are judged
each by its own text; an empty table gives no rows; extra columns are ignored, with whatever names.
"""

from __future__ import annotations

import math
from functools import reduce

import numpy as np
import pyarrow as pa
from pandas.util import hash_array
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common
from .neardup import merge_labels

SHINGLE = 5
SIMILARITY = 0.8
RECALL = 0.999
TOKENS = 128
#: Sets in a node that is not split further, depth of the paths, sets in a tile, shingles in a tile, rows in a task's bin.
LEAF = 1024
DEPTH = 3
TILE = 1024
TILE_SHINGLES = 1 << 20
BIN_ROWS = 20_000
#: Tokens in which a set agrees with its leader to be of its cluster.
CORE = 90
#: Leaders whose tokens may be broadcast, and the parts that a leader's rows are dealt to beyond that.
BROADCAST_LEADERS = 20_000
SALT = 16
#: Rows of candidate groups, of two longs each, that may be broadcast.
BROADCAST_ROWS = 2_000_000
SEED = 7_919

_ODD = (np.random.default_rng(SEED).integers(0, 2**31, TOKENS, dtype=np.uint32) * np.uint32(2) + np.uint32(1))[:, None]
_XOR = np.random.default_rng(SEED + 2).integers(0, 2**32, TOKENS, dtype=np.uint32)[:, None]
_FACTORS = np.random.default_rng(SEED + 1).integers(0, 2**63, 64, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_INDEX = np.arange(TOKENS, dtype=np.uint64) << np.uint64(32)
TOKEN = "<u4"


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit integers that scatters them (the splitmix64 finalizer)."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


def shingles(words: np.ndarray, size: int) -> np.ndarray:
    """Sorted distinct hashes of the runs of `size` words, from the words' hashes; one run if there are fewer words."""
    n = len(words) - size + 1
    with np.errstate(over="ignore"):
        if n < 1:
            out = np.array([(words * _FACTORS[: len(words)]).sum() + np.uint64(len(words))]) if len(words) else words
        else:
            out = words[:n] * _FACTORS[0]
            for k in range(1, size):
                out = out + words[k : n + k] * _FACTORS[k]
    return np.unique(mix(out))


def tokens_of(hashes: np.ndarray) -> np.ndarray:
    """The embedding of a set: 32 bits of the least hash under each function."""
    low = (hashes >> np.uint64(32)).astype(np.uint32)
    least = np.full((TOKENS, 1), 0xFFFFFFFF, np.uint32)
    for at in range(0, len(low), 2048):
        np.minimum(least, ((low[at : at + 2048] ^ _XOR) * _ODD).min(axis=1, keepdims=True), out=least)
    return (mix(least[:, 0].astype(np.uint64)) >> np.uint64(32)).astype(TOKEN)


def chance(depth: int, rate: float) -> float:
    """The chance of a pair at the threshold in one run, if each of its nodes above `depth` is split further: the root
    samples one shared token on average, the nodes below it `rate` of them."""
    # The shared tokens are sampled independently, so their number is about Poisson at every node.
    found = 1.0
    for level in range(depth, 0, -1):
        found = 1 - math.exp(-(1.0 if level == 1 else rate) * found)
    return found


def runs_for(recall: float, similarity: float) -> int:
    """Runs that find a pair at the threshold with the target recall, its chance in one run taken two levels deep."""
    return math.ceil(math.log(1 - recall) / math.log(1 - chance(2, 1.0)))


def rate_for(recall: float, depth: int, runs: int) -> float:
    """Shared tokens that a node below the root samples, so that the runs reach the target recall at the full depth too."""
    rate = 1.0
    while (1 - chance(depth, rate)) ** runs > 1 - recall:
        rate += 0.01
    return rate


def word_hashes(text: bytes | None) -> np.ndarray:
    """Hashes of the words. bytes.split() parts at the six characters of the contract and at no other."""
    words = text.split() if text else ()
    held = np.empty(len(words), object)
    held[:] = words
    return hash_array(held, categorize=False)


def digest(hashes: np.ndarray) -> tuple[np.int64, np.int64]:
    """Two numbers that equal sets share and others hardly do."""
    with np.errstate(over="ignore"):
        return hashes.sum(dtype=np.uint64).view(np.int64), mix(hashes ^ np.uint64(SEED)).sum(dtype=np.uint64).view(np.int64)


def _sketcher(size: int):
    def sketch(batches):
        for batch in common.slices(batches):
            counts, first, second, tokens, marks = [], [], [], [], []
            for text in batch.column("text").cast(pa.binary()):
                h = shingles(word_hashes(text.as_py()), size)
                token = tokens_of(h) if len(h) else np.zeros(0, TOKEN)
                a, b = digest(h)
                for column, value in zip((counts, first, second, tokens, marks), (len(h), a, b, token.tobytes(), token.astype("u1").tobytes())):
                    column.append(value)
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.binary())
            columns = [pa.array(c, k) for c, k in zip((counts, first, second, tokens, marks), kinds)]
            yield pa.record_batch([batch.column("doc_id"), *columns], ["doc_id", "n", "s1", "s2", "tokens", "marks"])

    return sketch


def _stack(column, kind: str) -> np.ndarray:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return np.frombuffer(b"".join(column.to_pylist()), kind).reshape(-1, TOKENS)


def _walker(nodes: np.ndarray | None, similarity: float, rate: float = 1.0):
    """One level down: for every row, the children of its node (of every run's root at the top) along sampled tokens."""
    limit = np.uint64(min(2**64 - 1, int(rate * 2**64 / (similarity * TOKENS))))

    def walk(batches):
        for part in common.slices(batches, 2000):
            x = mix(_stack(part.column("tokens"), TOKEN).astype(np.uint64) | _INDEX)
            at = nodes if nodes is not None else mix(part.column("key").to_numpy().view(np.uint64))[None, :]
            cid, keys, cids = part.column("cid").to_numpy(), [], []
            for node in at:
                node = np.asarray(node).reshape(-1, 1)
                i, j = np.nonzero(mix(x ^ node) < limit)
                own = node[i, 0] if len(node) > 1 else node[0, 0]
                keys.append(mix(mix(x[i, j]) ^ own))
                cids.append(cid[i])
            keys, cids = np.concatenate(keys), np.concatenate(cids)
            yield pa.record_batch([pa.array(keys.view(np.int64)), pa.array(cids)], ["key", "cid"])

    return walk


def _agreement(batches):
    """cid, lead, the nodes in which they meet, and the number of tokens in which they agree."""
    for part in common.slices(batches, 2000):
        same = _stack(part.column("tokens"), TOKEN) == _stack(part.column("others"), TOKEN)
        yield pa.record_batch([*(part.column(c) for c in ("cid", "lead", "keys")), pa.array(same.sum(axis=1), pa.int64())], ["cid", "lead", "keys", "agree"])


def _agreeing(similarity: float) -> float:
    """Tokens that must agree for a candidate: four standard deviations below the threshold."""
    return TOKENS * (similarity - 4 * math.sqrt(similarity * (1 - similarity) / TOKENS))


def _ring(similarity: float) -> float:
    """Tokens in which a set agrees with the leader of a cluster at least if it is a candidate for any set of the cluster: the
    number of tokens in which two sets differ is a metric."""
    return CORE - (TOKENS - _agreeing(similarity))


def _leaf(similarity: float):
    least, core_at, ring_at = _agreeing(similarity), CORE, _ring(similarity)

    def join(key: tuple[pa.Scalar, ...], group: pa.Table) -> pa.Table:
        node, t0, t1, own = (group.column(c).to_numpy() for c in ("key", "t0", "t1", "own"))
        order = np.lexsort((own, t1, t0, node))
        node, t0, t1, own = node[order], t0[order], t1[order], own[order]
        cid, n = group.column("cid").to_numpy()[order], group.column("n").to_numpy()[order]
        marks = _stack(group.column("marks"), "u1")[order]
        new = np.flatnonzero(np.r_[True, (node[1:] != node[:-1]) | (t0[1:] != t0[:-1]) | (t1[1:] != t1[:-1])])
        size = np.diff(np.r_[new, len(node)])
        run = np.repeat(np.arange(len(new)), size)
        label = np.arange(len(node))

        def fits(i, j):
            return np.minimum(n[i], n[j]) >= similarity * np.maximum(n[i], n[j]) - 1e-9  # else no overlap can suffice

        def link(i, j):
            ok = fits(i, j)
            i, j = i[ok], j[ok]
            ok = (marks[i] == marks[j]).sum(axis=1) >= least
            return i[ok], j[ok]

        def cross(some, others):
            """Each of the smaller side against the other side."""
            nonlocal label
            some, others = (some, others) if len(some) <= len(others) else (others, some)
            for i in some if len(others) else ():
                label = merge_labels(len(node), *link(np.full(len(others), i), others), label)

        def sweep(rows):
            """Clusters around the first row left, until none is: a cluster costs its size, and its ring times its size."""
            nonlocal label
            while len(rows) > 1:
                lead, rest = rows[0], rows[1:]
                agree = (marks[rest] == marks[lead]).sum(axis=1)
                core, ring = agree >= core_at, (agree >= ring_at) & (agree < core_at)
                near = rest[core | (agree >= least) & fits(rest, lead)]
                label = merge_labels(len(node), np.full(len(near), lead), near, label)
                cross(rest[core], rest[ring])
                rows = rest[~core]

        small = np.flatnonzero(size[run] <= 32)  # rows of small nodes: each against those after it, by distance
        for shift in range(1, 32):
            i = small[small + shift < len(node)]
            i = i[run[i] == run[i + shift]]
            i = i[(t0[i] == t1[i]) | (own[i] != own[i + shift])]
            if not len(i) and shift > 1:
                break
            for lo in range(0, len(i), 50_000):
                label = merge_labels(len(node), *link(i[lo : lo + 50_000], i[lo : lo + 50_000] + shift), label)
        for lo, count in zip(new[size > 32], size[size > 32]):
            rows = np.arange(lo, lo + count)
            if t0[lo] == t1[lo]:
                sweep(rows)
            else:
                cross(rows[own[rows] == t0[lo]], rows[own[rows] == t1[lo]])
        moved = np.flatnonzero((label != np.arange(len(node))) & (cid != cid[label]))
        pairs = np.unique(np.stack([cid[moved], cid[label[moved]]], axis=1), axis=0) if len(moved) else np.zeros((0, 2), np.int64)
        return pa.table([pa.array(pairs[:, 0], pa.int64()), pa.array(pairs[:, 1], pa.int64())], ["a", "b"])

    return join


def overlaps(sets: list[np.ndarray], first: np.ndarray, second: np.ndarray) -> np.ndarray:
    """Sizes of the intersections of the sets of two lists of numbers, exactly."""
    out = np.zeros((len(first), len(second)), np.int64)
    used = np.union1d(first, second)
    if len(first) * len(second) <= 40:
        for a, i in enumerate(first):
            for b, j in enumerate(second):
                both = np.concatenate([sets[i], sets[j]])
                both.sort()
                out[a, b] = (both[1:] == both[:-1]).sum()
        return out
    values, inverse, times = np.unique(np.concatenate([sets[i] for i in used]), return_inverse=True, return_counts=True)
    owner = np.repeat(np.arange(len(used)), [len(sets[i]) for i in used])
    shared = np.cumsum(times > 1) - 1
    ok = times[inverse] > 1
    column, owner = shared[inverse[ok]], owner[ok]
    row1, row2 = np.searchsorted(used, first), np.searchsorted(used, second)
    order = np.argsort(column, kind="stable")
    column, owner = column[order], owner[order]
    step = max(256, (1 << 22) // len(used))
    for lo in range(0, int(shared[-1]) + 1 if len(shared) else 0, step):
        a, b = np.searchsorted(column, [lo, lo + step])
        dense = np.zeros((len(used), step), np.float32)
        dense[owner[a:b], column[a:b] - lo] = 1
        out += np.rint(dense[row1] @ dense[row2].T).astype(np.int64)
    return out


def _verifier(similarity: float, size: int):
    def verify(key: tuple[pa.Scalar, ...], group: pa.Table) -> pa.Table:
        names = ("component", "t0", "t1", "own", "cid", "size", "s1", "s2")
        comp, t0, t1, own, cid, copies, s1, s2 = (group.column(c).to_numpy() for c in names)
        texts = group.column("text").cast(pa.binary())
        order = np.lexsort((cid, t1, t0, comp))
        new = np.flatnonzero(np.r_[True, np.diff(comp[order]) != 0])
        out: tuple[list, list, list] = ([], [], [])
        for rows in np.split(order, new[1:]):
            sets = [shingles(word_hashes(texts[int(i)].as_py()), size) for i in rows]
            # Rows that share an id: of each class one that has its text.
            own_text = [digest(s) == (s1[i], s2[i]) for s, i in zip(sets, rows)]
            _, once = np.unique(np.where(own_text, cid[rows], -1), return_index=True)
            once = np.sort(once[np.array(own_text)[once]])
            rows, sets = rows[once], [sets[i] for i in once]
            if not len(rows):
                continue
            lengths = np.array([len(s) for s in sets])
            whole = t0[rows[0]] == t1[rows[0]]
            mine = own[rows]
            first = np.arange(len(rows)) if whole else np.flatnonzero(mine == t0[rows[0]])
            second = np.arange(len(rows)) if whole else np.flatnonzero(mine == t1[rows[0]])
            if len(first) < 1 + whole or not len(second):
                continue
            both = overlaps(sets, first, second)
            near = both >= similarity * (lengths[first][:, None] + lengths[second][None, :] - both) - 1e-9
            i, j = np.nonzero(near)
            i, j = first[i], second[j]
            i, j = (i[i < j], j[i < j]) if whole else (i, j)
            counts = np.zeros(len(rows), np.int64)
            np.add.at(counts, i, copies[rows[j]])
            np.add.at(counts, j, copies[rows[i]])
            label = merge_labels(len(rows), i, j)
            some = np.flatnonzero(counts)
            for column, values in zip(out, (cid[rows[some]], counts[some], cid[rows[label[some]]])):
                column.append(values)
        cols = [pa.array(np.concatenate(c) if c else [], pa.int64()) for c in out]
        return pa.table(cols, ["cid", "n", "root"])

    return verify


def _tiled(rows: DataFrame, tiles) -> DataFrame:
    """Each row once per pair of tiles that its own tile is in: columns own, t0, t1."""
    other = F.explode(F.sequence(F.lit(0), F.col("_tiles") - 1))
    return (
        rows.withColumn("_tiles", tiles.cast("int")).withColumn("own", F.pmod(F.xxhash64(F.lit(SEED), "cid"), F.col("_tiles")).cast("int"))
        .select("*", other.alias("_o")).withColumn("t0", F.least("own", "_o")).withColumn("t1", F.greatest("own", "_o")).drop("_o", "_tiles")
    )


def _clusters(large: DataFrame, sets: DataFrame) -> DataFrame:
    """large: key, cid, lead of the large nodes, lead being the least set of a node. Every set votes for the lead of most of its
    nodes, and every node takes the lead that most of its sets vote for, so that the nodes of one group take the same.
    Returns the sets with the leads of their nodes, those nodes (keys) and their agreement with the lead."""
    # A set is in as many nodes as it samples tokens, so its list is short whatever the data.
    own = large.groupBy("cid").agg(F.collect_list(F.struct("lead", "key")).alias("l"))
    times = lambda d: F.size(F.filter("l", lambda x: x["lead"] == d))
    vote = F.array_max(F.transform(F.array_distinct("l.lead"), lambda d: F.named_struct(F.lit("c"), times(d), F.lit("d"), -d)))
    votes = common.materialize(own.select("cid", (-vote["d"]).alias("vote"), F.explode("l.key").alias("key")), "votes")
    heard = votes.groupBy("key", "vote").agg(F.count(F.lit(1)).alias("_c"))
    heard = heard.groupBy(F.col("key").alias("_k")).agg(F.max(F.struct("_c", (-F.col("vote")).alias("_v"))).alias("_m")).select("_k", (-F.col("_m._v")).alias("lead"))
    pairs = votes.join(heard, F.col("key") == F.col("_k")).groupBy("cid", "lead").agg(F.collect_list("key").alias("keys"))
    pairs = common.materialize(pairs, "pairs")
    leaders = pairs.select("lead").distinct()
    others = leaders.join(sets, F.col("lead") == F.col("cid")).select(F.col("lead").alias("_lead"), F.col("tokens").alias("others"))
    mine = pairs.join(sets, "cid").select("cid", "lead", "keys", "tokens")
    if leaders.count() <= BROADCAST_LEADERS:
        both = mine.join(F.broadcast(others), F.col("lead") == F.col("_lead"))
    else:
        others = others.withColumn("_part", F.explode(F.sequence(F.lit(0), F.lit(SALT - 1))))
        mine = mine.withColumn("_own", F.pmod(F.xxhash64("cid"), F.lit(SALT)).cast("int"))
        both = mine.join(others, (F.col("lead") == F.col("_lead")) & (F.col("_own") == F.col("_part")))
    found = both.select("cid", "lead", "keys", "tokens", "others").mapInArrow(_agreement, "cid long, lead long, keys array<long>, agree long")
    found = common.materialize(found, "clusters")
    for df in (votes, pairs):
        common.drop_files(df)
    return found


def _rings(near: DataFrame, core_at: float, ring_at: float, tile: int) -> DataFrame:
    """Clusters against their rings, as pairs of tiles: key, cid, own, t0, t1. A cluster's tiles come first."""
    held = near.where(F.col("agree") >= ring_at).withColumn("_in", F.col("agree") >= core_at)
    counts = held.groupBy(F.col("lead").alias("_lead")).agg(
        F.ceil(F.count_if("_in") / tile).cast("int").alias("_a"), F.ceil(F.count_if(~F.col("_in")) / tile).cast("int").alias("_b")
    ).where("_a > 0 AND _b > 0")
    rows = held.join(counts, F.col("lead") == F.col("_lead"))
    spot = F.xxhash64(F.lit(SEED), "cid")
    own = F.when(F.col("_in"), F.pmod(spot, F.col("_a"))).otherwise(F.col("_a") + F.pmod(spot, F.col("_b"))).cast("int")
    other = F.when(F.col("_in"), F.sequence(F.col("_a"), F.col("_a") + F.col("_b") - 1)).otherwise(F.sequence(F.lit(0), F.col("_a") - 1))
    rows = rows.select(F.xxhash64(F.lit("ring"), "lead").alias("key"), "cid", own.alias("own"), F.explode(other).alias("_o"))
    return rows.select("key", "cid", "own", F.least("own", "_o").alias("t0"), F.greatest("own", "_o").alias("t1"))


def similar_texts(docs: DataFrame, similarity: float = SIMILARITY, size: int = SHINGLE, recall: float = RECALL, leaf: int = LEAF, depth: int = DEPTH, tile: int = TILE) -> DataFrame:
    """docs: doc_id (long), text. Returns doc_id, n_links (other documents at least so similar), component_id (least
    doc_id reachable by links) and kept (doc_id = component_id)."""
    docs = docs.select("doc_id", "text")
    sketches = common.materialize(
        docs.mapInArrow(_sketcher(size), "doc_id long, n long, s1 long, s2 long, tokens binary, marks binary"), "sketches"
    )
    joins = F.col("doc_id").isNotNull() & (F.col("n") > 0)
    # The number of a class is made once, as it is written.
    classes = common.materialize(
        sketches.where(joins).groupBy("s1", "s2", "n").agg(
            F.min("doc_id").alias("rid"), F.count(F.lit(1)).alias("size"), F.first("tokens").alias("tokens"), F.first("marks").alias("marks")
        ).withColumn("cid", F.monotonically_increasing_id()), "classes",
    )
    sets = classes.select("cid", "tokens")
    runs = runs_for(recall, similarity)
    rate = rate_for(recall, depth, runs)
    roots = mix(np.arange(1, runs + 1, dtype=np.uint64) * np.uint64(SEED))
    core_at, ring_at = CORE, _ring(similarity)
    below = sets.mapInArrow(_walker(roots, similarity), "key long, cid long")
    leaves, rings, near, spent = [], [], [], []
    for d in range(1, depth + 1):
        below = common.materialize(below, "paths")
        # Nodes that hold the same sets, as those of a pair in many runs do, are brute-forced once: the first of them
        # stays. Those that are split further all stay, since each of them samples its own tokens.
        fingerprint = [F.bit_xor(F.xxhash64(F.lit(i), "cid")).alias(f"x{i}") for i in range(2)]
        held = below.groupBy("key").agg(F.count(F.lit(1)).alias("held"), F.min("cid").alias("lead"), *fingerprint).where("held > 1")
        split = F.when((F.col("held") > leaf) & F.lit(d < depth), F.col("key")).alias("_s")
        held = held.groupBy("held", "lead", "x0", "x1", split).agg(F.min("key").alias("_k")).select("_k", "held", "lead")
        level = common.materialize(below.join(held, F.col("key") == F.col("_k")).select("key", "cid", "held", "lead"), "level")
        common.drop_files(below)
        spent.append(level)
        leaves.append(level if d == depth else level.where(F.col("held") <= leaf))
        large = level.where(F.col("held") > leaf)
        if d == depth or large.isEmpty():
            break
        seen = _clusters(large.select("key", "cid", "lead"), sets)
        spent.append(seen)
        near.append(seen.where((F.col("agree") >= core_at) & (F.col("cid") != F.col("lead"))).select(F.col("cid").alias("a"), F.col("lead").alias("b")))
        rings.append(_rings(seen, core_at, ring_at, tile))
        deeper = seen.where(F.col("agree") < core_at).select("cid", F.explode("keys").alias("key"))
        below = deeper.join(sets, "cid").select("key", "cid", "tokens").mapInArrow(_walker(None, similarity, rate), "key long, cid long").distinct()
    tiled = reduce(DataFrame.unionByName, [_tiled(x, F.ceil(F.col("held") / tile)).select("key", "cid", "own", "t0", "t1") for x in leaves] + rings)
    bins = max(1, sum(x.count() for x in leaves) // BIN_ROWS)
    place = F.pmod(F.xxhash64("key", "t0", "t1"), F.lit(bins))
    edges = tiled.join(classes.select("cid", "n", "marks"), "cid").withColumn("bin", place).select(
        "bin", "key", "t0", "t1", "own", "cid", "n", "marks"
    ).groupBy("bin").applyInArrow(_leaf(similarity), "a long, b long")
    groups = common.materialize(common.components(reduce(DataFrame.unionByName, near, edges)), "groups")
    for df in spent:
        common.drop_files(df)
    members = groups.join(classes.select("cid", "rid", "size", "n", "s1", "s2"), F.col("node") == F.col("cid"))
    held = members.groupBy(F.col("component").alias("_c")).agg(F.count(F.lit(1)).alias("_m"), F.sum("n").alias("_s"))
    tiles = F.greatest(F.ceil(F.col("_m") / tile), F.ceil(F.col("_s") / TILE_SHINGLES))
    members = common.materialize(
        members.join(held, F.col("component") == F.col("_c")).select("component", "cid", "rid", "size", "n", "s1", "s2", tiles.cast("int").alias("tiles")), "members"
    )
    total = members.agg(F.count(F.lit(1)).alias("c"), F.sum("n").alias("s")).first()
    few = total["c"] <= BROADCAST_ROWS
    whole = docs.join(F.broadcast(members) if few else members, F.col("doc_id") == F.col("rid")).select(
        "component", "cid", "size", "s1", "s2", "tiles", "text"
    )
    dealt = _tiled(whole, F.col("tiles"))
    bins = max(1, (total["s"] or 0) // TILE_SHINGLES)
    alone = F.col("tiles") == 1
    dealt = dealt.withColumn("bin", F.when(alone, F.pmod(F.xxhash64("component"), F.lit(bins))).otherwise(F.xxhash64("component", "t0", "t1")))
    found = dealt.select("bin", "component", "t0", "t1", "own", "cid", "size", "s1", "s2", "text").groupBy("bin", "t0", "t1").applyInArrow(
        _verifier(similarity, size), "cid long, n long, root long"
    )
    found = common.materialize(found, "links")
    comp = common.components(found.select(F.col("cid").alias("a"), F.col("root").alias("b"))).join(
        classes.select("cid", "rid"), F.col("node") == F.col("cid")
    ).select("node", "component", "rid")
    least = comp.groupBy(F.col("component").alias("_c")).agg(F.min("rid").alias("least"))
    comp = comp.join(least, F.col("component") == F.col("_c")).select("node", "least")
    links = found.groupBy("cid").agg(F.sum("n").alias("n_found"))
    per_class = classes.select("cid", "rid", "size", "s1", "s2").join(links, "cid", "left").join(comp, F.col("cid") == F.col("node"), "left").select(
        F.col("s1").alias("g1"), F.col("s2").alias("g2"),
        (F.coalesce("n_found", F.lit(0)) + F.col("size") - 1).alias("n_links"), F.coalesce("least", "rid").alias("component_id"),
    )
    same = joins & (F.col("s1") == F.col("g1")) & (F.col("s2") == F.col("g2"))
    return sketches.select("doc_id", "n", "s1", "s2").join(per_class, same, "left").select(
        "doc_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"),
        F.coalesce("component_id", "doc_id").alias("component_id"),
        F.coalesce(F.col("component_id") == F.col("doc_id"), F.lit(True)).alias("kept"),
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return similar_texts(common.table(spark, sf_dir, "documents"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of linked documents the one with the least doc_id stays; documents without an id all stay, and so do
    all rows of an id of which one stays."""
    gone = common.fresh("_gone", docs.columns)
    ids = similar_texts(docs).groupBy(F.col("doc_id").alias(gone)).agg(F.bool_or("kept").alias("kept")).where("NOT kept").select(gone)
    return docs.join(ids, F.col("doc_id") == F.col(gone), "left_anti").select(*docs.columns)
