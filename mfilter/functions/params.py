"""Parameters of a filter: counters, hash functions, hash family and layout."""

from __future__ import annotations

import json
import math
from dataclasses import asdict, dataclass, replace

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Load n * k / m at which a filter of a given size errs least.
BEST_LOAD = 0.7


def optimal_k(m: int, n: int) -> int:
    """Hash functions that minimise the error of m counters for n keys."""
    return max(1, round(math.log(2) * m / n))


def load(n: int, k: int, m: int) -> float:
    return n * k / m


def bloom_error(n: int, k: int, m: int, exact: bool = False) -> float:
    """Probability that all k counters of a key outside are taken by others; exact, or by the exponential form."""
    return (1 - (1 - 1 / m) ** (k * n)) ** k if exact else (1 - math.exp(-n * k / m)) ** k


def load_for_error(error: float, k: int) -> float:
    """Load at which a key's estimate is too high with the given probability."""
    return -math.log1p(-(error ** (1 / k)))


def optimum_error(m: int, n: int) -> float:
    return 0.6185 ** (m / n)


@dataclass(frozen=True)
class FilterParams:
    """m counters per block, k hash functions, a seed and a family: frac (multiply and take the fraction; numbers),
    md5 (any type, the same in every engine) or xx (any type, fastest in the JVM). With blocks > 1 a first hash picks the
    block and the k functions stay inside it."""

    m: int
    k: int = 5
    seed: int = 1
    family: str = "frac"
    blocks: int = 1
    block_seed: int = 0

    @staticmethod
    def for_load(n: int, k: int = 5, gamma: float = BEST_LOAD, **more) -> FilterParams:
        blocks = more.get("blocks", 1)
        return FilterParams(max(k, math.ceil(n * k / gamma / blocks)), k, **more)

    @staticmethod
    def in_blocks(n: int, k: int = 5, gamma: float = BEST_LOAD, keys: int = 1 << 14, **more) -> FilterParams:
        """For methods that walk a block alone: as many blocks as n keys need at about `keys` each, so that a walk does not
        grow with the data."""
        return FilterParams.for_load(n, k, gamma, blocks=max(1, math.ceil(n / keys)), **more)

    @staticmethod
    def exactly_for(df: DataFrame, key: str = "key", k: int = 5, gamma: float = BEST_LOAD, **more) -> FilterParams:
        """Sized by the exact distinct count."""
        return FilterParams.for_load(max(1, df.agg(F.count_distinct(key)).first()[0]), k, gamma, **more)

    @staticmethod
    def for_keys(df: DataFrame, key: str, k: int = 5, gamma: float = BEST_LOAD, **more) -> FilterParams:
        """Sized by an approximate distinct count, which is the one number that reaches the driver."""
        n = df.agg(F.approx_count_distinct(key, 0.01)).first()[0]
        return FilterParams.for_load(max(1, n), k, gamma, **more)

    @property
    def alphas(self) -> list[float]:
        return [float(a) for a in np.random.default_rng(self.seed).random(self.k)]

    def require_compatible(self, other: FilterParams) -> None:
        if self != other:
            raise ValueError(f"filters differ: {self} and {other}")

    def reseed(self, by: int = 101, m: int | None = None) -> FilterParams:
        """Independent functions; a key stays in its block."""
        return replace(self, seed=self.seed + by, m=m or self.m, block_seed=self._block_seed)

    @property
    def _block_seed(self) -> int:
        return self.block_seed or self.seed

    def to_json(self) -> str:
        return json.dumps(asdict(self), sort_keys=True)

    @staticmethod
    def from_json(text: str) -> FilterParams:
        return FilterParams(**json.loads(text))

    # Spark expressions ----------------------------------------------------------------------------------------

    def slots(self, key: Column) -> list[Column]:
        """The k positions inside the block, possibly with repeats."""
        m = self.m
        if self.family == "frac":
            v = key.cast("double")
            return [F.floor(F.lit(float(m)) * (F.lit(a) * v - F.floor(F.lit(a) * v))) for a in self.alphas]
        if self.family == "md5":
            return [F.conv(F.substring(self._digest(key, i // 4), 1 + 8 * (i % 4), 8), 16, 10).cast("long") % m for i in range(self.k)]
        if self.family == "xx":
            one, two = F.xxhash64(F.lit(self.seed), key), F.xxhash64(F.lit(self.seed + 7), key).bitwiseOR(F.lit(1))
            return [F.pmod(F.xxhash64(one, F.lit(i)) if i > 1 else (one if i == 0 else two), F.lit(m)) for i in range(self.k)]
        raise ValueError(self.family)

    def _digest(self, key: Column, part: int) -> Column:
        return F.md5(F.concat(F.lit(f"{self.seed}:{part}:"), key.cast("string")))

    def block(self, key: Column) -> Column:
        if self.blocks == 1:
            return F.lit(0).cast("long")
        if self.family == "xx":
            return F.pmod(F.xxhash64(F.lit(self._block_seed - 1), key), F.lit(self.blocks))
        return F.conv(F.substring(F.md5(F.concat(F.lit(f"{self._block_seed}:block:"), key.cast("string"))), 1, 8), 16, 10).cast("long") % self.blocks

    def positions(self, key: Column) -> Column:
        """Distinct positions of a key over all blocks; a position that two functions share counts once."""
        base = self.block(key) * self.m if self.blocks > 1 else None
        own = [(s if base is None else base + s).cast("long") for s in self.slots(key)]
        return F.array_distinct(F.array(*own))

    # The same in SQL --------------------------------------------------------------------------------------------

    def slots_sql(self, key: str, m: str | None = None) -> list[str]:
        """m: an SQL expression for the number of counters, if the statement itself sizes the filter."""
        m = m or str(self.m)
        if self.family == "frac":
            v = f"({key})::DOUBLE"
            return [f"floor(({m})::DOUBLE * ({a!r}::DOUBLE * {v} - floor({a!r}::DOUBLE * {v})))::BIGINT" for a in self.alphas]
        if self.family == "md5":
            return [
                f"(('0x' || substr(md5('{self.seed}:{i // 4}:' || ({key})::VARCHAR), {1 + 8 * (i % 4)}, 8))::BIGINT % ({m}))"
                for i in range(self.k)
            ]
        raise ValueError("this family has no SQL form")

    def block_sql(self, key: str) -> str:
        if self.blocks == 1:
            return "0"
        return f"(('0x' || substr(md5('{self._block_seed}:block:' || ({key})::VARCHAR), 1, 8))::BIGINT % {self.blocks})"

    def positions_sql(self, key: str, m: str | None = None) -> str:
        base = f"{self.block_sql(key)} * ({m or self.m}) + " if self.blocks > 1 else ""
        return "list_distinct([" + ", ".join(base + s for s in self.slots_sql(key, m)) + "])"
