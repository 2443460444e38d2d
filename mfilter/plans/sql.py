"""SQL forms of the filter methods, put together from parts, for comparison on another engine."""

from __future__ import annotations

from ..functions.params import BEST_LOAD, FilterParams
from ..sources.tables import WORD

#: The key multisets by name: a statement with one column, key.
KEYS = {
    "part": "SELECT l_partkey AS key FROM lineitem",
    "order": "SELECT l_orderkey AS key FROM lineitem",
    "supp": "SELECT l_suppkey AS key FROM lineitem",
    "cust": "SELECT o_custkey AS key FROM orders",
    "user": "SELECT user_id AS key FROM events",
    "odate": "SELECT o_orderdate::DATE::VARCHAR AS key FROM orders",
    "word": f"SELECT unnest(regexp_extract_all(lower(text), '{WORD}')) AS key FROM documents",
    "line": "SELECT key FROM (SELECT unnest(string_split(text, chr(10))) AS key FROM documents) WHERE key <> ''",
}


def size(keys: str, k: int = 5, gamma: float = BEST_LOAD) -> str:
    """The number of counters that FilterParams.exactly_for gives."""
    return f"(SELECT greatest({k}, ceil(count(DISTINCT key) * {k} / {gamma!r}::DOUBLE))::BIGINT FROM ({keys}))"


def counts(keys: str, weight: str = "1") -> str:
    return f"SELECT key, sum({weight})::BIGINT AS f FROM ({keys}) WHERE key IS NOT NULL GROUP BY key"


def cells(count: str, p: FilterParams, m: str) -> str:
    """count: a statement with key, f."""
    return f"""SELECT pos, sum(f)::BIGINT AS cnt FROM (SELECT f, unnest({p.positions_sql('key', 'm')}) AS pos FROM ({count}), (SELECT {m} AS m))
      GROUP BY pos HAVING sum(f) <> 0"""


def estimates(keys: str, cell: str, p: FilterParams, m: str) -> str:
    """key, est, n_min of the distinct keys."""
    return f"""SELECT key, min(c)::BIGINT AS est, (count(*) FILTER (c = low))::INT AS n_min FROM (
      SELECT key, c, min(c) OVER (PARTITION BY key) AS low FROM (
        SELECT key, coalesce(cnt, 0) AS c FROM (SELECT key, unnest({p.positions_sql('key', 'm')}) AS pos FROM (SELECT DISTINCT key FROM ({keys})), (SELECT {m} AS m)) LEFT JOIN ({cell}) USING (pos)))
      GROUP BY key"""


def recurring_estimates(keys: str, primary: str, secondary: str, p: FilterParams, m: str, q: FilterParams, m2: str, trust: str = "a.n_min > 1", extra: str = "") -> str:
    use = f"NOT ({trust}) AND b.est > 0"
    return f"""SELECT a.key, CASE WHEN {use} THEN b.est ELSE a.est END AS est, CASE WHEN {use} THEN 'secondary' ELSE 'primary' END AS from_side
      FROM ({estimates(keys, primary, p, m)}) a JOIN ({estimates(keys, secondary, q, m2)}) b USING (key) {extra}"""
