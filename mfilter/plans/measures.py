"""Accuracy, size and cost measures, and their closed forms."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import codes
from ..functions.params import bloom_error


def accuracy(seen: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """seen: f and est per distinct key. Error ratio, additive error (root of the mean square), the share of the errors
    that are too low (null without errors), their mean size and the average frequency they are held against."""
    wrong, e = F.col("est") != F.col("f"), (F.col("est") - F.col("f")).cast("double")
    return seen.groupBy(*by).agg(
        F.count(F.lit(1)).alias("n"),
        F.round(F.avg(wrong.cast("int")), 6).alias("error_ratio"),
        F.round(F.sqrt(F.avg(e * e)), 6).alias("additive_error"),
        F.round(F.count_if(F.col("est") < F.col("f")) / F.nullif(F.count_if(wrong), F.lit(0)), 6).alias("false_negative_share"),
        F.round(F.avg(F.when(wrong, e)), 6).alias("mean_error"),
        F.round(F.avg("f"), 6).alias("mean_frequency"),
    )


def accuracy_sql(seen: str, by: str = "") -> str:
    group, cols = (f"GROUP BY {by}", f"{by}, ") if by else ("", "")
    return f"""SELECT {cols}count(*) AS n, round(avg((est <> f)::INT), 6) AS error_ratio,
      round(sqrt(avg((est - f)::DOUBLE * (est - f)::DOUBLE)), 6) AS additive_error,
      round(count(*) FILTER (est < f)::DOUBLE / nullif(count(*) FILTER (est <> f), 0), 6) AS false_negative_share,
      round(avg((est - f)::DOUBLE) FILTER (est <> f), 6) AS mean_error, round(avg(f), 6) AS mean_frequency
      FROM ({seen}) {group}"""


def recurring_parts(n: int, k: int, gamma: float, p_r: float, p_e_r: float, share: float = 0.5) -> dict[str, float]:
    """What follows from the share of keys with a recurring minimum and their error, for a secondary of share * m."""
    m = n * k / gamma
    e_b = (1 - math.exp(-gamma)) ** k
    gamma_s = n * (1 - p_r) * k / (share * m)
    e_s = (1 - math.exp(-gamma_s)) ** k
    e_rm = p_r * p_e_r + (1 - p_r) * e_s
    return {"e_b": e_b, "gamma_s": gamma_s, "e_b_s": e_s, "e_rm": e_rm, "gain": e_b / e_rm}


def predicted_error_ratio(p_r: float, p_e_r: float, extra: float, k_new: int, k: int = 5, gamma: float = 0.7) -> float:
    """Error of a minimum-selection filter with the extra memory over that of a recurring-minimum filter that uses it as
    its secondary; above 1 favours the latter."""
    n = 1000
    m = n * k / gamma
    ms = (1 - math.exp(-n * k_new / (m * (1 + extra)))) ** k_new
    return ms / recurring_parts(n, k, gamma, p_r, p_e_r, extra)["e_rm"]


def bits_bounds(n: int, total: int, k: int) -> tuple[float, float]:
    """Lower and upper bound of the bits of the bare counters."""
    return k * (n - 1 + math.log2(total)), k * n * math.log2(total / n)


ENCODINGS = ("fixed", "binary", "log", "elias", *codes.STEPS)


def encoded_bits(cells: DataFrame, m: int, total: int) -> DataFrame:
    """Bits of every encoding of a filter's m counters, absent ones being 0. total: occurrences, for the fixed width.
    Columns encoding, bits, bits_per_counter."""
    c = F.col("cnt")
    log = F.log2(c.cast("double"))
    exprs = {
        "fixed": F.lit(max(1, math.ceil(math.log2(max(2, total))))), "binary": codes.bit_length(c), "log": log,
        "elias": codes.elias_length(c + 1), **{n: codes.steps_length(c, w) for n, w in codes.STEPS.items()},
    }
    zero = {"fixed": exprs["fixed"], "binary": F.lit(1), "log": F.lit(0), "elias": F.lit(1), **{n: F.lit(1 + w[0]) for n, w in codes.STEPS.items()}}
    absent = F.lit(m) - F.count(F.lit(1))
    one = cells.agg(*[F.round(F.coalesce(F.sum(e), F.lit(0)) + absent * zero[n], 3).cast("double").alias(n) for n, e in exprs.items()])
    return one.select(F.explode(F.array(*[F.struct(F.lit(n).alias("encoding"), F.col(n).alias("bits")) for n in exprs])).alias("x")).select(
        "x.encoding", "x.bits", F.round(F.col("x.bits") / m, 6).alias("bits_per_counter")
    )


def error_of_size(n: int, k: int, m: int) -> float:
    return bloom_error(n, k, m)
