"""Quality rules: minimum-covariance-determinant outliers of text statistics, per language and source.

Every text gives a vector of transformed statistics. For each language and source the location and scatter come from
the h = 75 % of its vectors with the least determinant, found from two starts by concentration steps that all groups
take together as aggregates, until no determinant falls any more; documents at a large Mahalanobis distance are rejected. A language and source with
too few vectors for a scatter is judged by the estimate of its language, and a language with too few by that of all
documents, so every document past the base rules is tested. DataFrame functions only.

Defined cases: a null, empty or wordless text has zero counts and fails the base rules; null lang or source are groups
of their own; groups too flat for a scatter, and all documents together if they are few, take a floor on the variances;
repeated rows count each; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

NOT_WORD = "[\\x20\\x09-\\x0D]+"
#: Base rules.
MIN_WORDS = 50
MAX_REPEAT_PERCENT = 50
#: Method parameters: share of a group that the estimate covers, most concentration steps, the fall of a log determinant
#: that counts, least rows of an estimate, least variance of
#: each transformed statistic (most texts have no symbol or repeated line, so their own scatter may vanish), and the
#: squared distance beyond which a vector is rejected (above the 0.9999 quantile 23.5 of chi square with four degrees).
COVER = 0.75
STEPS = 20
FALL = 1e-6
LEAST_GROUP = 30
FLOORS = (0.0009, 0.0064, 0.25, 0.0064)
CUTOFF = 48.0
#: Fixed value: makes the scatter of the inner 75 % of four normal dimensions unbiased.
SCALE = 1.86
DIMS = 4


def _words(text: Column) -> Column:
    return F.filter(F.split(F.coalesce(text, F.lit("")), NOT_WORD), lambda w: w != "")


def repeated_words(words: Column) -> Column:
    """Words that lie in a window of three found at least twice: equal windows meet in sorted order, and the flagged
    starts, sorted again, add at most three words each."""
    n = F.size(words)
    grams = F.when(
        n >= 3,
        F.transform(
            F.sequence(F.lit(0), n - 3),
            lambda i: F.struct(F.xxhash64(F.get(words, i), F.get(words, i + 1), F.get(words, i + 2)).alias("g"), i.alias("i")),
        ),
    )
    return F.sort_array(grams)


def repeated_starts(grams: Column) -> Column:
    same = lambda i, j: F.get(grams, i)["g"] == F.get(grams, j)["g"]
    return F.sort_array(
        F.transform(
            F.filter(grams, lambda x, i: F.coalesce(same(i, i - 1), F.lit(False)) | F.coalesce(same(i, i + 1), F.lit(False))),
            lambda x: x["i"],
        )
    )


def covered(starts: Column) -> Column:
    return F.coalesce(
        F.aggregate(
            starts,
            F.struct(F.lit(0).alias("n"), F.lit(-3).alias("p")),
            lambda a, p: F.struct((a["n"] + F.least(F.lit(3), p - a["p"])).alias("n"), p.alias("p")),
            lambda a: a["n"],
        ),
        F.lit(0),
    ).cast("long")


def statistics(docs: DataFrame) -> DataFrame:
    """docs: doc_id, text, lang, source. Returns doc_id, lang, source and the counts of every whole text."""
    text = F.coalesce(F.col("text"), F.lit(""))
    lines = F.filter(F.split(text, "\n", -1), lambda x: x.rlike("[^\\x20\\x09-\\x0D]"))
    step = docs.select("doc_id", "lang", "source", "text", common.once(_words(F.col("text")), "_w"))
    step = step.select(
        "doc_id", "lang", "source",
        F.size("_w").cast("long").alias("n_words"),
        F.coalesce(F.length(F.array_join("_w", "")), F.lit(0)).cast("long").alias("word_chars"),
        (F.length(text) - F.length(F.regexp_replace(text, "[#*$%&|<>]", ""))).cast("long").alias("n_symbols"),
        lines.alias("_l"),
        common.once(repeated_words(F.col("_w")), "_g"),
    )
    step = step.withColumn("_s", repeated_starts(F.col("_g")))
    return step.select(
        "doc_id", "lang", "source", "n_words", "word_chars", "n_symbols",
        (F.size("_l") - F.size(F.array_distinct("_l"))).cast("long").alias("n_dup_lines"),
        covered(F.col("_s")).alias("n_repeat_words"),
    ).withColumn(
        "base_failed",
        (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words")),
    )


def vector(n: Column) -> list[Column]:
    """Transformed statistics: mean word length, symbols and repeated words per word and repeated lines, damped."""
    return [
        F.log1p(F.col("word_chars") / n),
        F.sqrt(F.col("n_symbols") / n),
        F.log1p(F.col("n_dup_lines").cast("double")),
        F.sqrt(F.col("n_repeat_words") / n),
    ]


def _factor(params: DataFrame, scale: float) -> DataFrame:
    """Adds w00.. , the inverse of the Cholesky factor of each group's scatter, one generated row of it at a time, so
    that no expression holds another one twice."""
    cov = lambda i, j: F.coalesce(F.col(f"c{i}{j}"), F.lit(0.0)) * scale + (FLOORS[i] if i == j else 0.0)
    dot = lambda pairs: reduce(lambda s, ab: s + F.col(ab[0]) * F.col(ab[1]), pairs, F.lit(0.0))
    for i in range(DIMS):
        for j in range(i):
            part = (cov(i, j) - dot([(f"l{i}{k}", f"l{j}{k}") for k in range(j)])) / F.col(f"l{j}{j}")
            params = params.select("*", common.once(part, f"l{i}{j}"))
        rest = cov(i, i) - dot([(f"l{i}{k}", f"l{i}{k}") for k in range(i)])
        params = params.select("*", common.once(F.sqrt(F.greatest(rest, F.lit(min(FLOORS) / 10))), f"l{i}{i}"))
        for j in range(i + 1):
            part = F.lit(1.0) if i == j else -dot([(f"l{i}{k}", f"w{k}{j}") for k in range(j, i)])
            params = params.select("*", common.once(part / F.col(f"l{i}{i}"), f"w{i}{j}"))
    return params


def _estimates(rows: DataFrame, keys: list[str]) -> DataFrame:
    """Mean and scatter of each group's rows, as columns m0.. and c00..; one row per group."""
    aggs = [F.count(F.lit(1)).alias("_n")] + [F.avg(f"v{i}").alias(f"m{i}") for i in range(DIMS)]
    aggs += [F.covar_pop(f"v{i}", f"v{j}").alias(f"c{i}{j}") for i in range(DIMS) for j in range(i + 1)]
    return rows.groupBy(*keys).agg(*aggs)


def _distance(rows: DataFrame, params: DataFrame, keys: list[str], scale: float) -> DataFrame:
    params = _factor(params, scale)
    names = ["_n"] + [f"m{i}" for i in range(DIMS)] + [f"w{i}{j}" for i in range(DIMS) for j in range(i + 1)]
    own = params.select(*[F.col(k).alias(f"_p{k}") for k in keys], *names)
    on = reduce(lambda a, k: a & F.col(k).eqNullSafe(F.col(f"_p{k}")), keys, F.lit(True))
    d = [F.col(f"v{i}") - F.col(f"m{i}") for i in range(DIMS)]
    y = [reduce(lambda a, b: a + b, [F.col(f"w{i}{j}") * d[j] for j in range(i + 1)]) for i in range(DIMS)]
    d2 = reduce(lambda a, b: a + b, [F.pow(v, F.lit(2.0)) for v in y])
    return rows.join(own, on, "left").select(*rows.columns, F.coalesce("_n", F.lit(0)).alias("_n"), d2.alias("d2"))


def robust_distances(rows: DataFrame, keys: list[str], steps: int = STEPS) -> DataFrame:
    """rows: keys and v0... Adds d2, the squared distance from the group's minimum-covariance-determinant estimate.

    Starts: the group's medians with the spread of each value, and its mean with its whole scatter. Step: the COVER share
    with the least distances gives the next mean and scatter, of which the determinant never rises; it is repeated until
    none falls by more than FALL. Of the starts the one with the least determinant stays. The quantiles are the sketched
    percentile aggregate at 1/10000 rank error, so a group of any size is summed map-side, and exact for groups of fewer
    rows than that. Only the largest fall reaches the driver.
    """
    med = rows.groupBy(*keys).agg(
        *[F.percentile_approx(f"v{i}", [0.25, 0.5, 0.75], 10000).alias(f"q{i}") for i in range(DIMS)],
        F.count(F.lit(1)).alias("_n"),
    )
    medians = med.select(
        *keys, "_n",
        *[F.col(f"q{i}")[1].alias(f"m{i}") for i in range(DIMS)],
        *[
            (F.pow((F.col(f"q{i}")[2] - F.col(f"q{i}")[0]) / 1.349, 2) if i == j else F.lit(0.0)).alias(f"c{i}{j}")
            for i in range(DIMS) for j in range(i + 1)
        ],
    )
    means = _estimates(rows, keys)
    by = [*keys, "start"]
    params = medians.withColumn("start", F.lit(0)).unionByName(means.withColumn("start", F.lit(1)))
    params = common.materialize(params.withColumn("log_det", F.lit(float("inf"))), "mcd")
    twice = rows.select(*keys, *[f"v{i}" for i in range(DIMS)], F.explode(F.array(F.lit(0), F.lit(1))).alias("start"))
    scale = 1.0
    for _ in range(steps):
        seen = _distance(twice, params, by, scale)
        cut = seen.groupBy(*by).agg(F.percentile_approx("d2", COVER, 10000).alias("_cut"))
        own = cut.select(*[F.col(c).alias(f"_c{c}") for c in by], "_cut")
        on = reduce(lambda a, c: a & F.col(c).eqNullSafe(F.col(f"_c{c}")), by, F.lit(True))
        near = seen.drop("_n").join(own, on).where("d2 <= _cut")
        scale = SCALE
        new = _factor(_estimates(near, by), scale).withColumn("log_det", reduce(lambda a, b: a + b, [2 * F.log(f"l{i}{i}") for i in range(DIMS)]))
        new = common.materialize(new.select(*params.columns), "mcd")
        before = params.select(*[F.col(c).alias(f"_c{c}") for c in by], F.col("log_det").alias("_before"))
        fall = new.join(before, on).agg(F.max(F.col("_before") - F.col("log_det"))).first()[0]
        common.drop_files(params)
        params = new
        if fall is None or fall <= FALL:
            break
    best = params.groupBy(*[F.col(c).alias(f"_c{c}") for c in keys]).agg(F.min(F.struct("log_det", "start")).alias("_best"))
    on = reduce(lambda a, c: a & F.col(c).eqNullSafe(F.col(f"_c{c}")), keys, F.col("start") == F.col("_best.start"))
    return _distance(rows, params.join(best, on).select(*params.columns), keys, scale)


def pooled(rows: DataFrame) -> DataFrame:
    """rows: lang, source and more. Returns the rows once for each estimate that they are part of, with its keys pool (0: of
    a language and source, 1: of a language, 2: of all), p_lang and p_source, and whether it judges the row (own)."""
    groups = rows.groupBy("lang", "source").agg(F.count(F.lit(1)).alias("_c"))
    langs = groups.groupBy(F.col("lang").alias("_l")).agg(F.sum("_c").alias("_cl"), F.min("_c").alias("_least"))
    any_few = langs.agg(F.coalesce(F.min("_cl") < LEAST_GROUP, F.lit(False)).alias("_few"))
    pool = F.when(F.col("_c") >= LEAST_GROUP, 0).when(F.col("_cl") >= LEAST_GROUP, 1).otherwise(2)
    parts = [(pool == 0, 0), ((F.col("_least") < LEAST_GROUP) & (F.col("_cl") >= LEAST_GROUP), 1), (F.col("_few"), 2)]
    parts = F.array_compact(F.array(*[F.when(needed, F.lit(level)) for needed, level in parts]))
    groups = groups.join(langs, F.col("lang").eqNullSafe(F.col("_l"))).crossJoin(F.broadcast(any_few)).select(
        F.col("lang").alias("_gl"), F.col("source").alias("_gs"), pool.alias("_pool"), parts.alias("_parts")
    )
    on = F.col("lang").eqNullSafe(F.col("_gl")) & F.col("source").eqNullSafe(F.col("_gs"))
    return rows.join(groups, on).select(*rows.columns, "_pool", F.explode("_parts").alias("pool")).select(
        *rows.columns, "pool", F.when(F.col("pool") < 2, F.col("lang")).alias("p_lang"),
        F.when(F.col("pool") < 1, F.col("source")).alias("p_source"), (F.col("pool") == F.col("_pool")).alias("own"),
    )


def judge(docs: DataFrame, cutoff: float = CUTOFF) -> DataFrame:
    """Returns doc_id, lang, source, the statistics, base_failed, d2 (null if it failed) and kept."""
    stats = common.materialize(statistics(docs), "stats")
    n = F.greatest(F.col("n_words"), F.lit(1))
    rows = stats.where("NOT base_failed").select("*", *[v.alias(f"v{i}") for i, v in enumerate(vector(n))])
    rows = common.materialize(pooled(rows), "pools")
    seen = robust_distances(rows, ["pool", "p_lang", "p_source"]).where("own")
    seen = seen.withColumn("kept", F.col("d2") <= cutoff)
    cols = [*stats.columns, "d2", "kept"]
    failed = stats.where("base_failed").select("*", F.lit(None).cast("double").alias("d2"), F.lit(False).alias("kept"))
    return seen.select(*cols).unionByName(failed.select(*cols))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(common.table(spark, sf_dir, "documents")).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "d2"
    )
