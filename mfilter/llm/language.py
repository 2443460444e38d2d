"""Language identification in two steps: the family first, then one-versus-one machines among its languages.

Features are the relative frequencies of hashed letter pairs and triples, with word ends, of the whole lowered text.
One linear support vector machine per family (against the rest) picks the family; one per pair of its languages votes
within it. The machines are fitted on the driver on a bounded sample of the labelled rows, about SAMPLE per language and
SAMPLE_ROWS in all, which bounds the driver's memory at any number of languages.

Defined cases: a null text, or one without a letter, is `und` with score 0, as is every text if no row is labelled;
repeated rows are predicted alike; texts of any length are taken whole; an empty table gives no rows; extra columns
are ignored.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

SAMPLE = 300
SAMPLE_ROWS = 12_000
BUCKETS = 1 << 13
UNKNOWN = "und"
#: Language families by ISO 639-1 code; a code that is not listed is a family of its own.
FAMILIES = {
    "germanic": ("en", "de", "nl", "sv", "da", "no", "nb", "nn", "is", "af"),
    "romance": ("fr", "es", "it", "pt", "ro", "ca", "gl"),
    "slavic": ("ru", "uk", "be", "pl", "cs", "sk", "bg", "sr", "hr", "sl", "mk"),
    "uralic": ("fi", "et", "hu"),
    "turkic": ("tr", "az", "kk", "uz"),
    "indic": ("hi", "bn", "ur", "mr", "ne", "pa", "gu"),
}


def family_of(lang: str) -> str:
    return next((f for f, codes in FAMILIES.items() if lang in codes), lang)


def _letters() -> np.ndarray:
    """For each code point: itself if it is a letter, else 0."""
    return np.fromiter((i if chr(i).isalpha() else 0 for i in range(0x110000)), np.uint32, 0x110000)


def features(text: str, letters: np.ndarray) -> np.ndarray | None:
    """Bucket numbers of the pairs and triples of letters, runs of other characters standing as one word end."""
    a = letters[np.frombuffer(text.lower().encode("utf-32-le", "replace"), np.uint32)]
    is_letter = a > 0
    if not is_letter.any():
        return None
    a = np.concatenate([[0], a[is_letter | np.concatenate([[False], is_letter[:-1]])], [0, 0]]).astype(np.uint32)
    pair = a[:-1] * np.uint32(0x9E3779B1) + a[1:] * np.uint32(0x85EBCA6B)
    triple = pair[:-1] * np.uint32(0x27D4EB2F) + a[2:] * np.uint32(0xC2B2AE35)
    shift = np.uint32(32 - BUCKETS.bit_length() + 1)
    mixed = np.concatenate([pair, triple ^ (triple >> np.uint32(15))])
    return (mixed * np.uint32(0x165667B1)) >> shift


def fit_machine(x: np.ndarray, y: np.ndarray, penalty: float = 1e-5, steps: int = 150) -> tuple[np.ndarray, float]:
    """Linear support vector machine by accelerated descent on the squared hinge loss; y is -1 or 1, classes balanced."""
    n, weight = len(y), np.where(y > 0, 0.5 / max(1, (y > 0).sum()), 0.5 / max(1, (y < 0).sum())).astype(np.float32)
    bound = float((weight * (np.einsum("ij,ij->i", x, x) + 1)).sum()) * 2 + penalty
    w, v, b, c, t = np.zeros(x.shape[1], np.float32), np.zeros(x.shape[1], np.float32), 0.0, 0.0, 1.0
    for _ in range(steps):
        slack = np.maximum(0, 1 - y * (x @ v + c)) * weight * y
        w2, b2 = v - (penalty * v - 2 * (slack @ x)) / bound, c + 2 * float(slack.sum()) / bound
        t2 = (1 + (1 + 4 * t * t) ** 0.5) / 2
        v, c = w2 + (t - 1) / t2 * (w2 - w), b2 + (t - 1) / t2 * (b2 - b)
        w, b, t = w2, b2, t2
    return w, b


class Model:
    """languages; weights (buckets x machines) and biases; the machines: families first, then language pairs. x, the
    features, are scaled in place, so that the sample is held once."""

    def __init__(self, x: np.ndarray, langs: list[str]):
        self.languages = sorted(set(langs))
        self.families = sorted({family_of(x) for x in self.languages})
        self.members = {f: [x for x in self.languages if family_of(x) == f] for f in self.families}
        of = np.array(langs)
        fam = np.array([family_of(x) for x in langs])
        scale = np.ones(BUCKETS, np.float32)
        if len(x):
            mean = x.mean(axis=0)
            scale = (1e-6 + np.maximum(0, np.einsum("ij,ij->j", x, x) / len(x) - mean * mean)).astype(np.float32) ** -0.5
            x *= scale
            size = max(1e-9, float(np.sqrt(np.einsum("ij,ij->", x, x) / len(x))))
            x /= size
            scale /= size
        self.rows: list[np.ndarray] = []
        self.bias: list[float] = []
        self.pairs: dict[tuple[str, str], int] = {}
        self.roots: dict[str, int] = {}
        if len(self.families) > 1:
            for f in self.families:
                self.roots[f] = self._add(x, np.where(fam == f, 1, -1).astype(np.float32))
        for f in self.families:
            for a, b in combinations(self.members[f], 2):
                own = x[(of == a) | (of == b)]
                norm = float(np.sqrt(np.einsum("ij,ij->", own, own) / len(own))) or 1.0
                own /= norm
                self.pairs[a, b] = self._add(own, np.where(of[(of == a) | (of == b)] == a, 1, -1).astype(np.float32), norm)
        # The scaling of the features is folded into the weights.
        self.weights = (np.stack(self.rows, axis=1) * scale[:, None]).astype(np.float32) if self.rows else np.zeros((BUCKETS, 0), np.float32)
        self.biases = np.array(self.bias)
        del self.rows, self.bias

    def _add(self, x, y, norm: float = 1.0) -> int:
        w, b = fit_machine(x, y)
        self.rows.append(w / norm)
        self.bias.append(b)
        return len(self.rows) - 1

    def predict(self, buckets: np.ndarray | None) -> tuple[str, float]:
        if buckets is None or not self.languages:
            return UNKNOWN, 0.0
        margins = np.bincount(buckets, minlength=BUCKETS).astype(np.float32) @ self.weights / len(buckets) + self.biases
        family, least = self.families[0], 9.0
        if self.roots:
            family = max(self.families, key=lambda f: margins[self.roots[f]])
            least = margins[self.roots[family]]
        votes = {x: [0, 0.0, 9.0] for x in self.members[family]}
        for (a, b), k in self.pairs.items():
            if a in votes:
                for lang, m in ((a, margins[k]), (b, -margins[k])):
                    votes[lang][0] += m > 0
                    votes[lang][1] += m
                    votes[lang][2] = min(votes[lang][2], m)
        lang = max(sorted(votes), key=lambda x: votes[x][:2])
        return lang, float(1 / (1 + np.exp(-2 * min(least, votes[lang][2]))))


def _featurizer():
    def run(batches):
        letters = _letters()
        for batch in common.slices(batches):
            langs, numbers, counts = [], [], []
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                found = features(text.as_py() or "", letters)
                if found is not None:
                    n = np.bincount(found, minlength=BUCKETS)
                    at = np.flatnonzero(n)
                    langs.append(lang)
                    numbers.append(at.astype("<u2").tobytes())
                    counts.append((n[at] / len(found)).astype("<f4").tobytes())
            yield pa.record_batch([pa.array(langs, pa.string()), pa.array(numbers, pa.binary()), pa.array(counts, pa.binary())], ["lang", "at", "freq"])

    return run


def fit(labelled: DataFrame, sample: int = SAMPLE) -> Model:
    """labelled: doc_id, text, lang. Takes the sample of each language by the hash of doc_id, so reruns agree."""
    labelled = labelled.where(F.col("lang").isNotNull() & (F.col("lang") != UNKNOWN) & F.col("text").isNotNull())
    counts = {r["lang"]: r["n"] for r in labelled.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    place = F.pmod(F.xxhash64(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))), F.lit(1 << 30))
    sample = min(sample, max(1, SAMPLE_ROWS // max(1, len(counts))))
    share = F.lit(0)
    for lang, n in counts.items():
        share = F.when(F.col("lang") == lang, F.lit(int(min(1.0, sample / n) * (1 << 30)))).otherwise(share)
    rows = labelled.where(place < share).select("lang", "text").mapInArrow(_featurizer(), "lang string, at binary, freq binary")
    found = rows.limit(2 * sample * max(1, len(counts))).collect()
    found.sort(key=lambda r: (r["lang"], r["at"], r["freq"]))
    x = np.zeros((len(found), BUCKETS), np.float32)
    for i, r in enumerate(found):
        x[i, np.frombuffer(r["at"], "<u2")] = np.frombuffer(r["freq"], "<f4")
    return Model(x, [r["lang"] for r in found])


def _predictor(shared):
    def run(batches):
        model, letters = shared.value, _letters()
        for batch in common.slices(batches):
            found = [model.predict(features(t.as_py() or "", letters)) for t in batch.column(1)]
            yield pa.record_batch(
                [batch.column(0), pa.array([f[0] for f in found], pa.string()), pa.array([f[1] for f in found], pa.float64())],
                ["doc_id", "lang_pred", "score"],
            )

    return run


def identify(docs: DataFrame, model: Model) -> DataFrame:
    """docs: doc_id, text. Returns doc_id, lang_pred, score. The model is of a size that the language count fixes."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(_predictor(shared), f"doc_id {kind}, lang_pred string, score double")


def held_out(doc_id: Column) -> Column:
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % 3 == 1


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    model = fit(docs.where(~held_out(F.col("doc_id"))))
    return identify(docs, model).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in no language (`und`) go; the others keep their columns, lang being the prediction."""
    model = fit(docs.where(~held_out(F.col("doc_id"))))
    shared = spark.sparkContext.broadcast(model)
    names = docs.columns

    def run(batches):
        model, letters = shared.value, _letters()
        for batch in common.slices(batches):
            found = [model.predict(features(t.as_py() or "", letters))[0] for t in batch.column("text")]
            batch = batch.set_column(names.index("lang"), "lang", pa.array(found, pa.string()))
            yield batch.filter(pa.array([f != UNKNOWN for f in found], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
