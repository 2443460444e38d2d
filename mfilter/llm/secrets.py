"""Secret scans: candidates by pattern, then a random forest that removes the false positives.

Candidates are long runs of key characters that hold a digit or a change of case, runs with a known prefix, values
assigned to a name, bearer values and passwords in addresses. The forest sees the candidate's length and characters,
how usual its character transitions are in words, how much of it a dictionary covers, the path it was found at and the
words beside it. The dictionary and the transitions come from the documents: their most frequent words, of a bounded
number, counted over all texts. The forest is fitted on the driver on labelled findings; `labelled_findings` makes a
seeded set of fixed size around the dictionary's words, and any other set of the same form can be given.

A very long candidate is judged by its windows, each half over the one before it; the highest score counts.

Defined cases: null and empty texts have no candidate; texts and candidates of any length are taken whole; of
overlapping candidates the earlier stays; repeated rows are scanned each; words of equal frequency enter the dictionary
all or not at all; without any word in the documents it holds made-up ones; an empty table gives no rows; extra columns
are ignored by `scan` and kept by `redact`.
"""

from __future__ import annotations

import hashlib
import math
import random
import re
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

FINDINGS = 4000
TREES = 40
TREE_DEPTH = 10
THRESHOLD = 0.5
SEED = 31
MASK = "[SECRET]"
#: Words of the dictionary, characters beside a candidate that features look at, length beyond which a candidate is judged by
#: windows, and their length.
DICTIONARY = 20_000
CONTEXT = 48
LONG = 256
WINDOW = 64

#: Names that announce a secret, words that announce a digest, placeholders, and prefixes of keys.
NAMES = ("password", "passwd", "pwd", "passphrase", "secret", "token", "apikey", "api_key", "api-key", "access_key", "accesskey", "auth", "bearer", "credential", "credentials", "private_key", "client_secret", "key")
DIGESTS = ("sha1", "sha256", "sha512", "md5", "checksum", "digest", "commit", "revision", "etag", "uuid", "guid", "hash", "build", "version", "id", "isbn", "order", "invoice")
FILLERS = ("example", "changeme", "placeholder", "yourkey", "your_api_key", "dummy", "sample", "xxxx", "test", "todo", "none", "null", "default", "undefined")
PREFIXES = ("AKIA", "ASIA", "ghp_", "gho_", "sk-", "sk_", "xox", "AIza", "eyJ", "glpat-", "npm_")

_ASSIGNED = r"(?:(?<![A-Za-z0-9])|(?<=[a-z0-9])(?=[A-Z]))(?i:(?:[a-z0-9]{1,40}[_\-]){0,6}(?:pass(?:word|wd|phrase)?|pwd|secret|token|api[_\-]?key|access[_\-]?key(?:[_\-]?id)?|auth|credentials?|bearer|private[_\-]?key)[\"']?\s{0,3}(?:[:=]|=>)\s{0,3}[\"']?)(?!(?i:bearer)\s)(?P<assigned>[^\s\"'<>,;]{6,})"
_BEARER = r"(?<![A-Za-z0-9])(?i:bearer)\s{1,3}(?P<bearer>[A-Za-z0-9._~+/\-]{8,}=*)"
_URL = r"(?<=[a-z0-9])://[^\s/:@]{1,64}:(?P<url>[^\s/@]{3,})@"
_PREFIX = r"(?<![A-Za-z0-9])(?P<prefix>(?:AKIA|ASIA)[A-Z0-9]{16})(?![A-Za-z0-9])"
_LONG = r"(?<![A-Za-z0-9+/_=\-])(?P<run>[A-Za-z0-9+/_=\-]{16,})"
CANDIDATE = re.compile("|".join((_ASSIGNED, _BEARER, _URL, _PREFIX, _LONG)))
_MIXED = re.compile(r"[0-9]|[a-z][A-Z]|[A-Z]{2}[a-z]")
_WORD = re.compile(r"[^\W\d_]+")


def candidates(text: str):
    """(start, end, kind) of every candidate, in order, not overlapping."""
    for m in CANDIDATE.finditer(text):
        kind = m.lastgroup
        start, end = m.span(kind)
        if kind in ("assigned", "bearer"):
            end = start + len(m[kind].rstrip(".)]}"))
            if end - start >= 6:
                yield start, end, kind
        elif kind != "run" or _MIXED.search(m["run"]):
            yield start, end, kind


def windows(start: int, end: int) -> list[tuple[int, int]]:
    """The candidate itself, or windows of it, the last one at its end."""
    if end - start <= LONG:
        return [(start, end)]
    starts = [*range(start, end - WINDOW, WINDOW // 2), end - WINDOW]
    return [(s, s + WINDOW) for s in starts]


class Lexicon:
    """Usual letter transitions and words, from words with their counts: what random keys do not look like."""

    def __init__(self, counts: dict[str, int]):
        pairs, total = Counter(), Counter()
        for w, n in counts.items():
            for pair in zip("^" + w, w + "$"):
                pairs[pair] += n
        for (a, _), n in pairs.items():
            total[a] += n
        self.cost = {k: -math.log(n / total[k[0]]) for k, n in pairs.items()}
        self.words = {w for w in counts if len(w) >= 3}

    def transition(self, s: str) -> float:
        s = s.lower()
        steps = list(zip(s, s[1:]))
        return sum(self.cost.get(p, 8.0) for p in steps) / max(1, len(steps))

    def coverage(self, s: str) -> float:
        """Share of the characters that dictionary words cover, longest words first from each place."""
        s, at, hit = s.lower(), 0, 0
        while at < len(s):
            n = next((n for n in range(min(14, len(s) - at), 2, -1) if s[at : at + n] in self.words), 0)
            hit += n
            at += n or 1
        return hit / max(1, len(s))


def word_counts(docs: DataFrame, words: int = DICTIONARY) -> dict[str, int]:
    """The most frequent words of all texts, in lower case, of 3 to 24 letters, with their counts: all words of at least the
    least frequency, in two digits, that at most so many reach. Only these and a table of the frequencies, in two digits,
    reach the driver."""
    every = docs.select(F.explode(F.regexp_extract_all(F.lower("text"), F.lit("\\p{L}{3,24}"), F.lit(0))).alias("w"))
    scale = F.pow(F.lit(10.0), F.greatest(F.lit(0), F.length(F.col("n").cast("string")) - 2))
    counts = every.groupBy("w").agg(F.count(F.lit(1)).alias("n")).withColumn("level", (F.floor(F.col("n") / scale) * scale).cast("long"))
    counts = common.materialize(counts, "words")
    held, least = 0, None
    for level, n in sorted(((r["level"], r["c"]) for r in counts.groupBy("level").agg(F.count(F.lit(1)).alias("c")).collect()), reverse=True):
        held += n
        if held > words:
            break
        least = level
    top = [] if least is None else counts.where(F.col("level") >= least).collect()
    common.drop_files(counts)
    return {r["w"]: r["n"] for r in sorted(top, key=lambda r: (-r["n"], r["w"]))}


def describe(text: str, start: int, end: int, path: str, lexicon: Lexicon) -> list[float]:
    """The feature vector of a candidate or a window of it."""
    s = text[start:end]
    n = len(s)
    kinds = [("d" if c.isdigit() else "u" if c.isupper() else "l" if c.isalpha() else "s") for c in s]
    counts = Counter(kinds)
    freq = Counter(s)
    before, after = text[max(0, start - CONTEXT) : start].lower(), text[end : end + CONTEXT].lower()
    near = re.findall(r"[a-z0-9_\-]+", before)[-3:] + re.findall(r"[a-z0-9_\-]+", after)[:2]
    where = path.lower()
    low = s.lower()
    named = before.rstrip(" \t\"'")
    return [
        float(n),
        counts["d"] / n,
        counts["u"] / n,
        counts["l"] / n,
        counts["s"] / n,
        sum(a != b for a, b in zip(kinds, kinds[1:])) / max(1, n - 1),
        -sum(v / n * math.log2(v / n) for v in freq.values()),
        float(all(c in "0123456789abcdef" for c in low)),
        float(all(c.isdigit() or c in "-_/." for c in s)),
        float(bool(re.fullmatch(r"[0-9a-f]{8}(-[0-9a-f]{4}){3}-[0-9a-f]{12}", low))),
        float(s.startswith(PREFIXES)),
        lexicon.transition(s),
        lexicon.coverage(s),
        float(any(f in low for f in FILLERS)),
        float(len(freq)) / n,
        float(any(x in w for w in near for x in NAMES)),
        float(any(w == x for w in near for x in DIGESTS)),
        float(named.endswith(("=", ":", "=>"))),
        float(before.endswith(("\"", "'", "`"))),
        float(bool(re.search(r"(https?://|www\.|/)\S*$", before))),
        float(any(x in where for x in ("env", "config", "secret", "credential", ".pem", "settings"))),
        float(any(x in where for x in ("test", "example", "doc", "sample", "lock", "readme"))),
        float(bool(re.search(r"bearer\s*$", before))),
        float(bool(re.search(r"://[^\s/:@]+:$", before)) and after.startswith("@")),
    ]


class Forest:
    """Bagged trees on random feature subsets, split by Gini impurity; as flat arrays, so it ships as a small broadcast."""

    def __init__(self, x: np.ndarray, y: np.ndarray, trees: int, depth: int, seed: int):
        rng = np.random.default_rng(seed)
        self.trees = []
        tries = max(2, round(math.sqrt(x.shape[1])))
        for _ in range(trees):
            own = rng.integers(0, len(y), len(y))
            nodes: list[list] = []
            self._grow(nodes, x[own], y[own], depth, tries, rng)
            self.trees.append(tuple(np.array(c) for c in zip(*nodes)))

    def _grow(self, nodes, x, y, depth, tries, rng) -> int:
        at = len(nodes)
        nodes.append([-1, 0.0, 0, 0, float(y.mean())])
        if depth == 0 or len(y) < 8 or y.min() == y.max():
            return at
        best = (1e-7, -1, 0.0)
        base = y.mean() * (1 - y.mean())
        for f in rng.permutation(x.shape[1])[: tries + 2]:
            order = np.argsort(x[:, f], kind="stable")
            v, t = x[order, f], np.cumsum(y[order])
            cut = np.flatnonzero(v[1:] > v[:-1])
            if not len(cut):
                continue
            n = len(y)
            left, right = cut + 1, n - cut - 1
            p, q = t[cut] / left, (t[-1] - t[cut]) / right
            gain = base - (left * p * (1 - p) + right * q * (1 - q)) / n
            k = int(gain.argmax())
            if gain[k] > best[0]:
                best = (gain[k], f, (v[cut[k]] + v[cut[k] + 1]) / 2)
        if best[1] >= 0:
            low = x[:, best[1]] <= best[2]
            nodes[at][0], nodes[at][1] = int(best[1]), float(best[2])
            nodes[at][2] = self._grow(nodes, x[low], y[low], depth - 1, tries, rng)
            nodes[at][3] = self._grow(nodes, x[~low], y[~low], depth - 1, tries, rng)
        return at

    def score(self, x: np.ndarray) -> np.ndarray:
        total, rows = np.zeros(len(x)), np.arange(len(x))
        for feature, cut, left, right, value in self.trees:
            at = np.zeros(len(x), np.int64)
            while True:
                f = feature[at]
                inner = f >= 0
                if not inner.any():
                    break
                low = x[rows, np.maximum(f, 0)] <= cut[at]
                at = np.where(inner, np.where(low, left[at], right[at]), at)
            total += value[at]
        return total / len(self.trees)


def made_up_words(n: int = 3000, seed: int = SEED) -> dict[str, int]:
    """Words of syllables, for a corpus that has none."""
    rng = random.Random(seed)
    heads, tails = "b c d f g h k l m n p r s t v w st tr pl ch sch th qu gr".split(), "a e i o u ai ei ou en er an on in et al is um ent ung ión eau".split()
    return dict.fromkeys(("".join(rng.choice(heads) + rng.choice(tails) for _ in range(rng.randint(2, 6))) for _ in range(n)), 1)


def labelled_findings(n: int = FINDINGS, seed: int = SEED, words: list[str] | None = None) -> list[tuple[str, int, int, str, int]]:
    """A seeded set of labelled findings among the given words: (text, start, end, path, is secret). Half are secrets of
    many alphabets, lengths and ways to be written; half are what scanners report by mistake: long words, digests,
    identifiers, numbers, paths, names in code, placeholders."""
    rng = random.Random(seed)
    words = words or sorted(made_up_words())
    pick = lambda alphabet, k: "".join(rng.choice(alphabet) for _ in range(k))
    upper, lower, digits, hexa = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz", "0123456789", "0123456789abcdef"
    full = upper + lower + digits
    alphabets = (hexa, hexa.upper(), upper + "234567", lower + digits, full, full + "+/", full + "-_", full + "!@#%")
    out = []

    def prose(most: int) -> str:
        return " ".join(rng.choice(words) for _ in range(rng.randint(0, most)))

    def add(before: str, value: str, after: str, label: int) -> None:
        left = prose(8)
        left = f"{left}{rng.choice([' ', ' ', chr(10)])}{before}" if left else before
        text = f"{left}{value}{after} {prose(8)}"
        paths = ("config/settings.py", ".env", "deploy/secrets.yml", "src/main.py", "", "", "src0", "src7", "notes.txt") if label else ("docs/readme.md", "tests/test_a.py", "package-lock.json", "src/main.py", "", "", "src3", "src11", "notes.txt")
        out.append((text, len(left), len(left) + len(value), rng.choice(paths), label))

    def assign() -> tuple[str, str]:
        name = rng.choice(NAMES)
        style = rng.randint(0, 4)
        if style == 1:
            name = f"{rng.choice(words)}_{name}"
        elif style == 2:
            name = rng.choice(words) + name.title().replace("_", "").replace("-", "")
        elif style == 3:
            name = f'"{name}"'
        elif style == 4:
            name = f"export {name.upper()}".replace("-", "_")
        quote = rng.choice(["", '"', "'"])
        return f"{name}{rng.choice(['=', ' = ', ': ', ':', ' => '])}{quote}", quote

    for i in range(n // 2):
        kind = i % 8
        if kind == 0:
            add(rng.choice(["", "", "aws_access_key_id = "]), rng.choice(["AKIA", "ASIA"]) + pick(rng.choice([upper + digits, upper + "234567", upper]), 16), "", 1)
        elif kind in (1, 2, 3):
            before, quote = assign()
            add(before, pick(rng.choice(alphabets), rng.randint(12, 64)), quote, 1)
        elif kind == 4:
            before, quote = assign()
            add(before, rng.choice([pick(full + "!@#%", rng.randint(8, 24)), rng.choice(words).title() + pick(digits, rng.randint(2, 5)) + pick("!@#%$", 1)]), quote, 1)
        elif kind == 5:
            add(rng.choice(["", assign()[0]]), rng.choice(PREFIXES[2:]) + pick(full, rng.randint(24, 60)) + rng.choice(["", "", "=", "=="]), "", 1)
        elif kind == 6:
            if rng.random() < 0.5:
                add(f"{rng.choice(['Authorization: ', '', 'header '])}Bearer ", pick(rng.choice((full, full + "-_", hexa)), rng.randint(10, 80)), "", 1)
            else:
                add(f"{rng.choice(['https', 'postgres', 'redis', 'ftp'])}://{rng.choice(words)}:", pick(full + "!#%", rng.randint(6, 24)), f"@{rng.choice(words)}.example", 1)
        else:
            add(rng.choice(["", "", "key ", "-", "/".join(rng.choice(words) for _ in range(4)) + "/"]), pick(rng.choice((full, full + "+/", lower + digits)), rng.randint(24, 48)), "", 1)
    for i in range(n - n // 2):
        kind = i % 12
        long = "".join(rng.choice(words) for _ in range(rng.randint(3, 6)))
        if kind == 0:
            add("", long + rng.choice(["", str(rng.randint(0, 2030))]), rng.choice([".", ",", ""]), 0)
        elif kind == 1:
            add(f"{rng.choice(DIGESTS)}{rng.choice([' ', ': ', '=', '-'])}", pick(hexa, rng.choice([32, 40, 64])), "", 0)
        elif kind == 2:
            value = f"{pick(hexa, 8)}-{pick(hexa, 4)}-{pick(hexa, 4)}-{pick(hexa, 4)}-{pick(hexa, 12)}"
            add(rng.choice(["", "id=", "uuid: "]), value, "", 0)
        elif kind == 3:
            add(rng.choice(["", "call ", "order "]), rng.choice([pick(digits, rng.randint(16, 24)), "-".join(pick(digits, 4) for _ in range(4))]), "", 0)
        elif kind == 4:
            add(rng.choice(["http://a.example.com/", "/usr/", "https://www.example.org/x?id=", ""]), "/".join(rng.choice(words) + rng.choice(["", str(rng.randint(1, 99))]) for _ in range(4)), "", 0)
        elif kind == 5:
            add(rng.choice(["", assign()[0]]), "".join(rng.choice(words).title() for _ in range(4)) + rng.choice(["", "2", "V3"]), "", 0)
        elif kind == 6:
            add(assign()[0], rng.choice(FILLERS) + rng.choice(["", "_" + rng.choice(words), "xxxxxxxxxxxx", "123"]), "", 0)
        elif kind == 7:
            add(assign()[0], rng.choice([rng.choice(words) + rng.choice(words), "${" + rng.choice(words).upper() + "}", f"get_{rng.choice(words)}()", f"os.environ[{rng.choice(words)}]", f"self.{rng.choice(words)}_{rng.choice(words)}"]), "", 0)
        elif kind == 8:
            add("", "_".join(rng.choice(words) for _ in range(4)) + rng.choice(["", "_2024", "_v2"]), "", 0)
        elif kind == 9:
            add("bearer ", rng.choice(words) + rng.choice(words), rng.choice(["", "."]), 0)
        elif kind == 10:
            add(f"https://{rng.choice(words)}:", rng.choice(["password", "user", "${" + rng.choice(words).upper() + "}", "xxxx"]), f"@{rng.choice(words)}.example", 0)
        else:
            add("", rng.choice(["=", "-", "_", "x", "0-"]) * rng.randint(16, 60) + rng.choice(["", "1", "A1"]), "", 0)
    return out


class Scanner:
    """words: the dictionary with its counts, as of `word_counts`."""

    def __init__(self, words: dict[str, int] | None = None, findings=None, trees: int = TREES, depth: int = TREE_DEPTH, seed: int = SEED):
        words = words or made_up_words()
        findings = labelled_findings(words=sorted(words)) if findings is None else findings
        self.lexicon = Lexicon(words)
        x = np.array([describe(t, s, e, p, self.lexicon) for t, s, e, p, _ in findings])
        self.forest = Forest(x, np.array([f[4] for f in findings], float), trees, depth, seed)

    def find(self, text: str, path: str) -> list[tuple[int, int, str, float]]:
        found = list(candidates(text))
        if not found:
            return []
        parts = [(i, s, e) for i, (start, end, _) in enumerate(found) for s, e in windows(start, end)]
        x = np.array([describe(text, s, e, path, self.lexicon) for _, s, e in parts])
        best = np.zeros(len(found))
        np.maximum.at(best, [i for i, _, _ in parts], self.forest.score(x))
        return [(s, e, k, float(p)) for (s, e, k), p in zip(found, best)]


def scan(docs: DataFrame, scanner: Scanner | None = None, threshold: float = THRESHOLD) -> DataFrame:
    """docs: doc_id, text, source (the path). Without a scanner one is fitted with the dictionary of the documents. Returns a row per candidate: doc_id, start and length in code points, kind,
    score, is_secret and the SHA-256 of the candidate, which is not shown itself."""
    shared = docs.sparkSession.sparkContext.broadcast(scanner or Scanner(word_counts(docs)))
    kind = docs.schema["doc_id"].dataType.simpleString()
    names = ["doc_id", "start", "length", "kind", "score", "is_secret", "value_sha256"]

    def run(batches):
        own = shared.value
        for batch in common.slices(batches):
            rows = []
            for doc, text, path in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2).to_pylist()):
                text = text.as_py() or ""
                for s, e, what, p in own.find(text, path or ""):
                    digest = hashlib.sha256(text[s:e].encode("utf-8", "replace")).hexdigest()
                    rows.append((doc, s, e - s, what, p, p >= threshold, digest))
            types = [batch.schema.field(0).type, pa.int64(), pa.int64(), pa.string(), pa.float64(), pa.bool_(), pa.string()]
            cols = list(zip(*rows)) if rows else [[]] * len(names)
            yield pa.record_batch([pa.array(c, t) for c, t in zip(cols, types)], names)

    return docs.select("doc_id", "text", F.col("source").cast("string")).mapInArrow(
        run, f"doc_id {kind}, start long, length long, kind string, score double, is_secret boolean, value_sha256 string"
    )


def redact(docs: DataFrame, scanner: Scanner | None = None, threshold: float = THRESHOLD, mask: str = MASK) -> DataFrame:
    """docs with each secret in text replaced by the mask, and n_chars, if there is one, counted again for those texts."""
    shared = docs.sparkSession.sparkContext.broadcast(scanner or Scanner(word_counts(docs)))
    names = docs.columns

    def run(batches):
        own = shared.value
        for batch in common.slices(batches):
            texts, paths = batch.column("text").to_pylist(), batch.column("source").to_pylist()
            lengths = batch.column("n_chars").to_pylist() if "n_chars" in names else None
            for i, (text, path) in enumerate(zip(texts, paths)):
                spans = [(s, e) for s, e, _, p in own.find(text, str(path or "")) if p >= threshold] if text else []
                if spans:
                    for s, e in reversed(spans):
                        text = text[:s] + mask + text[e:]
                    texts[i] = text
                    if lengths is not None:
                        lengths[i] = len(text)
            for name, values in (("text", texts), ("n_chars", lengths)):
                if values is not None:
                    at = names.index(name)
                    batch = batch.set_column(at, name, pa.array(values, batch.schema.field(at).type))
            yield batch

    return docs.mapInArrow(run, docs.schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(common.table(spark, sf_dir, "documents"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document stays; its secrets are masked."""
    return redact(docs)
