"""Packing: shortest-pack-first over the histogram of piece lengths.

Documents become ids of a public tokenizer with an end id, cut into pieces of at most the sequence length. Only the
histogram of lengths (at most one row per length) reaches the driver; lengths are placed longest first, each into the
open pattern with the most room, and the patterns' slots go back to the pieces by their rank among equal lengths.

Defined cases: null text counts as empty, so it is the end id alone; texts of any length are cut whole; equal lengths
rank by doc_id, start and checksum, and fully equal rows in any order; an empty table gives no rows; other columns are
ignored.
"""

from __future__ import annotations

import heapq
import re
import struct
import zlib
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common

SEQUENCE = 4096
END_ID = 2
#: Words kept with their ids in a worker, and the longest such word.
CACHE_WORDS = 400_000
CACHE_CHARS = 64
#: Rows of one length in a bucket of the ranking, about.
BUCKET_ROWS = 50_000

#: Separators of Python's split() that the tokenizer does not count as white space.
_ODD = "\x1c\x1d\x1e\x1f"
#: The tokenizer's splitting pattern, for words of Latin letters, where it means the same in this library,
#: and the characters of such words: composed, with no letters or digits of other kinds.
_PARTS = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[^\W\d_]+|\d|(?:[^\s\w]|_)+")
_PLAIN = re.compile("[!-~\xa1-\xb1\xb4-\xb8\xba\xbb\xbf-\u012f\u0131-\u024f]*")


def _packed(ids: list[int]) -> bytes:
    return struct.pack(f"<{len(ids)}I", *ids)


class _Ids(dict):
    """Word to its ids as little-endian bytes; the tokenizer drops white space, so words can be encoded one by one.

    A word of Latin letters is lowered and split here and its parts, kept likewise, go straight to the merges; any
    other word, and a word with a special token's string, goes through the whole tokenizer.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.merge = self.tokenizer.model.tokenize
        self.parts: dict[str, bytes] = {}
        shown = [*range(33, 127), *range(161, 173), *range(174, 256)]  # fixed values: bytes that stand for themselves
        rest = [b for b in range(256) if b not in shown]
        self.bytes = {b: chr(b) for b in shown} | {b: chr(256 + i) for i, b in enumerate(rest)}

    def encode(self, text: str) -> bytes:
        return _packed(self.tokenizer.encode(text, add_special_tokens=False).ids)

    def part(self, part: str) -> bytes:
        ids = self.parts.get(part)
        if ids is None:
            shown = part if part.isascii() else part.encode().decode("latin1").translate(self.bytes)
            ids = _packed([t.id for t in self.merge(shown)])
            if len(part) <= CACHE_CHARS:
                if len(self.parts) >= CACHE_WORDS:
                    self.parts.clear()
                self.parts[part] = ids
        return ids

    def __missing__(self, word: str) -> bytes:
        if word.isascii() and word.isalpha():
            ids = self.part(word.lower())
        elif _PLAIN.fullmatch(word) and "<|" not in word:
            ids = b"".join([self.part(p) for p in _PARTS.findall(word.lower())])
        else:
            ids = self.encode(word)
        if len(word) <= CACHE_CHARS:
            if len(self) >= CACHE_WORDS:
                self.clear()
            self[word] = ids
        return ids

    def document(self, text: str) -> bytes:
        if any(c in text for c in _ODD):
            return self.encode(text)
        return b"".join(map(self.__getitem__, text.split()))


def _cutter(path: str, sequence: int, end_id: int, with_ids: bool):
    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, end, step = _Ids(path), np.array([end_id], "<u4").tobytes(), 4 * sequence
        names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens"] + ["ids"] * with_ids
        for batch in common.slices(batches, 2000):
            rows: tuple[list, ...] = tuple([] for _ in names)
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                ids = words.document(text.as_py() or "") + end
                for at in range(0, len(ids), step):
                    piece = ids[at : at + step]
                    row = (doc, at // 4, len(piece) // 4, zlib.crc32(piece), len(ids) // 4, piece)
                    for out, value in zip(rows, row):
                        out.append(value)
            types = [batch.schema.field(0).type] + [pa.int64()] * 4 + [pa.binary()] * with_ids
            yield pa.record_batch([pa.array(r, t) for r, t in zip(rows, types)], names)

    return cut


def pieces(
    docs: DataFrame, tokenizer_path: str, sequence: int = SEQUENCE, end_id: int = END_ID, with_ids: bool = True
) -> DataFrame:
    """docs: doc_id, text. Returns doc_id, start, length, ids_crc32, doc_tokens and, if asked for, ids as little-endian
    unsigned 32-bit integers in a binary."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    schema = f"doc_id {kind}, start long, length long, ids_crc32 long, doc_tokens long" + ", ids binary" * with_ids
    return docs.select("doc_id", "text").mapInArrow(_cutter(tokenizer_path, sequence, end_id, with_ids), schema)


def pack_histogram(counts: dict[int, int], sequence: int) -> list[tuple[tuple[int, ...], int]]:
    """Patterns (lengths in a sequence, longest first) and how many sequences have them.

    Open patterns with equal room stand under one heap entry; a batch of equal lengths is put into the roomiest pattern
    as many times as both allow, which splits at most one pattern for each entry used.
    """
    room: dict[int, list] = defaultdict(list)  # room left: patterns as (lengths as a linked list, count)
    heap: list[int] = []

    def put(space: int, pattern, n: int) -> None:
        if not room[space]:
            heapq.heappush(heap, -space)
        room[space].append((pattern, n))

    done = []
    for length in sorted(counts, reverse=True):
        left, fresh = counts[length], []
        while left:
            if heap and -heap[0] >= length:
                space = -heap[0]
                pattern, n = room[space].pop()
                if not room[space]:
                    heapq.heappop(heap)
                use = min(n, left)
                if use < n:
                    put(space, pattern, n - use)
            else:
                space, pattern, use = sequence, None, left
                times = min(sequence // length, left)  # a new pattern takes as many of these as fit
                if times > 1:
                    use = left // times
                    for _ in range(times - 1):
                        pattern, space, left = (pattern, length), space - length, left - use
            left -= use
            fresh.append((space - length, (pattern, length), use))
        for space, pattern, n in fresh:
            if space:
                put(space, pattern, n)
            else:
                done.append((pattern, n))
    done += [x for held in room.values() for x in held]

    def unroll(pattern) -> tuple[int, ...]:
        out = []
        while pattern:
            pattern, length = pattern
            out.append(length)
        return tuple(reversed(out))

    return [(unroll(p), n) for p, n in done]


def slots(patterns: list[tuple[tuple[int, ...], int]]) -> list[tuple[int, int, int, int, int]]:
    """(length, first rank, end rank, first sequence, offset): where the pieces of a length go, by their rank."""
    taken: dict[int, int] = defaultdict(int)
    out, sequence = [], 0
    for lengths, n in patterns:
        offset = 0
        for length in lengths:
            out.append((length, taken[length], taken[length] + n, sequence, offset))
            taken[length] += n
            offset += length
        sequence += n
    return out


def place(rows: DataFrame, sequence: int = SEQUENCE, bucket_rows: int = BUCKET_ROWS) -> DataFrame:
    """rows: doc_id, start, length, ids_crc32 and more. Adds sequence_id and offset.

    The histogram has at most `sequence` rows and the slots a bounded number of rows for it, so both may pass through
    the driver and be broadcast at any size of the input.
    """
    spark = rows.sparkSession
    counts = {r["length"]: r["n"] for r in rows.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}
    buckets = max(1, min(1 << 16, -(-sum(counts.values()) // bucket_rows)))
    table = spark.createDataFrame(
        slots(pack_histogram(counts, sequence)), "_length long, _lo long, _hi long, _seq long, _off long"
    )
    keyed = rows.withColumn("_b", F.pmod(F.xxhash64("doc_id", "start", "ids_crc32"), F.lit(buckets)))
    sums = keyed.groupBy(F.col("length").alias("_l"), F.col("_b").alias("_k")).agg(F.count(F.lit(1)).alias("_n"))
    earlier = Window.partitionBy("_l").orderBy("_k").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.select("_l", "_k", F.coalesce(F.sum("_n").over(earlier), F.lit(0)).alias("_base"))
    within = F.row_number().over(Window.partitionBy("length", "_b").orderBy("doc_id", "start", "ids_crc32")) - 1
    ranked = keyed.withColumn("_r", within).join(sums, (F.col("length") == F.col("_l")) & (F.col("_b") == F.col("_k")))
    ranked = ranked.withColumn("_rank", F.col("_base") + F.col("_r"))
    hit = (F.col("length") == F.col("_length")) & (F.col("_rank") >= F.col("_lo")) & (F.col("_rank") < F.col("_hi"))
    return ranked.join(F.broadcast(table), hit).select(
        *rows.columns, (F.col("_seq") + F.col("_rank") - F.col("_lo")).alias("sequence_id"), F.col("_off").alias("offset")
    )


def pack(docs: DataFrame, tokenizer_path: str, sequence: int = SEQUENCE, end_id: int = END_ID, with_ids: bool = True) -> DataFrame:
    """docs: doc_id, text. Returns doc_id, start, length, ids_crc32, doc_tokens, ids (if asked for), sequence_id, offset."""
    cut = common.materialize(pieces(docs, tokenizer_path, sequence, end_id, with_ids), "pieces")
    return place(cut, sequence)


def default_path() -> str:
    from mfilter import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(common.table(spark, sf_dir, "documents"), default_path(), with_ids=False)


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pack(docs, default_path(), with_ids=False)
