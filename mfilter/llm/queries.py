"""The queries of the training-data operators and their SQL, for the driver's entry module."""

from __future__ import annotations

from . import language, maintext, mixing, neardup, packing, quality, secrets, setjoin, sharding, warc

QUERIES = {
    "op1_embedding_neardup": neardup.query,
    "op2_main_text": maintext.query,
    "op3_ngram_jaccard": setjoin.query,
    "op4_secret_scan": secrets.query,
    "op5_shard_compaction": sharding.query,
    "op6_language_id": language.query,
    "op7_warc_archives": warc.query,
    "op8_pack_sequences": packing.query,
    "op9_mix_sources": mixing.query,
    "op10_quality_outliers": quality.query,
}

ORACLES = {
    "op5_shard_compaction": sharding.ORACLE,
    "op7_warc_archives": warc.ORACLE,
    "op9_mix_sources": mixing.ORACLE,
}
