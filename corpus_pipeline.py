"""A corpus pipeline of five stages over documents: language, near copies, secrets, mixture, packing.

STAGES lists (name, function); each function takes (spark, docs, sf_dir) and returns a DataFrame, of which all but the
last have the columns of documents. run() writes each stage's rows and reads them back as the next one's docs.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from mfilter.llm import common, language, mixing, packing, secrets, setjoin

STAGES = [
    ("language", language.stage),
    ("near_copies", setjoin.stage),
    ("secrets", secrets.stage),
    ("mixture", mixing.stage),
    ("packing", packing.stage),
]

#: SQL cannot express the learned stages; tests/llm compares the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        since, before = common.made(), docs
        docs = common.settle(stage(spark, docs, sf_dir), f"stage-{name}", since)
        if name != STAGES[0][0]:
            common.drop_files(before)
    return STAGES[-1][1](spark, docs, sf_dir)
