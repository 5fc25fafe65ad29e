"""A corpus through five of the training-data operators, each stage on all that the one before kept.

Toxic documents go; one document of each group of near-duplicates stays; documents contaminated by the
benchmark go; personal data is masked; what is left is packed into sequences.

Defined results: every stage takes any columns besides doc_id and text and, but for the last, gives them back as they
came (n_chars follows a masked text). Null and empty texts are neither toxic nor contaminated nor masked; all texts
without a word are near-duplicates of each other, so one row of them stays; a row without a doc_id takes part like
others; of rows that repeat doc_id and text one stays; empty tables go through and give no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from keysplit.llm import common, decontaminate, packing, personal, simhash, toxicity


def toxic_out(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return toxicity.ordinary(docs, common.table(spark, sf_dir, "labels"))


def near_duplicates_out(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash.representatives(docs)


def benchmark_out(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.clean(docs, common.table(spark, sf_dir, "benchmark"))


def personal_masked(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return personal.mask(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs)


STAGES = [
    ("toxicity", toxic_out),
    ("simhash near-dedup", near_duplicates_out),
    ("benchmark decontamination", benchmark_out),
    ("personal data", personal_masked),
    ("packing", packed),
]

#: SQL has neither the compressor nor the tokenizer; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = common.settled(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
