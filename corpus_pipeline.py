"""The corpus pipeline: quality rules, language identification, near-duplicates, benchmark decontamination, mixing.

Each stage takes (spark, docs, sf_dir) and works on all rows that the stage before it kept; all but the last return the columns
of documents.  The last adds the fitted rate and the number of copies, and leaves out documents with none.

Defined results of every stage: a null or empty text fails the quality rules and the language stage, is linked with nothing, holds no benchmark item and
has no tokens to mix; a text of any length is read whole; a document with a null id is judged like any other, but no label or near copy is found by its id; of
rows that share an id one passes the near-duplicate stage, elsewhere each is judged; ties are as the operators state them; an empty table passes through
as an empty table; further columns pass through whatever their names (the last stage's own two get a leading underscore if they are taken).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from partfuse.llm import decontam, langid, mixing, neardup, quality
from partfuse.llm.common import drop_table, materialise, table


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality.keep_quality(docs, quality.fit(docs, table(spark, sf_dir, "labels")))


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return langid.keep_identified(docs, langid.fit(docs))


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return neardup.keep_first(docs)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontam.drop_leaks(docs, table(spark, sf_dir, "benchmark"))


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mix(docs, table(spark, sf_dir, "labels"))


STAGES = [
    ("quality_rules", quality_stage),
    ("language_id", language_stage),
    ("minhash_near_dedup", near_duplicate_stage),
    ("decontamination", decontamination_stage),
    ("mixing", mixing_stage),
]

#: SQL can't express the models that three of the stages learn; tests/llm/test_pipeline.py holds every stage's rows against plain Python.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, before = table(spark, sf_dir, "documents"), None
    for name, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir), f"pipeline-{name}")
        if before is not None:
            drop_table(before)
        before = docs
    return docs
