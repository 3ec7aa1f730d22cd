"""A corpus pipeline: quality rules, line dedup, near-dedup, substring dedup, packing.

Each stage takes the documents that the stage before it kept, with the columns of
documents, and its decisions take effect; the last returns packed pieces.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from noisyseq.llm import lines, neardup, packing, quality, substrings
from noisyseq.llm.common import dropped, stored

#: Near duplicates share words in runs of five, at this percentage or more.
SHINGLE, PERCENT = 5, 80
#: Words of a passage that may not stand in two documents.
PASSAGE = 50


def measured(docs: DataFrame) -> DataFrame:
    """n_chars follows the text; its kind stays."""
    if "n_chars" not in docs.columns:
        return docs
    return docs.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType))


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality.keep_good(docs)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return measured(lines.remove_repeated_lines(docs))


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return neardup.one_of_each_group(docs, SHINGLE, PERCENT)


def substring_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return measured(substrings.remove_repeats(docs, PASSAGE))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs)


STAGES = [
    ("quality rules", quality_rules),
    ("line dedup", line_dedup),
    ("MinHash near-dedup", near_dedup),
    ("substring dedup", substring_dedup),
    ("packing", packed),
]
#: Posterior models, similarity components and least squares are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on the documents table; what each keeps is a table in the shared folder, so a lost executor costs one stage's tasks."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    before = None
    for name, stage in STAGES[:-1]:
        after = stored(stage(spark, docs, sf_dir), name.replace(" ", "-").lower())
        if before is not None:
            dropped(before)
        docs = before = after
    return STAGES[-1][1](spark, docs, sf_dir)
