"""One query for each training-data operator, over its whole table with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from noisyseq.llm import encoding, fingerprints, licences, lines, neardup, packing, quality, sharding, substrings, toxicity
from noisyseq.llm.common import documents


def over_documents(operator: Callable[[DataFrame], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: operator(documents(spark, sf_dir))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    own = [encoding.op1_chunked_bpe, packing.op2_least_squares_packing, lines.op3_line_windows, neardup.op4_chosen_path_join, licences.op5_rare_word_licences, fingerprints.op6_imatch, sharding.op8_rendezvous_sharding, quality.op9_quality_rules, substrings.op10_seed_and_extend]
    found = {f.__name__: over_documents(f) for f in own}
    found["op7_weak_toxicity"] = lambda spark, sf_dir: toxicity.op7_weak_toxicity(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return found


def oracle_sql() -> dict[str, str]:
    return {"op3_line_windows": lines.OP3_SQL, "op10_seed_and_extend": substrings.OP10_SQL}
