"""Sharding by rendezvous hashing of stable record keys over weighted shards.

Each record scores every shard from a hash of (key, shard) and the shard's
weight, and goes to the highest score. Scores of the old shards do not change
when a shard is added, so a record moves only if the new shard wins it: one
in (n + 1) on average. A null key is a key like any other. Repeated rows share a
shard, each with a slot of its own. An empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from noisyseq.llm.common import cumulative_before

#: Bytes that a record takes beside its text.
RECORD_OVERHEAD = 16
#: Groups that each shard's rows are numbered in; shards x groups bounds what is broadcast.
SLOT_GROUPS = 512


def rendezvous_scores(key: Column, weights: Sequence[float], seed: int = 17) -> Column:
    """Array of (score, -shard), one per shard: weight / -ln(u) with u uniform in (0, 1) from the key's hash."""

    def score(shard: int, weight: float) -> Column:
        bits = F.shiftrightunsigned(F.xxhash64(F.lit(seed), F.lit(shard), key), 11)
        u = (bits.cast("double") + F.lit(0.5)) / F.lit(float(1 << 53))
        return F.struct((F.lit(float(weight)) / -F.log(u)).alias("score"), F.lit(-shard).alias("neg"))

    return F.array(*(score(s, w) for s, w in enumerate(weights)))


def rendezvous_shard(key: Column, weights: Sequence[float], seed: int = 17) -> Column:
    """The winning shard's number; the lower number wins a tie."""
    return (-F.array_max(rendezvous_scores(key, weights, seed))["neg"]).cast("int")


def assign_shards(
    docs: DataFrame,
    shards: int = 40,
    weights: Sequence[float] | None = None,
    grown_weight: float = 1.0,
    seed: int = 17,
    groups: int = SLOT_GROUPS,
) -> DataFrame:
    """doc_id, size, text_crc32, shard, slot, grown_shard for every row of ``docs``.

    ``slot`` numbers a shard's rows without gaps from 0. Rows are numbered in
    ``groups`` hashed groups per shard, each sorted on its own, and shifted by the
    sizes of the groups before, so no task ever holds a whole shard.
    """
    weights = [1.0] * shards if weights is None else list(weights)
    if len(weights) != shards or min(weights) <= 0:
        raise ValueError("one positive weight for each shard is needed")
    key = F.col("doc_id")
    raw = F.coalesce(F.col("text"), F.lit("")).cast("binary")
    placed = docs.select(
        "doc_id",
        (F.octet_length(raw) + RECORD_OVERHEAD).cast("long").alias("size"),
        F.crc32(raw).alias("text_crc32"),
        rendezvous_shard(key, weights, seed).alias("shard"),
        rendezvous_shard(key, [*weights, grown_weight], seed).alias("grown_shard"),
        F.pmod(F.xxhash64(F.lit(seed + 1), key, F.crc32(raw)), F.lit(groups)).cast("int").alias("part"),
    )
    sizes = cumulative_before(placed.groupBy("shard", "part").agg(F.count("*").alias("n")), ["shard"], "part", "n", "before")
    inside = Window.partitionBy("shard", "part").orderBy("doc_id", "text_crc32", "size")
    numbered = placed.withColumn("inside", F.row_number().over(inside).cast("long") - 1)
    # at most shards x groups rows, whatever the table's size
    joined = numbered.join(F.broadcast(sizes.select("shard", "part", "before")), ["shard", "part"])
    return joined.select("doc_id", "size", "text_crc32", "shard", (F.col("before") + F.col("inside")).alias("slot"), "grown_shard")


def write_shards(docs: DataFrame, path: str, shards: int = 40, **options) -> None:
    """Write whole records as Parquet, a folder for each shard."""
    weights = options.get("weights") or [1.0] * shards
    docs.withColumn("shard", rendezvous_shard(F.col("doc_id"), weights)).write.partitionBy("shard").parquet(path)


def op8_rendezvous_sharding(docs: DataFrame) -> DataFrame:
    placed = assign_shards(docs)
    return placed.select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", "slot", "grown_shard")
