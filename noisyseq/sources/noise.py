"""Noise channels, drawn from seeded hashes so that any engine can draw the same, and synthetic databases."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from noisyseq.functions import digests
from noisyseq.functions.compat import draw


def draw_sql(seed: int, sid: str, pos: str) -> str:
    return f"('0x' || substr(md5('{seed}:' || {sid} || ':' || {pos}), 1, 8))::BIGINT"


def uniform(db: DataFrame, alpha: float, m: int, seed: int = 42) -> DataFrame:
    """Each symbol stays with probability 1 - alpha, else becomes one of the others alike. In thousandths."""
    limit = round(alpha * 1000)
    u = lambda i: draw(seed, F.col("sid"), i + 1)
    other = lambda x, v: ((x - 1 + 1 + F.floor(v / 1000) % max(m - 1, 1)) % m + 1).cast("int")
    noisy = F.transform("syms", lambda x, i: F.when((u(i) % 1000 < limit) & F.lit(m > 1), other(x, u(i))).otherwise(x))
    return db.select("sid", noisy.alias("syms"), F.size("syms").alias("len"))


def uniform_sql(long: str, alpha: float, m: int, seed: int = 42) -> str:
    """The same channel over a long form."""
    limit = round(alpha * 1000)
    return f"""SELECT sid, pos, CAST(CASE WHEN u % 1000 < {limit} THEN (sym - 1 + 1 + (u // 1000) % {max(m - 1, 1)}) % {m} + 1 ELSE sym END AS INT) AS sym
      FROM (SELECT sid, pos, sym, {draw_sql(seed, 'sid', 'pos')} AS u FROM ({long}))"""


def channel(db: DataFrame, rows: dict[int, Sequence[tuple[int, float]]], seed: int = 42) -> DataFrame:
    """Any channel: for each true symbol the observed ones with their probabilities. Symbols without a row stay as they are."""
    width, m = max(map(len, rows.values()), default=1), max(rows, default=0)
    ends, observed = np.ones((m + 2, width)), np.repeat(np.arange(m + 2)[:, None], width, 1)
    for truth, outcomes in rows.items():
        total = 0.0
        for j, (o, p) in enumerate(outcomes):
            total += p
            ends[truth, j], observed[truth, j] = total, o

    def slipped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            syms = batch.column(1)
            lengths, flat = syms.value_lengths().fill_null(0).to_numpy(), syms.flatten()
            own = flat.fill_null(0).to_numpy(zero_copy_only=False)
            u = digests.draws(seed, batch.column(0).to_pylist(), lengths) / float(1 << 32)
            at = np.where((own < 0) | (own > m), m + 1, own)
            step = (u >= ends[at, 0]).astype(np.int64)
            late = np.flatnonzero(step)
            for j in range(1, width):
                step[late] += (u[late] >= ends[at[late], j]) & (step[late] == j)
            kept = (at > m) | (step == width)
            out = np.where(kept, own, observed[at, np.minimum(step, width - 1)]).astype(np.int32)
            values = pa.array(out, mask=flat.is_null().to_numpy(zero_copy_only=False)) if flat.null_count else pa.array(out)
            edges = np.concatenate([[0], lengths.cumsum()]).astype(np.int32)
            gone = syms.is_null().to_numpy(zero_copy_only=False)
            lists = pa.ListArray.from_arrays(pa.array(edges, mask=np.append(gone, False)) if gone.any() else pa.array(edges), values)
            yield pa.RecordBatch.from_arrays([batch.column(0), lists], names=["sid", "syms"])

    return db.select(F.col("sid").cast("long").alias("sid"), "syms").mapInArrow(slipped, "sid long, syms array<int>").withColumn("len", F.size("syms"))


def random_db(spark: SparkSession, n: int, length: int, m: int, seed: int = 42) -> DataFrame:
    """n sequences of uniform symbols, lengths from half to one and a half times ``length``."""
    own = spark.range(n).select((F.col("id") + 1).alias("sid"))
    size = (F.lit(length // 2) + draw(seed + 1, F.col("sid"), F.lit(0)) % max(length, 1)).cast("int")
    syms = F.transform(F.sequence(F.lit(1), F.greatest(size, F.lit(1))), lambda i: (draw(seed, F.col("sid"), i) % m + 1).cast("int"))
    return own.select("sid", syms.alias("syms")).withColumn("len", F.size("syms"))


def plant_motif(db: DataFrame, motif: Sequence[int], share: float, seed: int = 42) -> DataFrame:
    """Write the motif (0 leaves a place as it is) into a share of the sequences, at a hashed place."""
    own, k = F.array(*(F.lit(x) for x in motif)), len(motif)
    chosen = draw(seed + 2, F.col("sid"), F.lit(0)) % 1_000_000 < round(share * 1_000_000)
    room = F.size("syms") - k
    at = (draw(seed + 3, F.col("sid"), F.lit(0)) % F.greatest(room + 1, F.lit(1))).cast("int")
    inside = lambda i: (i >= at) & (i < at + k)
    symbol = lambda x, i: F.element_at(own, F.when(inside(i), i - at + 1).otherwise(1))
    planted = F.transform("syms", lambda x, i: F.when(inside(i) & (symbol(x, i) != 0), symbol(x, i)).otherwise(x))
    return db.select("sid", F.when(chosen & (room >= 0), planted).otherwise(F.col("syms")).alias("syms"), F.size("syms").alias("len"))
