"""The first pass: exact match of every symbol, and a uniform sample."""

from __future__ import annotations

import hashlib
import math
import time
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from noisyseq.functions import expressions as E
from noisyseq.functions.bounds import TIE
from noisyseq.functions.compat import Blocks, Table, source
from noisyseq.operators import kernel, match
from noisyseq.operators.sampling import bottom_n
from noisyseq.sources.storage import dropped, stored


def per_sequence(db: DataFrame, matrix: DataFrame, distinct: bool = True) -> DataFrame:
    """sid, truth, best: largest compatibility of each true symbol with any symbol of the sequence, where there is one.

    With ``distinct`` each symbol of a sequence is looked up once, else at every occurrence. The
    maximum is taken within the row, so nothing is shuffled by sequence; a matrix
    too large for an expression is joined.
    """
    m = matrix.agg(F.max(F.greatest("truth", "observed"))).first()[0] or 1
    if m > E.MAX_LITERAL_SYMBOLS:
        seen = db.select("sid", F.explode(F.array_distinct("syms") if distinct else F.col("syms")).alias("observed"))
        return seen.join(matrix, "observed").groupBy("sid", "truth").agg(F.max("p").alias("best"))
    table = E.dense(matrix, m)
    known = F.filter("syms", lambda x: x.between(1, m))
    best = F.transform(F.sequence(F.lit(1), F.lit(m)), lambda t: F.struct(t.alias("truth"), F.array_max(F.transform(F.col("seen"), lambda o: F.element_at(table, (t - 1) * m + o))).alias("best")))
    rows = db.select("sid", (F.array_distinct(known) if distinct else known).alias("seen")).select("sid", F.explode(best).alias("x"))
    return rows.select("sid", "x.truth", F.col("x.best").cast(matrix.schema["p"].dataType).alias("best")).where("best > 0")


def symbol_match(db: DataFrame, matrix: DataFrame, distinct: bool = True, n: int | None = None) -> DataFrame:
    """sym, match, top: mean over all sequences, and the largest value of a sequence."""
    n = db.count() if n is None else n
    best = per_sequence(db, matrix, distinct)
    return best.groupBy(F.col("truth").alias("sym")).agg((F.sum("best") / F.lit(float(max(n, 1)))).alias("match"), F.max("best").alias("top"))


def trace(db: DataFrame, matrix: DataFrame) -> DataFrame:
    """sid, pos, sym, best: running maximum of each symbol along each sequence."""
    symbols = matrix.select(F.col("truth").alias("sym")).distinct()
    placed = db.select("sid", F.posexplode("syms").alias("at", "observed")).select("sid", (F.col("at") + 1).alias("pos"), "observed")
    full = placed.crossJoin(F.broadcast(symbols))  # the result: a row for each position and symbol of the alphabet
    value = full.join(matrix.withColumnRenamed("truth", "sym"), ["observed", "sym"], "left").withColumn("p", F.coalesce("p", F.lit(0.0)))
    along = Window.partitionBy("sid", "sym").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    return value.select("sid", "pos", "sym", F.max("p").over(along).alias("best"))


def cumulative(db: DataFrame, matrix: DataFrame) -> DataFrame:
    """sid, sym, total: share of the match gathered up to each sequence, for worked examples."""
    n = db.count()
    symbols = matrix.select(F.col("truth").alias("sym")).distinct()
    best = per_sequence(db, matrix).withColumnRenamed("truth", "sym")
    full = db.select("sid").crossJoin(F.broadcast(symbols)).join(best, ["sid", "sym"], "left").withColumn("best", F.coalesce("best", F.lit(0.0)))
    along = Window.partitionBy("sym").orderBy("sid").rowsBetween(Window.unboundedPreceding, 0)
    return full.select("sid", "sym", (F.sum("best").over(along) / F.lit(float(max(n, 1)))).alias("total"))


def frequent_symbols(symbols: DataFrame, threshold: float) -> DataFrame:
    return symbols.where(F.col("match") >= threshold - TIE)


@dataclass
class FirstPass:
    n: int
    match: dict[int, float]
    top: dict[int, float]
    sample: DataFrame
    sample_size: int
    cpu: float = 0.0


FUSED = "spot int, total double, top double, sid long, syms array<int>, key string"


def run(db: DataFrame, matrix: DataFrame | dict | Table | Blocks, size: int, seed: int = 42, n: int | None = None) -> FirstPass:
    """Symbol matches and an exact uniform sample from one pass over the sequences.

    ``n`` is counted first, which a stored table answers from its metadata. A task
    counts every symbol and lets through the sequences whose hash lies below a bound that
    a few more than ``size`` are expected to meet; the ``size`` least of these are the
    sample. Should too few have met it, which six standard deviations keep from
    happening, the sample is drawn by itself. What the pass lets through and the sample are
    stored tables, so a lost executor costs neither. A matrix in blocks takes a pass for
    each block and one for the sample.
    """
    n, table = db.count() if n is None else n, source(matrix)
    symbols = table.truths()
    own, cpu = [(s,) for s in symbols], db.sparkSession.sparkContext.accumulator(0.0)
    if isinstance(table, Blocks):
        found = match.measured(db, own, table, cpu)
        sample = spread(bottom_n(db.select("sid", "syms"), size, seed, n))
        return FirstPass(n, {s: found[s,][0] / max(n, 1) for s in symbols}, {s: found[s,][2] for s in symbols}, sample, min(n, size), cpu.value)
    sent = db.sparkSession.sparkContext.broadcast(kernel.Matrix(table))  # of a checked number of entries
    share = min(1.0, (size + 6 * math.sqrt(size) + 60) / max(n, 1))
    limit = f"{min(int(share * (1 << 32)), (1 << 32) - 1):08x}" if share < 1 else "g"

    def both(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        began = time.process_time()
        counter = kernel.Counter(own, sent.value)
        for batch in batches:
            counter.add(batch.column(1))
            keys = [hashlib.md5(f"{seed}:{sid}".encode()).hexdigest() for sid in batch.column(0).to_pylist()]
            chosen = pa.array([i for i, k in enumerate(keys) if k < limit], pa.int64())
            if len(chosen):
                nothing = pa.nulls(len(chosen))
                columns = [nothing.cast(pa.int32()), nothing.cast(pa.float64()), nothing.cast(pa.float64()), batch.column(0).take(chosen), batch.column(1).take(chosen).cast(pa.list_(pa.int32())), pa.array(keys, pa.string()).take(chosen)]
                yield pa.RecordBatch.from_arrays(columns, names=names)
        spots = np.flatnonzero(counter.sums)
        cpu.add(time.process_time() - began)
        nothing = pa.nulls(len(spots))
        columns = [pa.array(spots, pa.int32()), pa.array(counter.sums[spots], pa.float64()), pa.array(counter.tops[spots], pa.float64()), nothing.cast(pa.int64()), nothing.cast(pa.list_(pa.int32())), nothing.cast(pa.string())]
        yield pa.RecordBatch.from_arrays(columns, names=names)

    names = ["spot", "total", "top", "sid", "syms", "key"]
    passed = stored(db.select(F.col("sid").cast("long").alias("sid"), "syms").mapInArrow(both, FUSED), "first-pass")
    sums = passed.where("spot IS NOT NULL").groupBy("spot").agg(F.sum("total").alias("total"), F.max("top").alias("top")).collect()
    met = passed.where("key IS NOT NULL").select("sid", "syms")
    found = met.count()
    sample = spread(bottom_n(met, size, seed, found) if found >= min(size, n) else bottom_n(db.select("sid", "syms"), size, seed, n))
    dropped(passed)
    matches = dict.fromkeys(symbols, 0.0) | {symbols[r.spot]: r.total / max(n, 1) for r in sums}
    top = dict.fromkeys(symbols, 0.0) | {symbols[r.spot]: r.top for r in sums}
    return FirstPass(n, matches, top, sample, min(n, size), cpu.value)


def spread(sample: DataFrame) -> DataFrame:
    """The sample as a table that all cores read."""
    return stored(sample.repartition(sample.sparkSession.sparkContext.defaultParallelism), "sample")
