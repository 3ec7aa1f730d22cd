"""Match and support of patterns over a sequence database, by three engines.

``arrow``: the batch kernel, for candidate sets; ``expr``: array expressions inside
Catalyst, for a handful of patterns; ``sql``: joins on the long form, for matrices too
large to send to tasks. All divide by the number of all sequences.
"""

from __future__ import annotations

import time
from collections.abc import Iterable, Sequence
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from noisyseq.functions import compat
from noisyseq.functions import expressions as E
from noisyseq.functions.compat import Blocks, Table
from noisyseq.functions.lattice import Pattern, frame, pid
from noisyseq.operators import kernel

COUNTED = "pid string, total double, squares double, top double"


def totals(db: DataFrame, patterns: Iterable[Pattern], matrix: DataFrame | dict | Table | Blocks, exact: bool = False, engine: str = "tree", cpu=None) -> DataFrame:
    """pid, total, squares, top of each pattern: one pass over ``syms`` alone, a row for each pattern and task is shuffled.

    A matrix that is too large to be sent whole takes a pass for each block of it.
    ``cpu`` is an accumulator of seconds. Sequences in pieces (``chunk``) have a column
    ``piece``; a row for each piece and pattern with a value is shuffled then.
    """
    own = sorted(set(patterns))
    found = [counted_part(db, part, rows, exact, engine, cpu) for part, rows in compat.source(matrix).parts(own)]
    return reduce(DataFrame.unionByName, found) if found else db.sparkSession.createDataFrame([], "pid string, total double, squares double, top double")


def measured(db: DataFrame, patterns: Iterable[Pattern], matrix: DataFrame | dict | Table | Blocks, cpu=None) -> dict[Pattern, tuple[float, float, float]]:
    """total, squares and top of each pattern, on the driver: a row for each pattern with a value reaches it."""
    out = dict.fromkeys(patterns, (0.0, 0.0, 0.0))
    for part, table in compat.source(matrix).parts(sorted(out)):
        out |= {part[r.spot]: (r.total, r.squares, r.top) for r in spot_totals(db, part, table, False, "tree", cpu).collect()}
    return out


def counted_part(db: DataFrame, own: list[Pattern], table: Table, exact: bool, engine: str, cpu) -> DataFrame:
    found = spot_totals(db, own, table, exact, engine, cpu)
    names = db.sparkSession.createDataFrame([(i, pid(p)) for i, p in enumerate(own)], "spot int, pid string")
    zero = F.lit(0).cast(found.schema["total"].dataType)
    joined = names.join(found, "spot", "left")
    return joined.select("pid", F.coalesce("total", zero).alias("total"), F.coalesce("squares", F.lit(0.0)).alias("squares"), F.coalesce("top", zero).alias("top"))


def spot_totals(db: DataFrame, own: list[Pattern], table: Table, exact: bool, engine: str, cpu) -> DataFrame:
    """spot (a pattern's place in the list), total, squares, top of patterns with a value."""
    spark, rows = db.sparkSession, kernel.Matrix(table, exact)
    kind = T.LongType() if exact else T.DoubleType()
    sent = spark.sparkContext.broadcast((own, rows))  # at most a scan's budget of patterns, and entries of a checked number
    counter = {"tree": kernel.Counter, "anchor": kernel.Anchored}[engine]

    def timed(work):
        began = time.process_time()
        yield from work
        if cpu is not None:
            cpu.add(time.process_time() - began)

    if "piece" in db.columns:
        schema = T.StructType([T.StructField("sid", T.LongType()), T.StructField("spot", T.IntegerType()), T.StructField("best", kind)])
        pieces = db.select(F.col("sid").cast("long").alias("sid"), "syms").mapInArrow(lambda batches: timed(kernel.best_of_pieces(batches, *sent.value)), schema)
        best = pieces.groupBy("sid", "spot").agg(F.max("best").alias("best"))
        return best.groupBy("spot").agg(F.sum("best").alias("total"), F.sum(F.col("best").cast("double") ** 2).alias("squares"), F.max("best").alias("top"))
    schema = T.StructType([T.StructField("spot", T.IntegerType()), T.StructField("total", kind), T.StructField("squares", T.DoubleType()), T.StructField("top", kind)])
    return db.select("syms").mapInArrow(lambda batches: timed(kernel.counted(batches, *sent.value, counter)), schema).groupBy("spot").agg(F.sum("total").alias("total"), F.sum("squares").alias("squares"), F.max("top").alias("top"))


def database_match(db: DataFrame, patterns: Iterable[Pattern], matrix: DataFrame, engine: str = "arrow", n: int | None = None) -> DataFrame:
    """pid, match: mean over all sequences of each sequence's best window."""
    own = sorted(set(patterns))
    n = db.count() if n is None else n
    share = F.lit(float(max(n, 1)))
    if engine in ("arrow", "anchor"):
        return totals(db, own, matrix, engine="tree" if engine == "arrow" else "anchor").select("pid", (F.col("total") / share).alias("match"))
    if engine == "expr":
        return by_expressions(db, own, matrix).groupBy("pid").agg((F.sum("value") / share).alias("match"))
    if engine == "log":
        return log_match(db, own, matrix, n).select("pid", F.exp("log_match").alias("match"))
    if engine == "sql":
        return by_joins(db, own, matrix, n)
    raise ValueError(f"no engine {engine}")


def log_match(db: DataFrame, patterns: Sequence[Pattern], matrix: DataFrame, n: int) -> DataFrame:
    """pid, log_match: logarithm of the database match, for patterns whose products underflow; minus infinity where nothing matches."""
    m = matrix.agg(F.max(F.greatest("truth", "observed"))).first()[0] or 1
    table, own = E.dense(matrix, m), F.broadcast(frame(db.sparkSession, patterns))  # a handful of patterns
    logs = db.select("syms").join(own).select("pid", E.log_sequence_match(F.col("elems"), F.col("syms"), table, m).alias("v"))
    # equal values are counted, so that the sum has few terms and is exact to the last digits however many sequences there are
    counts = logs.groupBy("pid", "v").agg(F.count("*").alias("times"))
    top = counts.groupBy("pid").agg(F.max("v").alias("most"))
    sums = counts.join(F.broadcast(top), "pid").groupBy("pid", "most").agg(F.sum(F.col("times") * F.exp(F.col("v") - F.col("most"))).alias("total"))
    value = F.when(F.col("most").isNull(), float("-inf")).otherwise(F.col("most") + F.log("total") - F.log(F.lit(float(max(n, 1)))))
    return sums.select("pid", value.alias("log_match"))


def by_expressions(db: DataFrame, patterns: Sequence[Pattern], matrix: DataFrame) -> DataFrame:
    """sid, pid, value of every sequence and pattern."""
    m = matrix.agg(F.max(F.greatest("truth", "observed"))).first()[0] or 1
    table = E.dense(matrix, m)
    own = F.broadcast(frame(db.sparkSession, patterns))  # a handful of patterns
    return db.select("sid", "syms").join(own).select("sid", "pid", E.sequence_match(F.col("elems"), F.col("syms"), table, m).alias("value"))


def long_form(db: DataFrame) -> DataFrame:
    """sid, pos from 1, sym."""
    return db.select("sid", F.posexplode("syms").alias("at", "sym")).select("sid", (F.col("at") + 1).alias("pos"), "sym")


def by_joins(db: DataFrame, patterns: Sequence[Pattern], matrix: DataFrame, n: int) -> DataFrame:
    """One equi-join for each symbol of a pattern on (sid, position)."""
    placed = long_form(db).join(matrix, F.col("sym") == F.col("observed")).select("sid", "pos", "truth", "p")
    found = []
    for p in patterns:
        windows = None
        for i, s in enumerate(p):
            if s:
                step = placed.where(F.col("truth") == s).select("sid", (F.col("pos") - i).alias("start"), F.col("p").alias(f"p{i}"))
                windows = step if windows is None else windows.join(step, ["sid", "start"])
        value = reduce(lambda a, b: a * b, (F.col(f"p{i}") for i, s in enumerate(p) if s))
        best = windows.groupBy("sid").agg(F.max(value).alias("value"))
        found.append(best.agg((F.coalesce(F.sum("value"), F.lit(0.0)) / F.lit(float(max(n, 1)))).alias("match")).select(F.lit(pid(p)).alias("pid"), "match"))
    return reduce(DataFrame.unionByName, found)


def identity_entries(m: int) -> dict[tuple[int, int], float]:
    return {(s, s): 1 for s in range(1, m + 1)}


def database_support(db: DataFrame, patterns: Iterable[Pattern], m: int, n: int | None = None) -> DataFrame:
    """pid, support: share of sequences with an exact occurrence; match with the identity matrix."""
    n = db.count() if n is None else n
    return totals(db, patterns, identity_entries(m)).select("pid", (F.col("total") / F.lit(float(max(n, 1)))).alias("support"))


def compare(db: DataFrame, patterns: Iterable[Pattern], matrix: DataFrame, m: int) -> DataFrame:
    """pid, support, match, correction (what the match adds)."""
    own, n = sorted(set(patterns)), db.count()
    both = database_support(db, own, m, n).join(database_match(db, own, matrix, n=n), "pid")
    return both.withColumn("correction", F.col("match") - F.col("support"))


def redistribute(segment: Sequence[int], matrix: DataFrame) -> DataFrame:
    """pid, share: how one observed segment spreads over the patterns of its length that it may truly be; shares sum to 1."""
    out = None
    for i, observed in enumerate(segment):
        step = matrix.where(F.col("observed") == observed).select(F.col("truth").alias(f"t{i}"), F.col("p").alias(f"p{i}"))
        out = step if out is None else out.crossJoin(step)  # the entries of one column by those of the next: the result itself
    names = F.concat_ws(".", *(F.col(f"t{i}").cast("string") for i in range(len(segment))))
    share = reduce(lambda a, b: a * b, (F.col(f"p{i}") for i in range(len(segment))))
    return out.select(names.alias("pid"), share.alias("share"))


def best_alignments(db: DataFrame, patterns: Iterable[Pattern], matrix: DataFrame) -> DataFrame:
    """sid, pid, value, start of each sequence's best window; no row where there is no window."""
    m = matrix.agg(F.max(F.greatest("truth", "observed"))).first()[0] or 1
    own = F.broadcast(frame(db.sparkSession, patterns))  # a handful of patterns
    best = E.best_alignment(F.col("elems"), F.col("syms"), E.dense(matrix, m), m)
    return db.select("sid", "syms").join(own).select("sid", "pid", best.alias("best")).where("best IS NOT NULL").select("sid", "pid", "best.value", "best.start")


def chunk(db: DataFrame, size: int, overlap: int) -> DataFrame:
    """Long sequences in pieces that overlap by ``overlap`` symbols, the longest span less one: no window is lost."""
    if size <= overlap:
        raise ValueError("pieces must be longer than their overlap")
    step = size - overlap
    starts = F.sequence(F.lit(1), F.greatest(F.size("syms") - overlap, F.lit(1)), F.lit(step))
    return db.select("sid", "syms", F.explode(starts).alias("start")).select("sid", F.slice("syms", F.col("start"), F.lit(size)).alias("syms"), F.col("start").alias("piece"))


def chunked_match(db: DataFrame, patterns: Sequence[Pattern], matrix: DataFrame, size: int) -> DataFrame:
    """``database_match`` over pieces of ``size``: the maximum over a sequence's pieces, then the mean."""
    own, n = sorted(set(patterns)), db.count()
    pieces = chunk(db, size, max(len(p) for p in own) - 1)
    return database_match(pieces, own, matrix, n=n)
