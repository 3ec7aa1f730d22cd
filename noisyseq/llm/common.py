"""Helpers that the training-data operators share.

Every operator takes a DataFrame with at least ``doc_id`` and ``text``; other
columns never reach it unless it says so, so clashing names cannot hurt. A null
text counts as an empty one.
"""

from __future__ import annotations

import contextlib
import gc
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from noisyseq.sources.storage import dropped, stored

__all__ = ["cumulative_before", "documents", "dropped", "fresh", "in_pieces", "merged", "no_collections", "sha256_hex", "small_batches", "stored", "whole_texts", "with_text_columns"]

#: What words are made of when only blanks and control blanks separate them.
BLANKS = r"[\x20\x09-\x0D]+"
BATCH_ROWS = 2000


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def small_batches(df: DataFrame) -> None:
    """At most BATCH_ROWS rows in an Arrow batch from now on: texts are long, and both sides of the pipe hold batches outside the heap."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    now = int(df.sparkSession.conf.get(name))
    if now <= 0 or now > BATCH_ROWS:
        df.sparkSession.conf.set(name, str(BATCH_ROWS))


def whole_texts(docs: DataFrame) -> DataFrame:
    """doc_id and text alone, null texts as empty ones."""
    small_batches(docs)
    return docs.select("doc_id", F.coalesce(F.col("text"), F.lit("")).alias("text"))


def merged(df: DataFrame) -> DataFrame:
    """``df`` for a join with texts by shuffle and merge at every size: the other side grows with the table and is not broadcast."""
    return df.hint("merge")


def fresh(df: DataFrame, base: str) -> str:
    """A column name that ``df`` does not have."""
    names, name = {c.lower() for c in df.columns}, base
    while name.lower() in names:
        name += "_"
    return name


def with_text_columns(
    df: DataFrame,
    compute: Callable[[list[str]], list],
    fields: list[tuple[str, T.DataType, pa.DataType]],
    text: str = "text",
    keep_text: bool = True,
) -> DataFrame:
    """``df`` plus columns computed from batches of its texts, other columns passed through as they are."""
    small_batches(df)
    kept = [f for f in df.schema.fields if keep_text or f.name != text]
    schema = T.StructType([*kept, *(T.StructField(n, t) for n, t, _ in fields)])
    names, kinds = [f.name for f in schema.fields], [a for _, _, a in fields]
    spots = [i for i, f in enumerate(df.schema.fields) if keep_text or f.name != text]
    spot = df.columns.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with no_collections():
            for whole in batches:
                for batch in in_pieces(whole, spot):
                    values = compute(["" if x is None else x for x in batch.column(spot).to_pylist()])
                    arrays = [x if isinstance(x, pa.Array) else pa.array(x, kind) for x, kind in zip(values, kinds, strict=True)]
                    yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in spots), *arrays], names=names)

    return df.mapInArrow(run, schema)


def in_pieces(batch: pa.RecordBatch, spot: int, most: int = 8 << 20) -> Iterator[pa.RecordBatch]:
    """Slices of a batch whose texts hold about ``most`` bytes, at least a row each, so that Python's copies stay small."""
    sizes = pc.binary_length(batch.column(spot)).to_pylist()
    start, held = 0, 0
    for i, n in enumerate(sizes):
        if held and held + (n or 0) > most:
            yield batch.slice(start, i - start)
            start, held = i, 0
        held += n or 0
    if start < len(sizes):
        yield batch.slice(start)


@contextlib.contextmanager
def no_collections() -> Iterator[None]:
    """No passes of Python's cyclic garbage collector in a task: it would look at long lists of words again and again, and there are no cycles."""
    was = gc.isenabled()
    gc.disable()
    try:
        yield
    finally:
        if was:
            gc.enable()


def sha256_hex(text: Column) -> Column:
    return F.sha2(text.cast("binary"), 256)


def cumulative_before(counts: DataFrame, keys: list[str], order: str, n: str, out: str) -> DataFrame:
    """Sum of ``n`` over the rows of the same keys that come earlier by ``order``."""
    from pyspark.sql import Window

    w = Window.partitionBy(*keys).orderBy(order).rowsBetween(Window.unboundedPreceding, -1)
    return counts.withColumn(out, F.coalesce(F.sum(n).over(w), F.lit(0)).cast("long"))
