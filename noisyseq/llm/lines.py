"""Line deduplication by overlapping windows of three lines.

Every three consecutive lines are hashed to 96 bits. Of each window that stands in the
table more than once, in one document or in several, the occurrence with the
least (doc_id, position) is the first; the lines that later occurrences cover are
removed, overlapping windows merged. Windows without any word do not count. First
occurrences are pre-aggregated and joined back on hashes, so a window that a third of
all documents hold is never gathered in a task.

Null and empty texts and those of fewer than three lines lose nothing. Rows that share
a doc_id are judged each by its own text: of different texts the one with the earlier
position keeps a window, repeated rows are one occurrence and lose nothing to each other.
Rows with a null doc_id stay whole. An empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from noisyseq.llm.common import dropped, fresh, in_pieces, merged, stored, whole_texts
from noisyseq.llm.substrings import TEXT, keyed_texts, spans

WINDOW = 3
WINDOWS = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("x", T.IntegerType()), T.StructField("start", T.IntegerType()), T.StructField("a", T.LongType()), T.StructField("b", T.IntegerType())])


def line_windows(text: str, window: int = WINDOW) -> list[tuple[int, int, int]]:
    """(position, hash, hash) of each window with a word."""
    lines = text.encode("utf-8", "surrogatepass").split(b"\n")
    if len(lines) < window:
        return []
    hashes = [xxhash.xxh3_128_digest(x) for x in lines]
    words = [bool(x.split()) for x in lines]
    out = []
    for i in range(len(lines) - window + 1):
        if any(words[i : i + window]):
            a, b = np.frombuffer(xxhash.xxh3_128_digest(b"".join(hashes[i : i + window])), "<i8")
            out.append((i, int(a), int(b) >> 32))
    return out


def all_windows(texts: DataFrame, window: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in in_pieces(whole, 2):
                rows = [(doc, x, *w) for doc, x, text in zip(*(c.to_pylist() for c in batch.columns), strict=True) for w in line_windows(text, window)]
                columns = list(zip(*rows, strict=True)) or [()] * 5
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, (pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int32()), strict=True)], names=WINDOWS.names)

    return texts.mapInArrow(run, WINDOWS)


def later_lines(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """doc_id, x and ``starts``, positions of windows that stand earlier too; rows only where there are some."""
    windows = stored(all_windows(keyed_texts(docs.where(F.col("doc_id").isNotNull())), window), "lines")
    spot = F.struct("doc_id", "start", "x")
    counted = windows.groupBy("a", "b").agg(F.min(spot).alias("first"), F.max(spot).alias("last")).where("first < last")
    # as a table, so that its join shuffles both sides and can split a hot key
    first = stored(counted.select("a", "b", "first"), "first")
    later = windows.join(first, ["a", "b"]).where(spot != F.col("first"))
    out = stored(later.groupBy(*TEXT).agg(F.collect_set("start").alias("starts")), "later")
    dropped(windows, first)
    return out


def beside(docs: DataFrame, window: int, starts: str) -> DataFrame:
    """Every row of ``docs`` with the column ``starts``, null where nothing of its text stands earlier."""
    doc, x = fresh(docs, "found_id"), fresh(docs, "found_x")
    later = later_lines(docs.select("doc_id", "text"), window).select(F.col("doc_id").alias(doc), F.col("x").alias(x), F.col("starts").alias(starts))
    on = (docs["doc_id"] == F.col(doc)) & (F.hash(F.coalesce(docs["text"], F.lit(""))) == F.col(x))
    return docs.join(merged(later), on, "left").drop(doc, x)


def covered_lines(n: int, starts: list[int] | None, window: int = WINDOW) -> np.ndarray:
    mask = np.zeros(n, bool)
    for s in starts or []:
        mask[s : s + window] = True
    return mask


def kept_lines(text: str, starts: list[int] | None, window: int = WINDOW) -> tuple[list[str], np.ndarray]:
    lines = text.split("\n")
    mask = covered_lines(len(lines), starts, window)
    return [x for x, gone in zip(lines, mask.tolist(), strict=True) if not gone], mask


def line_digest(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """doc_id, n_lines, n_removed, kept_sha256, removed (spans of lines) of every row."""
    span = T.StructType([T.StructField("start", T.LongType()), T.StructField("end", T.LongType())])
    schema = T.StructType(
        [docs.schema["doc_id"], T.StructField("n_lines", T.LongType()), T.StructField("n_removed", T.LongType()), T.StructField("kept_sha256", T.StringType()), T.StructField("removed", T.ArrayType(span))]
    )
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))]
    joined = beside(whole_texts(docs), window, "starts")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in in_pieces(whole, 1):
                rows = []
                for text, starts in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                    kept, mask = kept_lines(text, starts, window)
                    rows.append((len(mask), int(mask.sum()), hashlib.sha256("\n".join(kept).encode("utf-8", "surrogatepass")).hexdigest(), [{"start": a, "end": b} for a, b in spans(mask)]))
                columns = list(zip(*rows, strict=True)) or [()] * 4
                yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))], names=schema.names)

    return joined.select("doc_id", "text", "starts").mapInArrow(run, schema)


def remove_repeated_lines(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """``docs`` with later copies of three-line windows cut out of ``text``; other columns and all rows stay."""
    name = fresh(docs, "starts")
    joined = beside(docs, window, name)
    spot, at, names = joined.columns.index("text"), joined.columns.index(name), docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in in_pieces(whole, spot):
                texts = [t if s is None or t is None else "\n".join(kept_lines(t, s, window)[0]) for t, s in zip(batch.column(spot).to_pylist(), batch.column(at).to_pylist(), strict=True)]
                columns = [pa.array(texts, pa.string()) if i == spot else c for i, c in enumerate(batch.columns) if i != at]
                yield pa.RecordBatch.from_arrays(columns, names=names)

    return joined.mapInArrow(run, docs.schema)


def op3_line_windows(docs: DataFrame) -> DataFrame:
    return line_digest(docs).drop("removed")


OP3_SQL = r"""
WITH lines AS (
  SELECT doc_id, generate_subscripts(x, 1) - 1 AS pos, unnest(x) AS line
  FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS x FROM documents)
), windows AS (
  SELECT doc_id, pos, line AS l1, lead(line, 1) OVER w AS l2, lead(line, 2) OVER w AS l3
  FROM lines WINDOW w AS (PARTITION BY doc_id ORDER BY pos)
), ranked AS (
  SELECT doc_id, pos, row_number() OVER (PARTITION BY l1, l2, l3 ORDER BY doc_id, pos) AS nth
  FROM windows WHERE l3 IS NOT NULL AND regexp_matches(l1 || l2 || l3, '[^\x20\x09-\x0D]')
), gone AS (
  SELECT DISTINCT doc_id, pos + k AS pos FROM ranked, (VALUES (0), (1), (2)) AS s(k) WHERE nth > 1
)
SELECT l.doc_id, count(*) AS n_lines, count(g.pos) AS n_removed,
  sha256(coalesce(string_agg(l.line, chr(10) ORDER BY l.pos) FILTER (WHERE g.pos IS NULL), '')) AS kept_sha256
FROM lines l LEFT JOIN gone g ON l.doc_id = g.doc_id AND l.pos = g.pos
GROUP BY l.doc_id
"""
