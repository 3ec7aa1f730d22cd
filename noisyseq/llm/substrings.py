"""Substring deduplication by seed and extend.

Seeds are winnowed anchors: of the grams of half a window's words, the one with the
least hash in each window. Equal windows choose the same anchor. Documents are
joined on their anchors; an anchor that only one document holds seeds nothing. Around
each shared anchor a passage is extended both ways: the windows whose anchor it is are
compared, as 96-bit hashes, with those of all other documents, and windows that
also start in a document with a smaller doc_id are merged into the maximal repeats that
they cover. Seeds are made once and kept as a list a text. Seeds and windows are
pre-aggregated before they are shuffled and joined on hashes, so a passage that a third of
all documents hold is never gathered in a task nor paired with itself. Exact copies of a
whole text are repeats from end to end; only the first of them is searched for others.

Null and empty texts, and those shorter than a window, lose nothing. Of rows with
one doc_id, repeated or with different texts, none is smaller than the other, so none
loses words to the other; each is judged by its own text.
A null doc_id is never smaller than another; its rows stay whole. An empty table
gives no rows.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from noisyseq.llm.common import dropped, fresh, in_pieces, merged, stored, whole_texts
from noisyseq.llm.hashing import grams, mix, sliding_min, word_hashes

WINDOW = 13
#: Start of a repeat that covers the whole text.
WHOLE = -1
SECOND = np.uint64(0xA0761D6478BD642F)
BINARY_WORD = re.compile(rb"[^\x20\x09-\x0D]+")


def gram_of(window: int) -> int:
    """Words of a seed: long ones are rarely shared by chance, short ones leave fewer anchors."""
    return max(1, window // 2)


def window_anchors(words: np.ndarray, window: int = WINDOW) -> np.ndarray:
    """The anchor's hash of each window of ``window`` words."""
    gram = gram_of(window)
    return sliding_min(grams(words, gram), window - gram + 1)


#: A text of the table: its document, and a hash that tells apart the few texts of one document.
TEXT = ("doc_id", "x")


def keyed_texts(docs: DataFrame) -> DataFrame:
    """doc_id, x, text."""
    return whole_texts(docs).withColumn("doc_id", F.col("doc_id").cast("long")).select("doc_id", F.hash("text").alias("x"), "text")


def anchors(texts: DataFrame, window: int) -> DataFrame:
    """doc_id, x and the text's distinct anchors, for texts that have any."""
    schema = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("x", T.IntegerType()), T.StructField("anchors", T.ArrayType(T.LongType()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in in_pieces(whole, 2):
                found = [np.unique(window_anchors(word_hashes(t.encode("utf-8", "surrogatepass")), window)) for t in batch.column(2).to_pylist()]
                kept = pa.array([i for i, own in enumerate(found) if len(own)], pa.int64())
                ends = np.cumsum([0, *(len(own) for own in found if len(own))])
                flat = np.concatenate([np.zeros(0, np.uint64), *found]).view(np.int64)
                yield pa.RecordBatch.from_arrays([batch.column(0).take(kept), batch.column(1).take(kept), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(flat))], names=schema.names)

    return texts.mapInArrow(run, schema)


def seeded_windows(seeded: DataFrame, window: int) -> DataFrame:
    """(doc_id, x, start, a, b) of each window whose anchor the row's ``anchors`` hold; a and b hash its words."""
    schema = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("x", T.IntegerType()), T.StructField("start", T.IntegerType()), T.StructField("a", T.LongType()), T.StructField("b", T.IntegerType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in in_pieces(whole, 2, 2 << 20):
                parts = []
                for doc, x, text, shared in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                    words = word_hashes(text.encode("utf-8", "surrogatepass"))
                    own = window_anchors(words, window)
                    starts = np.flatnonzero(np.isin(own, np.array(shared, np.int64).view(np.uint64)))
                    if len(starts):
                        a, b = grams(words, window)[starts], grams(mix(words ^ SECOND), window)[starts].astype(np.uint32)
                        parts.append((np.full(len(starts), doc, np.int64), np.full(len(starts), x, np.int32), starts.astype(np.int32), a.view(np.int64), b.view(np.int32)))
                if parts:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*parts, strict=True)], names=schema.names)

    return seeded.select("doc_id", "x", "text", "anchors").mapInArrow(run, schema)


def whole_copies(texts: DataFrame) -> DataFrame:
    """Distinct texts (doc_id, x) of documents that a document with a smaller doc_id has too."""
    marked = texts.select("doc_id", "x", F.xxhash64("text").alias("y"), F.xxhash64(F.lit(1), "text").alias("z"))
    first = stored(marked.groupBy("y", "z").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where("low < high").select("y", "z", "low"), "originals")
    copies = stored(marked.join(first, ["y", "z"]).where("doc_id > low").select(*TEXT).distinct(), "copies")
    dropped(first)
    return copies


def later_windows(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """doc_id, x and ``starts``, the windows that also start in a document with a smaller doc_id; rows only where there are some."""
    texts = keyed_texts(docs.where(F.col("doc_id").isNotNull()))
    copies = whole_copies(texts)
    held = stored(anchors(texts, window), "anchors")
    spread = held.select(*TEXT, F.explode("anchors").alias("anchor"))
    # as a table, so that its join shuffles both sides and can split a hot key
    shared = stored(spread.groupBy("anchor").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where("low < high").select("anchor"), "shared")
    seeds = spread.join(shared, "anchor").groupBy(*TEXT).agg(F.collect_set("anchor").alias("anchors"))
    seeded = stored(seeds.join(copies, list(TEXT), "left_anti"), "seeds")
    dropped(held, shared)
    windows = stored(seeded_windows(texts.join(merged(seeded), list(TEXT)), window), "windows")
    dropped(seeded)
    first = windows.groupBy("a", "b").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where("low < high").select("a", "b", "low")
    first = stored(first, "first")
    later = windows.join(first, ["a", "b"]).where("doc_id > low")
    both = later.groupBy(*TEXT).agg(F.collect_set("start").alias("starts")).unionByName(copies.select(*TEXT, F.array(F.lit(WHOLE)).alias("starts")))
    out = stored(both, "repeats")
    dropped(windows, first, copies)
    return out


def covered(n: int, starts: list[int] | None, window: int = WINDOW) -> np.ndarray:
    """Which of ``n`` words the windows cover: the maximal repeats, merged."""
    edges = np.zeros(n + 1, np.int64)
    if starts and WHOLE in starts:
        return np.full(n, n >= window)
    if starts is not None and len(starts):
        s = np.asarray(starts)
        np.add.at(edges, s, 1)
        np.add.at(edges, np.minimum(s + window, n), -1)
    return np.cumsum(edges)[:n] > 0


def spans(mask: np.ndarray) -> list[tuple[int, int]]:
    """[start, end) of each run of covered words."""
    edges = np.flatnonzero(np.diff(np.concatenate([[0], mask.view(np.int8), [0]])))
    return list(zip(edges[::2].tolist(), edges[1::2].tolist(), strict=True))


def beside(docs: DataFrame, window: int, starts: str) -> DataFrame:
    """Every row of ``docs`` with the column ``starts``, null where nothing of its text repeats."""
    doc, x = fresh(docs, "found_id"), fresh(docs, "found_x")
    later = later_windows(docs.select("doc_id", "text"), window).select(F.col("doc_id").alias(doc), F.col("x").alias(x), F.col("starts").alias(starts))
    on = (docs["doc_id"] == F.col(doc)) & (F.hash(F.coalesce(docs["text"], F.lit(""))) == F.col(x))
    return docs.join(merged(later), on, "left").drop(doc, x)


def digest(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256, removed (spans of words)."""
    span = T.StructType([T.StructField("start", T.LongType()), T.StructField("end", T.LongType())])
    schema = T.StructType(
        [
            docs.schema["doc_id"],
            T.StructField("n_words", T.LongType()),
            T.StructField("n_removed", T.LongType()),
            T.StructField("kept_sha256", T.StringType()),
            T.StructField("removed", T.ArrayType(span)),
        ]
    )
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in in_pieces(whole, 1):
                rows = []
                for text, starts in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                    words = text.encode("utf-8", "surrogatepass").split()
                    mask = covered(len(words), starts, window)
                    kept = words if starts is None else [w for w, gone in zip(words, mask.tolist(), strict=True) if not gone]
                    removed = [{"start": a, "end": b} for a, b in spans(mask)]
                    rows.append((len(words), len(words) - len(kept), hashlib.sha256(b" ".join(kept)).hexdigest(), removed))
                columns = list(zip(*rows, strict=True)) or [()] * len(kinds)
                yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))], names=schema.names)

    return beside(whole_texts(docs), window, "starts").select("doc_id", "text", "starts").mapInArrow(run, schema)


def without(text: str, starts: list[int], window: int) -> str:
    """``text`` without the covered words; each removed run goes with the blanks before it."""
    raw = text.encode("utf-8", "surrogatepass")
    ends = [m.end() for m in BINARY_WORD.finditer(raw)]
    parts, at = [], 0
    for a, b in spans(covered(len(ends), starts, window)):
        parts.append(raw[at : ends[a - 1] if a else 0])
        at = ends[b - 1]
    return b"".join([*parts, raw[at:]]).decode("utf-8", "surrogatepass")


def remove_repeats(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """``docs`` with later copies of passages cut out of ``text``; its other columns stay, and every row does."""
    name = fresh(docs, "starts")
    joined = beside(docs, window, name)
    spot, at, names = joined.columns.index("text"), joined.columns.index(name), docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in in_pieces(whole, spot):
                texts = [t if s is None or t is None else without(t, s, window) for t, s in zip(batch.column(spot).to_pylist(), batch.column(at).to_pylist(), strict=True)]
                columns = [pa.array(texts, pa.string()) if i == spot else c for i, c in enumerate(batch.columns) if i != at]
                yield pa.RecordBatch.from_arrays(columns, names=names)

    return joined.mapInArrow(run, docs.schema)


def op10_seed_and_extend(docs: DataFrame) -> DataFrame:
    return digest(docs).drop("removed")


OP10_SQL = r"""
WITH d AS (
  SELECT doc_id, list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents
), windows AS (
  SELECT doc_id, i, array_to_string(w[i:i + 12], ' ') AS s FROM (SELECT doc_id, w, unnest(range(1, len(w) - 11)) AS i FROM d)
), lowest AS (
  SELECT s, min(doc_id) AS low FROM windows GROUP BY s
), gone AS (
  SELECT DISTINCT doc_id, i + k AS pos FROM windows JOIN lowest USING (s), range(0, 13) AS r(k) WHERE low < doc_id
), words AS (
  SELECT doc_id, unnest(w) AS word, unnest(range(1, len(w) + 1)) AS pos FROM d
), cut AS (
  SELECT words.doc_id, count(*) AS n_words, count(gone.pos) AS n_removed, string_agg(word, ' ' ORDER BY words.pos) FILTER (WHERE gone.pos IS NULL) AS kept
  FROM words LEFT JOIN gone ON gone.doc_id = words.doc_id AND gone.pos = words.pos GROUP BY words.doc_id
)
SELECT d.doc_id, coalesce(n_words, 0) AS n_words, coalesce(n_removed, 0) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM d LEFT JOIN cut ON cut.doc_id = d.doc_id
"""
