"""Packing of token ids into sequences by non-negative least squares.

Documents longer than the window give full windows and a rest. On the histogram of
the rests' lengths, which has one bin a length whatever the table's size, shallow
combinations of at most three lengths that fill a window exactly are enumerated;
non-negative least squares says how often each should repeat, and the counts are
rounded down and topped up within the histogram. The n-th piece of a length then
finds its window by arithmetic. Pieces that no combination takes are packed greedily
one after the other and cut where a window is full; what is left at the very end goes to
sequences of two's powers. So no id is padded, and at most one document is cut
at each window's end. Texts are read and encoded once: the ids of the rests are kept
beside their pieces, in a column that only the cutting reads.

Null texts are empty and hold the end id alone. Repeated rows are packed each. An
empty table gives no pieces.
"""

from __future__ import annotations

import os
import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import count

import numpy as np
from noisyseq import _tokenizer_assets
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from noisyseq.llm.common import cumulative_before, in_pieces, no_collections, stored, whole_texts
from noisyseq.llm.pretokens import WORD_LEVEL, PretokenMemo

WORD_BPE, END_ID, WINDOW = "word_bpe_49k.json", 2, 4096
#: Combinations that the solver weighs, and steps that it takes.
MAX_COMBINATIONS, SOLVER_STEPS = 20_000, 400
#: Combinations that are kept of those with the same longest length.
BEST_OF_LENGTH = 64
#: Rows that one sorted group holds about, and groups at most.
GROUP_ROWS, MAX_GROUPS = 50_000, 1 << 18
ASCII_BLANK = re.compile(r"[ \t\n\r\f\v]+")


class WordCoder:
    """Ids of texts by a memo of pre-tokens; by blank-separated words, across which neither normaliser nor splitter looks, where that can't be sure."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        special = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.memo = PretokenMemo(WORD_LEVEL, self.learn, special, lower=True)
        vocabulary = self.tokenizer.get_vocab(with_added_tokens=True)
        self.closes = np.zeros(max(vocabulary.values()) + 1, bool)
        self.closes[[i for t, i in vocabulary.items() if t.endswith("</w>")]] = True

        self.kind = narrow_kind(len(self.closes))

    def narrow(self, ids: bytes) -> bytes:
        """Ids in as many bytes as the vocabulary needs."""
        return np.frombuffer(ids, "<u4").astype(self.kind).tobytes()

    def library(self, texts: list[str]) -> list[bytes]:
        return [np.array(e.ids, "<u4").tobytes() for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def learn(self, new: list[str]) -> list[bytes]:
        """Ids of pre-tokens, met in one text: each ends with the one id that closes a word."""
        raw = self.library([" ".join(new)])[0]
        ends = np.flatnonzero(self.closes[np.frombuffer(raw, "<u4")]) + 1
        starts = [0, *ends[:-1].tolist()]
        return [raw[4 * i : 4 * j] for i, j in zip(starts, ends.tolist(), strict=True)]

    def by_words(self, texts: list[str]) -> list[bytes]:
        words = [ASCII_BLANK.split(t) for t in texts]
        kinds = list({w for ws in words for w in ws})
        ids = dict(zip(kinds, self.library(kinds), strict=True))
        return [b"".join(map(ids.__getitem__, ws)) for ws in words]

    def encode(self, texts: list[str], end: int = END_ID) -> list[bytes]:
        """Little-endian unsigned 32-bit ids of each text and the end id."""
        ids = self.memo.encode(texts)
        rest = iter(self.by_words([t for t, x in zip(texts, ids, strict=True) if x is None]))
        last = np.array([end], "<u4").tobytes()
        return [(next(rest) if x is None else x) + last for x in ids]


def narrow_kind(ids: int) -> str:
    """The kind of number that ``ids`` different ids fit into."""
    return "<u2" if ids <= 1 << 16 else "<u4"


def widened(ids: bytes, n: int) -> bytes:
    """Little-endian unsigned 32-bit ids of the ``n`` that ``narrow`` wrote."""
    return np.frombuffer(ids, f"<u{len(ids) // n}").astype("<u4").tobytes()


CODERS: dict[str, WordCoder] = {}


def coder(path: str) -> WordCoder:
    """This worker's coder; tasks that follow reuse its memo."""
    if path not in CODERS:
        CODERS[path] = WordCoder(path)
    return CODERS[path]


PIECES = T.StructType(
    [
        T.StructField("doc_id", T.LongType()),
        T.StructField("text_crc", T.LongType()),
        T.StructField("start", T.LongType()),
        T.StructField("length", T.LongType()),
        T.StructField("ids_crc32", T.LongType()),
        T.StructField("doc_tokens", T.LongType()),
        T.StructField("piece", T.LongType()),
        T.StructField("ids", T.BinaryType()),
    ]
)
#: What of a piece travels with it; its ids stay in the table.
FACTS = [n for n in PIECES.names if n != "ids"]


def window_pieces(docs: DataFrame, path: str, window: int = WINDOW) -> DataFrame:
    """The full windows and the rest of each document, numbered, with their checksums; ``ids`` holds those of a rest."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number = count(TaskContext.get().partitionId() << 36)  # differs between tasks; a table keeps it
        with no_collections():
            for whole in batches:
                for batch in in_pieces(whole, 1):
                    texts, own = batch.column(1).to_pylist(), coder(path)
                    rows = []
                    for doc, text, ids in zip(batch.column(0).to_pylist(), texts, own.encode(texts), strict=True):
                        n, crc = len(ids) // 4, zlib.crc32(text.encode())
                        for start in range(0, n, window):
                            part = ids[4 * start : 4 * (start + window)]
                            kept = own.narrow(part) if start + window > n else None
                            rows.append((doc, crc, start, len(part) // 4, zlib.crc32(part), n, next(number), kept))
                    *columns, kept = list(zip(*rows, strict=True)) or [()] * len(PIECES)
                    yield pa.RecordBatch.from_arrays([*(pa.array(c, pa.int64()) for c in columns), pa.array(kept, pa.binary())], names=PIECES.names)

    return whole_texts(docs).withColumn("doc_id", F.col("doc_id").cast("long")).mapInArrow(run, PIECES)


@dataclass
class Plan:
    """How often each combination repeats, and from which rank of a length each takes its pieces."""

    sequences: int
    #: By length: ends of rank ranges, and for each range its first rank, pieces per window, first sequence, first offset.
    ranges: dict[int, tuple[np.ndarray, np.ndarray]]

    def place(self, length: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Sequence and offset of pieces; -1 where the piece is left over."""
        sequence, offset = np.full(len(length), -1), np.zeros(len(length), np.int64)
        for n in np.unique(length):
            if n not in self.ranges:
                continue
            ends, rows = self.ranges[n]
            mine = np.flatnonzero(length == n)
            spot = np.searchsorted(ends, rank[mine], "right")
            mine, spot = mine[spot < len(ends)], spot[spot < len(ends)]
            first, per, base, at = rows[spot].T
            sequence[mine] = base + (rank[mine] - first) // per
            offset[mine] = at + (rank[mine] - first) % per * n
        return sequence, offset


def combinations(counts: np.ndarray, window: int = WINDOW, most: int = MAX_COMBINATIONS) -> np.ndarray:
    """Rows of three lengths, largest first and 0 for none, that sum to the window; each length keeps its best, then the best overall."""
    lengths = np.flatnonzero(counts[:window]).astype(np.int32)
    lengths = lengths[lengths > 0]
    found, weight = [], []
    for a in lengths[lengths >= -(-window // 3)]:
        rest = window - a
        b = lengths[(lengths <= min(a, rest)) & (lengths >= -(-rest // 2))]
        c = rest - b
        fits = (c == 0) | (counts[c] > 0)
        b, c = b[fits], c[fits]
        if len(b):
            low = np.minimum(counts[a], counts[b])
            worth = np.where(c > 0, np.minimum(low, counts[c]), low)
            top = np.argsort(-worth, kind="stable")[:BEST_OF_LENGTH]
            found.append(np.stack([np.full(len(top), a, np.int32), b[top], c[top].astype(np.int32)], 1))
            weight.append(worth[top])
    if not found:
        return np.zeros((0, 3), np.int64)
    rows, worth = np.concatenate(found), np.concatenate(weight)
    rows = rows[np.argsort(-worth, kind="stable")]
    best = [np.unique(rows[:, k], return_index=True)[1] for k in range(3)]
    kept = np.unique(np.concatenate([np.arange(min(most // 2, len(rows))), *best]))[:most]
    return rows[kept].astype(np.int64)


def least_squares(combos: np.ndarray, counts: np.ndarray, steps: int = SOLVER_STEPS) -> np.ndarray:
    """Repeats >= 0 that bring the combinations' use of each length close to its count: accelerated projected gradient."""
    size, x = len(counts), np.zeros(len(combos))
    flat = np.where(combos > 0, combos, size).ravel()

    def use(y: np.ndarray) -> np.ndarray:
        return np.bincount(flat, np.repeat(y, 3), size + 1)[:size]

    def back(r: np.ndarray) -> np.ndarray:
        return np.append(r, 0.0)[flat].reshape(-1, 3).sum(1)

    if not len(combos):
        return x
    v = np.ones(len(combos))
    for _ in range(20):  # largest eigenvalue, for the step
        v = back(use(v))
        scale = np.linalg.norm(v)
        v /= scale
    y, t = x.copy(), 1.0
    for _ in range(steps):
        nxt = np.maximum(0, y - back(use(y) - counts) / (1.05 * scale))
        t2 = (1 + (1 + 4 * t * t) ** 0.5) / 2
        y, x, t = nxt + (t - 1) / t2 * (nxt - x), nxt, t2
    return x


def plan(histogram: dict[int, int], window: int = WINDOW) -> Plan:
    """Solve, round down, top up; full windows stand alone."""
    counts = np.zeros(window + 1, np.int64)
    for n, c in histogram.items():
        counts[n] = c
    combos = combinations(counts, window)
    wanted = np.floor(least_squares(combos, counts[:window].astype(float))).astype(np.int64)
    left, used = counts.copy(), []
    order = np.argsort(-wanted, kind="stable")
    for topping in (False, True):
        for i in order:
            kinds, per = np.unique(combos[i][combos[i] > 0], return_counts=True)
            times = int((left[kinds] // per).min())
            times = times if topping else min(times, int(wanted[i]))
            if times > 0:
                left[kinds] -= times * per
                used.append((kinds[::-1], per[::-1], times))
    if counts[window]:
        used.append((np.array([window]), np.array([1]), int(counts[window])))
    taken, ranges, base = np.zeros(window + 1, np.int64), {}, 0
    for kinds, per, times in used:
        at = 0
        for n, m in zip(kinds.tolist(), per.tolist(), strict=True):
            ranges.setdefault(n, []).append((taken[n] + times * m, (taken[n], m, base, at)))
            taken[n] += times * m
            at += n * m
        base += times
    return Plan(base, {n: (np.array([e for e, _ in r]), np.array([x for _, x in r], np.int64)) for n, r in ranges.items()})


def ranked(pieces: DataFrame, largest: int) -> DataFrame:
    """``rank`` of each piece among those of its length, from 0: sorted in hashed groups, shifted by the groups before."""
    groups = int(min(MAX_GROUPS, max(16, -(-largest // GROUP_ROWS))))
    dealt = pieces.withColumn("part", F.pmod(F.xxhash64("doc_id", "text_crc", "start"), F.lit(groups)).cast("int"))
    sizes = cumulative_before(dealt.groupBy("length", "part").agg(F.count("*").alias("n")), ["length"], "part", "n", "before").drop("n")
    inside = Window.partitionBy("length", "part").orderBy("doc_id", "start", "text_crc")
    numbered = dealt.withColumn("inside", F.row_number().over(inside).cast("long") - 1)
    return numbered.join(sizes, ["length", "part"]).withColumn("rank", F.col("before") + F.col("inside")).drop("part", "inside", "before")


def placed(pieces: DataFrame, by: Plan) -> DataFrame:
    """``sequence_id`` and ``offset`` from the plan; -1 for pieces left over."""
    schema = T.StructType([*pieces.schema.fields, T.StructField("sequence_id", T.LongType()), T.StructField("offset", T.LongType())])
    n, r, names = pieces.columns.index("length"), pieces.columns.index("rank"), schema.names

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = by.place(batch.column(n).to_numpy(), batch.column(r).to_numpy())
            yield pa.RecordBatch.from_arrays([*batch.columns, *(pa.array(x, pa.int64()) for x in found)], names=names)

    return pieces.mapInArrow(run, schema)


def in_a_row(left: DataFrame, rows: int) -> DataFrame:
    """``pos``: ids of left-over pieces before each one, in a fixed order of hashed groups."""
    groups = int(min(MAX_GROUPS, max(512, -(-rows // GROUP_ROWS))))
    dealt = left.withColumn("part", F.pmod(F.xxhash64("doc_id", "text_crc", "start", F.lit(5)), F.lit(groups)).cast("int"))
    sizes = dealt.groupBy("part").agg(F.sum("length").alias("n"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # a row for each group
    sizes = sizes.select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before"))
    inside = Window.partitionBy("part").orderBy("doc_id", "start", "text_crc").rowsBetween(Window.unboundedPreceding, -1)
    summed = dealt.withColumn("inside", F.coalesce(F.sum("length").over(inside), F.lit(0)))
    return summed.join(sizes, "part").withColumn("pos", F.col("before") + F.col("inside")).drop("part", "inside", "before")


def tail_bounds(total: int, window: int = WINDOW) -> np.ndarray:
    """Starts of the sequences after the last full window: one for each power of two in the rest, the largest first."""
    at, rest, bounds = total - total % window, total % window, []
    for k in reversed(range(window.bit_length())):
        if rest >> k & 1:
            bounds.append(at)
            at += 1 << k
    return np.array([*bounds, at], np.int64)


def stretches(start: int, length: int, pos: int, tail: np.ndarray, window: int = WINDOW) -> Iterator[tuple[int, int, int, int]]:
    """(start, length, sequence from 0, offset) of the parts of a left-over piece at ``pos``."""
    end = pos + length
    while pos < end:
        if pos < tail[0]:
            sequence, lower = pos // window, pos - pos % window
            upper = lower + window
        else:
            k = int(np.searchsorted(tail, pos, "right")) - 1
            sequence, lower, upper = int(tail[0]) // window + k, int(tail[k]), int(tail[k + 1])
        n = min(end, upper) - pos
        yield start, n, sequence, pos - lower
        start, pos = start + n, pos + n


PACKED = T.StructType([T.StructField(n, T.LongType()) for n in ("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")])


def cut_and_packed(left: DataFrame, ids: DataFrame, tail: np.ndarray, base: int, window: int = WINDOW) -> DataFrame:
    """Parts of the left-over pieces that cross a window's end, with their ids' checksums; ``ids`` (piece, ids) has each piece's."""
    joined = left.join(ids, "piece").select("ids", "doc_id", "start", "length", "doc_tokens", "pos")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for narrow, doc, start, length, n, pos in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                own = widened(narrow, length)
                for s, k, sequence, offset in stretches(start, length, pos, tail, window):
                    rows.append((doc, s, k, zlib.crc32(own[4 * (s - start) : 4 * (s - start + k)]), n, base + sequence, offset))
            columns = list(zip(*rows, strict=True)) or [()] * len(PACKED)
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=PACKED.names)

    return joined.mapInArrow(run, PACKED)


def pack(docs: DataFrame, path: str | None = None, window: int = WINDOW) -> DataFrame:
    """doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset of every piece."""
    path = path or _tokenizer_assets.path(WORD_BPE)
    pieces = stored(window_pieces(docs, path, window), "pieces")
    # one row for each length of 1 to the window
    histogram = {r[0]: r[1] for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}
    solved = plan(histogram, window)
    spots = stored(placed(ranked(pieces.select(*FACTS), max(histogram.values(), default=0)), solved), "spots")
    taken = spots.where("sequence_id >= 0").select(*PACKED.names)
    rest = spots.where("sequence_id < 0").drop("sequence_id", "offset", "rank")
    rows, total = rest.agg(F.count("*"), F.coalesce(F.sum("length"), F.lit(0))).first()
    lined = stored(in_a_row(rest, rows), "lined")
    tail = tail_bounds(total, window)
    first, full = F.col("pos"), int(tail[0])
    last = F.col("pos") + F.col("length") - 1
    inside = (last < full) & (F.floor(first / window) == F.floor(last / window))
    base = solved.sequences
    one = lined.where(inside).select(
        "doc_id", "start", "length", "ids_crc32", "doc_tokens", (F.floor(first / window) + base).cast("long").alias("sequence_id"), (first % window).alias("offset")
    )
    many = cut_and_packed(lined.where(~inside), pieces.where("ids IS NOT NULL").select("piece", "ids"), tail, base, window)
    return taken.unionByName(one).unionByName(many)


def op2_least_squares_packing(docs: DataFrame) -> DataFrame:
    return pack(docs)
