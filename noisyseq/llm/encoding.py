"""BPE encoding and decoding that reuses content-defined chunks.

A rolling hash over 16 code points cuts texts where its bits say so, so equal
passages give equal chunks wherever they stand. A worker encodes each chunk once
and keeps its ids, for as long as they fit in a bounded cache, for all documents and
tasks that it serves. Ids near a cut may be wrong, as the words there are torn.
Each join is therefore encoded anew from a place left of the cut to one right of it
where words begin whatever stands around them (a blank between two word
characters). Chunk ids count as far as they agree exactly with the
re-encoding at those places; where a chunk has no such place or does not agree, the
re-encoded stretch grows into the next chunk. Texts that contain a special token's
string are encoded whole. Within a new chunk, ids of pre-tokens come from a bounded
memo, so the library sees each different one once.

Null texts count as empty and have no ids; the longest texts are cut like others.
Repeated rows give repeated results, an empty table none.
"""

from __future__ import annotations

import hashlib
import os
import re
from array import array
from collections.abc import Iterator

import numpy as np
from noisyseq import _tokenizer_assets
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from noisyseq.llm.common import whole_texts, with_text_columns
from noisyseq.llm.pretokens import BYTE_LEVEL, PretokenMemo

BYTE_BPE = "byte_bpe_50k.json"
#: A cut about every 2 ** CUT_BITS code points; chunks longer than MAX_CHUNK are cut there at the latest.
CUT_BITS, WINDOW, MAX_CHUNK = 10, 16, 1 << 16
#: Code points and ids that a worker keeps at most.
CACHE_UNITS = 12_000_000
SAFE_START = re.compile(r"(?<=\w) (?=\w)")
NO_IDS = np.zeros(0, np.uint32)


def cuts(text: str, bits: int = CUT_BITS) -> list[int]:
    """Ends of the chunks of ``text``; the last is its length."""
    n = len(text)
    if n < 2 * WINDOW:
        return [n]
    h = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    h = (h + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
    h ^= h >> np.uint64(29)
    width = 1
    while width < WINDOW:
        wider = h.copy()
        wider[width:] += h[:-width] << np.uint64(width)
        h, width = wider, 2 * width
    found = np.flatnonzero((h >> np.uint64(40)) & np.uint64((1 << bits) - 1) == 0) + 1
    ends, last = [], 0
    for end in [*found[(found >= WINDOW) & (found < n)].tolist(), n]:
        while end - last > MAX_CHUNK:
            last += MAX_CHUNK
            ends.append(last)
        if end > last:
            ends.append(end)
            last = end
    return ends


def byte_values() -> dict[str, int]:
    """Printable stand-ins of the byte-level alphabet: printable bytes for themselves, the others from 256 on."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class ChunkCoder:
    """Encodes texts by reused chunks and decodes ids, for one byte-level tokenizer file."""

    def __init__(self, path: str, bits: int = CUT_BITS, units: int = CACHE_UNITS):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        self.special = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.bits, self.units = bits, units
        self.chunks: dict[str, tuple | None] = {}
        self.joins: dict[str, np.ndarray] = {}
        self.line_end = self.tokenizer.encode("\n", add_special_tokens=False).ids[0]
        self.memo = PretokenMemo(BYTE_LEVEL, self.learn, self.special)
        self.held = 0
        values = byte_values()
        size = max(self.tokenizer.get_vocab(with_added_tokens=True).values()) + 1
        added = self.tokenizer.get_added_tokens_decoder()
        self.bytes = [added[i].content.encode() if i in added else bytes(values[c] for c in self.tokenizer.id_to_token(i) or "") for i in range(size)]
        self.decimal = [str(i) for i in range(size)]

    def library(self, texts: list[str]) -> list[bytes]:
        return [array("I", e.ids).tobytes() for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def learn(self, new: list[str]) -> list[bytes]:
        """Ids of pre-tokens, met in one text between line ends, which are pre-tokens and ids of their own there; blank ones apart."""
        words = [w for w in new if not w.isspace()]
        raw = self.library(["\n".join(words)])[0]
        ends = [*np.flatnonzero(np.frombuffer(raw, np.uint32) == self.line_end).tolist(), len(raw) // 4]
        starts = [0, *(e + 1 for e in ends[:-1])]
        coded = iter([raw[4 * i : 4 * j] for i, j in zip(starts, ends, strict=True)])
        blanks = iter(self.library([w for w in new if w.isspace()]))
        return [next(blanks if w.isspace() else coded) for w in new]

    def plain(self, texts: list[str]) -> list[np.ndarray]:
        """Ids of each text by itself, by memo or by the library."""
        ids = self.memo.encode(texts)
        rest = iter(self.library([t for t, x in zip(texts, ids, strict=True) if x is None]))
        return [np.frombuffer(next(rest) if x is None else x, np.uint32) for x in ids]

    def hold(self, units: int) -> None:
        self.held += units

    def learn_chunks(self, wanted: set[str]) -> None:
        """(ids, head, ids of head, tail, ids of tail) of each new chunk; None where no place is safe or ids disagree."""
        new = [c for c in wanted if c not in self.chunks]
        if not new:
            return
        edges = []
        for c in new:
            first = SAFE_START.search(c)
            if first is None:
                edges.append(None)
                continue
            back, last = 64, None
            while last is None:
                for m in SAFE_START.finditer(c, max(0, len(c) - back)):
                    last = m
                back *= 4
            edges.append((c[: first.start()], c[last.start() :]))
        flat = [t for e in edges if e for t in e]
        coded = iter(self.plain([c for c, e in zip(new, edges, strict=True) if e] + flat))
        ids = {c: next(coded) for c, e in zip(new, edges, strict=True) if e}
        for c, e in zip(new, edges, strict=True):
            if not e:
                self.chunks[c] = None
                continue
            whole, head, tail = ids[c], next(coded), next(coded)
            agrees = np.array_equal(whole[: len(head)], head) and np.array_equal(whole[len(whole) - len(tail) :], tail)
            self.chunks[c] = (whole[len(head) : len(whole) - len(tail)], e[0], e[1]) if agrees else None
            self.hold(len(c) + 4 * len(whole))

    def learn_joins(self, wanted: set[str]) -> None:
        new = [j for j in wanted if j not in self.joins]
        for j, ids in zip(new, self.plain(new), strict=True):
            self.joins[j] = ids
            self.hold(len(j) + 4 * len(ids) + 50)

    def layout(self, chunks: list[str]) -> list[tuple[bool, str]]:
        """What a text is made of: (True, chunk): the chunk's inner ids; (False, stretch): a re-encoded stretch around joins."""
        parts, open_stretch = [], ""
        for c in chunks:
            known = self.chunks[c]
            if known is None:
                open_stretch += c
            else:
                parts += [(False, open_stretch + known[1]), (True, c)]
                open_stretch = known[2]
        return [*parts, (False, open_stretch)]

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        if self.held > self.units:
            self.chunks.clear()
            self.joins.clear()
            self.held = 0
        cut: list[list[str] | None] = []
        for text in texts:
            if any(s in text for s in self.special):
                cut.append(None)
                continue
            ends = cuts(text, self.bits)
            cut.append([text[a:b] for a, b in zip([0, *ends[:-1]], ends, strict=True)])
        self.learn_chunks({c for chunks in cut if chunks for c in chunks})
        layouts = [self.layout(chunks) if chunks is not None else [(False, text)] for chunks, text in zip(cut, texts, strict=True)]
        self.learn_joins({t for parts in layouts for inner, t in parts if not inner and t})
        return [np.concatenate([NO_IDS, *(self.chunks[t][0] if inner else self.joins[t] for inner, t in parts if t)]) for parts in layouts]

    def decode(self, ids: np.ndarray) -> str:
        return b"".join(map(self.bytes.__getitem__, ids.tolist())).decode("utf-8", "replace")


CODERS: dict[tuple[str, int], ChunkCoder] = {}


def coder(path: str, bits: int = CUT_BITS) -> ChunkCoder:
    """This worker's coder; tasks that follow reuse its chunks."""
    if (path, bits) not in CODERS:
        CODERS[path, bits] = ChunkCoder(path, bits)
    return CODERS[path, bits]


def encode_documents(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, ids."""
    path = path or _tokenizer_assets.path(BYTE_BPE)

    def compute(texts: list[str]) -> list:
        return [pa.array([x.astype(np.int32) for x in coder(path).encode(texts)], pa.list_(pa.int32()))]

    return with_text_columns(whole_texts(docs), compute, [("ids", T.ArrayType(T.IntegerType()), pa.list_(pa.int32()))], keep_text=False)


def decode_documents(encoded: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, text of rows with doc_id and ids; null ids give an empty text."""
    path = path or _tokenizer_assets.path(BYTE_BPE)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [coder(path).decode(np.array(x or [], np.uint32)) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=["doc_id", "text"])

    schema = T.StructType([encoded.schema["doc_id"], T.StructField("text", T.StringType())])
    return encoded.select("doc_id", "ids").mapInArrow(run, schema)


def coding_digest(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256: encodes and decodes in one pass, without moving ids."""
    path = path or _tokenizer_assets.path(BYTE_BPE)

    def compute(texts: list[str]) -> list:
        own = coder(path)
        ids = own.encode(texts)
        listed = [",".join(map(own.decimal.__getitem__, x.tolist())).encode() for x in ids]
        decoded = [own.decode(x).encode("utf-8", "surrogatepass") for x in ids]
        return [[len(x) for x in ids], *([hashlib.sha256(b).hexdigest() for b in column] for column in (listed, decoded))]

    fields = [("n_tokens", T.LongType(), pa.int64()), ("ids_sha256", T.StringType(), pa.string()), ("decoded_sha256", T.StringType(), pa.string())]
    return with_text_columns(whole_texts(docs), compute, fields, keep_text=False)


def op1_chunked_bpe(docs: DataFrame) -> DataFrame:
    return coding_digest(docs)
