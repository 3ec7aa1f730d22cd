"""The memo of pre-tokens gives the library's ids while its generations come and go."""

from __future__ import annotations

import numpy as np
from noisyseq import _tokenizer_assets
import pytest

from noisyseq.llm import encoding, packing

TEXTS = [
    *(" ".join(f"Word{(7 * i + j) % 90} it's {j}.5 -- tail{i}" for j in range(20)) for i in range(60)),
    "", " \t\n", "aa aa\naa", "naïve café 中文 mixed", " odd blank", "</S> </s> <s>",
]


@pytest.mark.parametrize("size", [0, 10, 200, 700_000])
def test_words(size):
    own = packing.WordCoder(_tokenizer_assets.path(packing.WORD_BPE))
    own.memo.size = size
    wanted = [[*e.ids, packing.END_ID] for e in own.tokenizer.encode_batch(TEXTS, add_special_tokens=False)]
    kinds = len({w for t in TEXTS for w in own.memo.pattern.findall(t.lower())})
    for some in (TEXTS[:3], TEXTS[2:40], TEXTS[40:], TEXTS):
        got = [np.frombuffer(x, "<u4").tolist() for x in own.encode(some)]
        assert got == [wanted[TEXTS.index(t)] for t in some]
        assert len(own.memo.memo) + len(own.memo.memo.older) <= size + 2 * kinds


@pytest.mark.parametrize("size", [0, 10, 700_000])
def test_bytes(size):
    own = encoding.ChunkCoder(_tokenizer_assets.path(encoding.BYTE_BPE), bits=5)
    own.memo.size = size
    for some in (TEXTS[:3], TEXTS[2:40], TEXTS):
        wanted = [e.ids for e in own.tokenizer.encode_batch(some, add_special_tokens=False)]
        assert [x.tolist() for x in own.encode(some)] == wanted
