"""Seeded draws for every place of many sequences at once: the first 32 bits of MD5, as ``compat.draw`` has them."""

from __future__ import annotations

import hashlib
from collections.abc import Sequence

import numpy as np

#: Messages that are digested together: their words stay in a core's cache.
TOGETHER = 8192
#: Bytes of a message at most, in one block of MD5.
ONE_BLOCK = 55
SINES = (np.abs(np.sin(np.arange(1, 65))) * 2.0**32).astype(np.uint64).astype(np.uint32)
TURNS = ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21))
START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)


def first_words(words: np.ndarray) -> np.ndarray:
    """The first digest word, little-endian, of messages of one padded block each; ``words`` has a row for each of the 16 words."""
    n = words.shape[1]
    a, b, c, d = (np.full(n, x, np.uint32) for x in START)
    f, t = np.empty(n, np.uint32), np.empty(n, np.uint32)
    used = words.any(1)
    for i in range(64):
        kind = i // 16
        if kind == 0:
            np.bitwise_xor(c, d, out=f), np.bitwise_and(f, b, out=f), np.bitwise_xor(f, d, out=f)
            word = i
        elif kind == 1:
            np.bitwise_xor(b, c, out=f), np.bitwise_and(f, d, out=f), np.bitwise_xor(f, c, out=f)
            word = (5 * i + 1) % 16
        elif kind == 2:
            np.bitwise_xor(b, c, out=f), np.bitwise_xor(f, d, out=f)
            word = (3 * i + 5) % 16
        else:
            np.invert(d, out=f), np.bitwise_or(f, b, out=f), np.bitwise_xor(f, c, out=f)
            word = (7 * i) % 16
        np.add(f, a, out=f), np.add(f, SINES[i], out=f)
        if used[word]:
            np.add(f, words[word], out=f)
        turn = TURNS[kind][i % 4]
        np.left_shift(f, np.uint32(turn), out=t), np.right_shift(f, np.uint32(32 - turn), out=f), np.bitwise_or(f, t, out=f), np.add(f, b, out=f)
        a, b, c, d, f = d, f, b, c, a
    return a + np.uint32(START[0])


def draws(seed: int, sids: Sequence[int | None], lengths: np.ndarray) -> np.ndarray:
    """``compat.draw`` of places 1, 2, ... of each sequence, one sequence after the other; a null id is left out of the text."""
    heads = [f"{seed}:{sid}:".encode() if sid is not None else f"{seed}:".encode() for sid in sids]
    total = int(lengths.sum())
    out = np.empty(total, np.uint32)
    longest = len(str(int(lengths.max(initial=0))))
    if max(map(len, heads), default=0) + longest > ONE_BLOCK:
        texts = (head + str(i).encode() for head, n in zip(heads, lengths.tolist(), strict=True) for i in range(1, n + 1))
        return np.fromiter((int.from_bytes(hashlib.md5(x).digest()[:4], "big") for x in texts), np.uint32, total)
    sizes = np.array([len(x) for x in heads], np.int64)
    block = np.frombuffer(b"".join(x.ljust(64, b"\0") for x in heads), np.uint8).reshape(-1, 64)
    owner = np.repeat(np.arange(len(heads)), lengths)
    place = np.arange(total) - np.repeat(lengths.cumsum() - lengths, lengths) + 1
    for i in range(0, total, TOGETHER):
        own, at = owner[i : i + TOGETHER], place[i : i + TOGETHER]
        texts, end = block[own], sizes[own]
        digits = np.ones(len(at), np.int64)
        for k in range(1, longest):
            digits += at >= 10**k
        rows = np.arange(len(at))
        for k in range(longest):
            have = digits > k
            texts[rows[have], (end + digits - 1 - k)[have]] = 48 + at[have] // 10**k % 10
        end = end + digits
        texts[rows, end] = 0x80
        words = np.ascontiguousarray(texts.view("<u4").T)
        words[14] = 8 * end
        out[i : i + TOGETHER] = first_words(words).byteswap()
    return out
