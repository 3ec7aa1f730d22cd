"""64-bit hashes of words and word n-grams, vectorised over a text's bytes."""

from __future__ import annotations

import numpy as np

_ROOT = np.random.default_rng(20240607)
#: A random value for each byte, an odd multiplier for each place, and its inverse.
BYTE_VALUES = _ROOT.integers(0, 1 << 64, 256, dtype=np.uint64)
STEP = 0x9E3779B97F4A7C15
UNSTEP = pow(STEP, -1, 1 << 64)
IS_BLANK = np.zeros(256, bool)
IS_BLANK[[0x20, *range(0x09, 0x0E)]] = True
#: A-Z to a-z.
LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
SEED = np.uint64(0x243F6A8885A308D3)


class Powers:
    """1, b, b*b, ... modulo 2 ** 64, grown as longer texts come."""

    def __init__(self, base: int):
        self.base, self.values = base, np.ones(1, np.uint64)

    def upto(self, n: int) -> np.ndarray:
        while len(self.values) < n:
            factor = np.uint64(pow(self.base, len(self.values), 1 << 64))
            self.values = np.concatenate([self.values, self.values * factor])
        return self.values[:n]


UP, DOWN = Powers(STEP), Powers(UNSTEP)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection on 64 bits in which every bit depends on all."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def word_hashes(raw: bytes) -> np.ndarray:
    """A hash for each blank-separated word, in order."""
    if not raw:
        return np.zeros(0, np.uint64)
    b = np.frombuffer(raw, np.uint8)
    blank = IS_BLANK[b]
    edges = np.flatnonzero(np.diff(np.concatenate([[True], blank, [True]]).view(np.int8)))
    starts, ends = edges[::2], edges[1::2]
    if not len(starts):
        return np.zeros(0, np.uint64)
    n = len(b)
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum(BYTE_VALUES[b] * UP.upto(n), out=sums[1:])
    return mix((sums[ends] - sums[starts]) * DOWN.upto(n)[starts] + (ends - starts).astype(np.uint64))


def grams(words: np.ndarray, k: int) -> np.ndarray:
    """A hash for each run of ``k`` consecutive words; none if there are fewer."""
    n = len(words) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    h = mix(words[:n] + SEED)
    for i in range(1, k):
        h = mix(h * np.uint64(3) + words[i : i + n])
    return h


def sliding_min(values: np.ndarray, width: int) -> np.ndarray:
    """The least value of each ``width`` consecutive ones."""
    done, out = 1, values
    while done < width:
        step = min(done, width - done)
        out = np.minimum(out[:-step], out[step:]) if len(out) > step else out[:0]
        done += step
    return out
