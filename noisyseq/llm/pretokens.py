"""A bounded memo of the ids of pre-tokens.

BPE never merges across pre-tokens, so a text's ids are its pre-tokens' ids one after
the other. For texts of letters, digits, signs and blanks on whose kinds all Unicode
versions agree, Python's regular expressions find the same pre-tokens as the library;
each different one then meets the library once. Other texts are left to the caller.
"""

from __future__ import annotations

import re
from collections.abc import Callable

LETTERS = "A-Za-zÀ-ÖØ-öø-ÿŒœŸ"
SIGNS = "¡«»¿·‐-‧"
UNSURE = re.compile(rf"[^\t-\r\x20-\x7E{LETTERS}{SIGNS}]")
BLANK, NUMBER = r"\t-\r\x20", "0-9"
CONTRACTIONS = "'s|'t|'re|'ve|'m|'ll|'d"
#: What the two tokenizers split texts into, over these kinds of characters.
BYTE_LEVEL = re.compile(rf"{CONTRACTIONS}| ?[{LETTERS}]+| ?[{NUMBER}]+| ?[^{BLANK}{LETTERS}{NUMBER}]+|[{BLANK}]+(?![^{BLANK}])|[{BLANK}]+")
WORD_LEVEL = re.compile(rf"{CONTRACTIONS}|[{LETTERS}]+|[{NUMBER}]|[^{BLANK}{LETTERS}{NUMBER}]+")
#: Pre-tokens that a worker's memo keeps at most, besides those of two batches.
MEMO_SIZE = 700_000


class Recent(dict):
    """Ids of the pre-tokens met of late. Those of the generation before come back when they are met again; others give None and are noted."""

    __slots__ = ("missed", "older")

    def __init__(self, older: dict[str, bytes]):
        self.older: dict[str, bytes] = older
        self.missed: list[str] = []

    def __missing__(self, word: str) -> bytes | None:
        ids = self.older.get(word)
        if ids is None:
            self.missed.append(word)
        else:
            self[word] = ids
        return ids


class PretokenMemo:
    """``learn`` gives the ids, as bytes, of a list of pre-tokens.

    The memo has two generations of half its size: a full one becomes the older one, so
    frequent pre-tokens stay and rare ones go.
    """

    def __init__(self, pattern: re.Pattern[str], learn: Callable[[list[str]], list[bytes]], special: list[str], lower: bool = False, size: int = MEMO_SIZE):
        self.pattern, self.learn, self.special, self.lower, self.size = pattern, learn, special, lower, size
        self.memo = Recent({})

    def encode(self, texts: list[str]) -> list[bytes | None]:
        """Ids of each text; None where the memo can't be sure."""
        if 2 * len(self.memo) > self.size:
            self.memo.older = {}
            self.memo = Recent(self.memo)
        memo, find, out, waiting = self.memo, self.pattern.findall, [], []
        for text in texts:
            if UNSURE.search(text) or any(s in text for s in self.special):
                out.append(None)
                continue
            before = len(memo.missed)
            ids = list(map(memo.__getitem__, find(text.lower() if self.lower else text)))
            if len(memo.missed) > before:
                waiting.append((len(out), ids, before, len(memo.missed)))
                out.append(None)
            else:
                out.append(b"".join(ids))
        if waiting:
            missed, memo.missed = memo.missed, []
            new = list(set(missed))
            memo.update(zip(new, self.learn(new), strict=True))
            for row, ids, start, end in waiting:
                at = -1
                for word in missed[start:end]:
                    at = ids.index(None, at + 1)
                    ids[at] = memo[word]
                out[row] = b"".join(ids)
        return out
