"""Quality filtering by weak supervision.

Each rule looks at a document's statistics and votes good (+1), bad (-1) or
abstains (0). Expectation-maximisation over the counts of all vote patterns, at
most 3 ** rules of them whatever the table's size, estimates how accurate each
rule is and how common good documents are. The posterior probability of "good"
then decides, in place of "every rule must pass".

Null and empty texts have zero words and fail. Repeated rows are judged alike,
each counted. An empty table gives no rows.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from noisyseq.llm.common import fresh, stored, with_text_columns

MIN_WORDS = 50
STATS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_distinct", "n_upper", "n_letters", "n_marks")
SYMBOLS = re.compile(r"[#*$%&|<>]")
UPPER = re.compile(r"[A-Z]")
LOWER = re.compile(r"[a-z]")
BLANK = bytes([0x20, *range(0x09, 0x0E)])


def text_stats(text: str) -> tuple[int, ...]:
    """The numbers that STATS names, over the whole text."""
    raw = text.encode("utf-8", "surrogatepass")
    words = raw.split()  # bytes split at exactly the six ASCII blanks
    n = len(words)
    chars = len(text) - sum(raw.count(bytes([b])) for b in BLANK)
    codes: dict[bytes, int] = {}
    ids = np.fromiter((codes.setdefault(w, len(codes)) for w in words), np.int64, n)
    repeated = 0
    if n >= 4:
        v = len(codes) + 1
        grams = (ids[:-2] * v + ids[1:-1]) * v + ids[2:] if v < 2_000_000 else np.unique(np.stack([ids[:-2], ids[1:-1], ids[2:]], 1), axis=0, return_inverse=True)[1].ravel()
        _, spot, count = np.unique(grams, return_inverse=True, return_counts=True)
        twice = count[spot] > 1
        covered = np.zeros(n, bool)
        for shift in range(3):
            covered[shift : n - 2 + shift] |= twice
        repeated = int(covered.sum())
    seen: set[bytes] = set()
    dup = 0
    for line in raw.split(b"\n"):
        if line in seen:
            dup += 1
        elif line.strip(BLANK):
            seen.add(line)
    upper, lower = len(UPPER.findall(text)), len(LOWER.findall(text))
    return n, chars, len(SYMBOLS.findall(text)), dup, repeated, len(codes), upper, upper + lower, raw.count(b"!")


def with_stats(docs: DataFrame, name: str = "stats") -> DataFrame:
    """``docs`` with a struct of STATS."""
    kind = T.StructType([T.StructField(s, T.LongType()) for s in STATS])
    arrow = pa.struct([(s, pa.int64()) for s in STATS])

    def compute(texts: list[str]) -> list:
        columns = list(zip(*map(text_stats, texts), strict=True)) or [()] * len(STATS)
        return [pa.StructArray.from_arrays([pa.array(c, pa.int64()) for c in columns], names=list(STATS))]

    return with_text_columns(docs, compute, [(name, kind, arrow)])


def three_way(value: Column, good: Column, bad: Column) -> Column:
    return F.when(bad, -1).when(good, 1).otherwise(0)


def rules(s: Column) -> dict[str, Column]:
    """Name -> vote. Thresholds follow common web-text heuristics; the gap between good and bad abstains."""
    n = F.greatest(s["n_words"], F.lit(1)).cast("double")
    chars, letters = F.greatest(s["word_chars"], F.lit(1)), F.greatest(s["n_letters"], F.lit(1))
    length, symbols = s["word_chars"] / n, s["n_symbols"] / n
    repeats, kinds = s["n_repeat_words"] / n, s["n_distinct"] / n
    shouting, marks = s["n_upper"] / letters, s["n_marks"] / n
    noise = (s["n_symbols"] + s["n_marks"]) / chars
    return {
        "long_enough": three_way(n, n >= 60, n < MIN_WORDS),
        "word_length": three_way(length, (length >= 3) & (length <= 11), (length < 2) | (length > 20)),
        "few_symbols": three_way(symbols, symbols <= 0.05, symbols > 0.15),
        "few_repeats": three_way(repeats, repeats <= 0.3, repeats > 0.5),
        "many_kinds": three_way(kinds, (kinds >= 0.25) | (s["n_words"] > 2000), (kinds < 0.1) & (s["n_words"] <= 2000)),
        "no_shouting": three_way(shouting, shouting <= 0.15, shouting > 0.4),
        "few_marks": three_way(marks, marks <= 0.05, marks > 0.2),
        "clean_signs": three_way(noise, noise <= 0.01, noise > 0.04),
    }


@dataclass
class LabelModel:
    """Prior of "good" and, for each rule, how often it votes bad, abstains or votes good on good and on bad documents.

    Abstentions count as votes of their own kind: a rule that rarely says "bad" of
    good documents makes its "bad" weigh much, while its "good", which most
    bad documents get too, weighs little.
    """

    prior: float = 0.85
    good: np.ndarray = field(default_factory=lambda: np.zeros((0, 3)))
    bad: np.ndarray = field(default_factory=lambda: np.zeros((0, 3)))

    def weights(self) -> np.ndarray:
        """Log-odds for "good" of each rule's votes -1, 0, 1."""
        return np.log(self.good) - np.log(self.bad)

    def posterior(self, votes: np.ndarray) -> np.ndarray:
        w, spot = self.weights(), votes.astype(int) + 1
        logit = np.log(self.prior / (1 - self.prior)) + w[np.arange(votes.shape[1]), spot].sum(1)
        return 1 / (1 + np.exp(-np.clip(logit, -60, 60)))

    def fit(self, votes: np.ndarray, counts: np.ndarray, rounds: int = 200) -> LabelModel:
        """EM over distinct vote rows with their counts.

        It starts from "any bad vote makes a document suspect". A rule may say
        "bad" of at most a tenth of good documents and "good" of good ones at least
        as often as of bad ones, which fixes what the two classes mean.
        """
        rules_n = votes.shape[1]
        self.good, self.bad = np.tile([0.02, 0.18, 0.8], (rules_n, 1)), np.tile([0.3, 0.2, 0.5], (rules_n, 1))
        if not len(votes):
            return self
        kinds = np.stack([votes == v for v in (-1, 0, 1)], 2).astype(float)
        p = np.where((votes < 0).any(1), 0.1, 0.95)
        for _ in range(rounds):
            for name, mass in (("good", counts * p), ("bad", counts * (1 - p))):
                share = np.einsum("i,irk->rk", mass, kinds) + np.array([0.5, 0.5, 0.5])
                setattr(self, name, share / share.sum(1, keepdims=True))
            low = np.clip(self.good[:, 0], 1e-4, 0.1)
            self.good = np.stack([low, *((self.good[:, k] / self.good[:, 1:].sum(1) * (1 - low)) for k in (1, 2))], 1)
            self.bad[:, 0] = np.maximum(self.bad[:, 0], low)
            self.bad[:, 2] = np.minimum(self.bad[:, 2], self.good[:, 2])
            self.bad /= self.bad.sum(1, keepdims=True)
            self.prior = float(np.clip((counts * p).sum() / counts.sum(), 0.3, 0.98))
            was, p = p, self.posterior(votes)
            if np.abs(p - was).max() < 1e-7:
                break
        return self


def fit_rules(judged: DataFrame, votes: str = "votes") -> tuple[LabelModel, np.ndarray]:
    """The label model of all rows, and the vote patterns it has seen; 3 ** rules patterns at most reach the driver."""
    rows = judged.groupBy(votes).agg(F.count("*").alias("n")).orderBy(votes).collect()
    width = len(rows[0][0]) if rows else 0
    patterns = np.array([r[0] for r in rows], float).reshape(len(rows), width)
    return LabelModel().fit(patterns, np.array([r[1] for r in rows], float)), patterns


def posterior_column(votes: Column, model: LabelModel) -> Column:
    """The model's posterior as an expression: a sum of at most one literal for each rule."""
    if not len(model.good):
        return F.lit(None).cast("double")
    logit = F.lit(float(np.log(model.prior / (1 - model.prior))))
    for i, w in enumerate(model.weights()):
        logit = logit + F.when(votes[i] < 0, float(w[0])).when(votes[i] > 0, float(w[2])).otherwise(float(w[1]))
    return F.lit(1.0) / (F.lit(1.0) + F.exp(-logit))


def base_failed(s: Column) -> Column:
    return (s["n_words"] < MIN_WORDS) | (100 * s["n_repeat_words"] > 50 * s["n_words"])


def judge(docs: DataFrame) -> DataFrame:
    """doc_id, stats, votes, posterior, base_failed, kept for every row."""
    stats = with_stats(docs.select("doc_id", "text")).select("doc_id", "stats")
    narrow = stored(stats.withColumn("votes", F.array(*rules(F.col("stats")).values())), "quality")
    model, _ = fit_rules(narrow)
    posterior, failed = posterior_column(F.col("votes"), model), base_failed(F.col("stats"))
    return narrow.select("doc_id", "stats", "votes", posterior.alias("posterior"), failed.alias("base_failed"), (~failed & (posterior >= 0.5)).alias("kept"))


def keep_good(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` that pass, with their own columns; texts are read once and never shuffled."""
    name = fresh(docs, "stats")
    judged = stored(with_stats(docs, name), "judged")
    votes = F.array(*rules(F.col(name)).values())
    model, _ = fit_rules(judged.select(votes.alias("votes")))
    return judged.where(~base_failed(F.col(name)) & (posterior_column(votes, model) >= 0.5)).select(*docs.columns)


def op9_quality_rules(docs: DataFrame) -> DataFrame:
    s = F.col("stats")
    return judge(docs).select("doc_id", *(s[x].alias(x) for x in STATS[:5]), "base_failed", "kept", "posterior")
