"""Toxicity by weak supervision.

Lexicons of words and of word beginnings are mined from a bounded sample of labelled
rows: terms that are much commoner among toxic rows. Round-robin by
strength they form many lexicon voters; pattern voters look at how dense hits are
and how many different ones there are. A voter says toxic, clean or nothing. A
generative label model estimates by expectation-maximisation how often each
voter says what of toxic and of clean documents, with its prior from the labelled
sample, and correlations in every round: voters whose votes agree beyond what the classes
explain share their weight. A linear classifier on the terms is then trained on the
model's posterior labels, and scores every document.

Labels are used for mining and for the prior only, and only of the rows that the
caller allows. The sample holds the MAX_LABELLED rows with the least hashes of
doc_id. Null and empty texts get the score of a document without terms. Repeated
rows score alike. An empty table gives no rows; without labels of both kinds every
score is the prior.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from noisyseq.llm.common import in_pieces, whole_texts, with_text_columns

#: Labelled rows that the model learns from at most.
MAX_LABELLED = 20_000
#: Toxic rows of the sample that a term must stand in, as number and share; least log-odds. The sample's size bounds the terms.
LEAST_ROWS, LEAST_SHARE, LEAST_ODDS = 5, 0.015, 4.4
VOTERS = 8
BEGINNINGS = (4, 5, 6)
FOLD = bytes(b + 32 if 65 <= b <= 90 else b if 97 <= b <= 122 or b >= 128 else 32 for b in range(256))
THRESHOLD = 0.3


def terms_of(text: str) -> Counter[str]:
    """Words, and their beginnings marked with a star, with how often each stands in the text."""
    counts = Counter(text.encode("utf-8", "surrogatepass").translate(FOLD).split())
    out: Counter[str] = Counter()
    for raw, n in counts.items():
        w = raw.decode("utf-8", "surrogatepass")
        out[w] += n
        for k in BEGINNINGS:
            if len(w) > k:
                out[w[:k] + "*"] += n
    return out


def crc_part(doc_id) -> F.Column:
    """crc32 of the id as text, modulo 4; of an empty text for a null id."""
    return F.pmod(F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit("")).cast("binary")), F.lit(4)).cast("int")


def labelled_sample(docs: DataFrame, labels: DataFrame, allowed: F.Column, most: int = MAX_LABELLED) -> DataFrame:
    """text, toxic of at most ``most`` labelled rows that ``allowed`` lets through: those with the least hashes of doc_id."""
    marked = labels.where(allowed & F.col("toxic").isNotNull() & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    chosen = marked.orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)
    return whole_texts(docs).join(F.broadcast(chosen), "doc_id").select("doc_id", "text", "toxic")


def term_table(sample: DataFrame) -> DataFrame:
    """term, rows and toxic rows that it stands in."""
    schema = T.StructType([T.StructField("term", T.StringType()), T.StructField("toxic", T.LongType()), T.StructField("n", T.LongType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: Counter[tuple[str, int]] = Counter()
        for whole in batches:
            for batch in in_pieces(whole, 0):
                for text, toxic in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                    held.update((t, int(toxic > 0)) for t in terms_of(text))
                    held["", int(toxic > 0)] += 1
        rows = list(held.items())
        yield pa.RecordBatch.from_arrays([pa.array([t for (t, _), _ in rows], pa.string()), pa.array([x for (_, x), _ in rows], pa.int64()), pa.array([n for _, n in rows], pa.int64())], names=schema.names)

    spread = sample.select("text", "toxic").mapInArrow(run, schema)
    return spread.groupBy("term").agg(F.sum("n").alias("n"), F.sum(F.expr("n * toxic")).alias("bad"))


def mine_lexicon(sample: DataFrame) -> tuple[dict[str, float], float, float]:
    """Term -> log-odds of toxic, strongest first; toxic and clean rows of the sample."""
    table = term_table(sample).cache()
    total = table.where("term = ''").select("n", "bad").collect()
    rows, bad = (total[0]["n"], total[0]["bad"]) if total else (0, 0)
    good = rows - bad
    if not bad or not good:
        table.unpersist()
        return {}, float(bad), float(good)
    odds = F.log((F.col("bad") + 0.5) / (bad + 1.0)) - F.log((F.col("n") - F.col("bad") + 0.5) / (good + 1.0))
    strong = table.where((F.col("term") != "") & (F.col("bad") >= max(LEAST_ROWS, LEAST_SHARE * bad))).withColumn("odds", odds).where(F.col("odds") > LEAST_ODDS)
    found = strong.orderBy(F.desc(F.col("odds") * F.sqrt("bad")), "term").select("term", "odds").collect()
    table.unpersist()
    return {r["term"]: r["odds"] for r in found}, float(bad), float(good)


@dataclass
class Voters:
    """Lexicon and pattern voters over mined terms; votes are 1 toxic, -1 clean, 0 nothing."""

    odds: dict[str, float]
    lists: list[set[str]] = field(default_factory=list)

    def __post_init__(self) -> None:
        words = [t for t in self.odds if not t.endswith("*")]
        begins = [t for t in self.odds if t.endswith("*")]
        self.lists = [set(x[i::VOTERS]) for x in (words, begins) for i in range(VOTERS)]

    def vote(self, counts: Counter[str]) -> list[int]:
        hits = [t for t in counts if t in self.odds]
        words = [t for t in hits if not t.endswith("*")]
        votes = [int(any(t in own for t in hits)) for own in self.lists]
        total = sum(n for t, n in counts.items() if not t.endswith("*"))
        dense = sum(counts[t] for t in words) / max(total, 1)
        kinds = len(words)
        strong = sum(self.odds[t] for t in hits)
        votes.append(1 if dense >= 0.003 else -1 if dense == 0 else 0)
        votes.append(1 if kinds >= 2 else -1 if kinds == 0 else 0)
        votes.append(1 if strong >= 8 else -1 if strong < 2 else 0)
        votes.append(-1 if not hits else 0)
        return votes


@dataclass
class GenerativeModel:
    """P(vote | class) of each voter, a weight that shares what correlated voters say, and the prior of toxic."""

    prior: float
    toxic: np.ndarray = field(default_factory=lambda: np.zeros((0, 3)))
    clean: np.ndarray = field(default_factory=lambda: np.zeros((0, 3)))
    weight: np.ndarray = field(default_factory=lambda: np.zeros(0))

    def posterior(self, votes: np.ndarray) -> np.ndarray:
        if not votes.size:
            return np.full(len(votes), self.prior)
        spot = votes.astype(int) + 1
        at = np.arange(votes.shape[1])
        logit = np.log(self.prior / (1 - self.prior)) + ((np.log(self.toxic) - np.log(self.clean))[at, spot] * self.weight).sum(1)
        return 1 / (1 + np.exp(-np.clip(logit, -30, 30)))

    def fit(self, votes: np.ndarray, rounds: int = 100) -> GenerativeModel:
        n, m = votes.shape
        self.weight = np.ones(m)
        if not n or not m:
            return self
        kinds = np.stack([votes == v for v in (-1, 0, 1)], 2).astype(float)
        p = np.clip((votes > 0).sum(1) / max(2.0, m / 6), 0.02, 0.98)
        for r in range(rounds):
            for name, mass in (("toxic", p), ("clean", 1 - p)):
                share = np.einsum("i,irk->rk", mass, kinds) + 0.5
                setattr(self, name, share / share.sum(1, keepdims=True))
            if r >= 5:
                self.weight = 0.5 * self.weight + 0.5 * self.shared_weights(votes, p)
            was, p = p, self.posterior(votes)
            if r > 6 and np.abs(p - was).max() < 1e-6:
                break
        return self

    def shared_weights(self, votes: np.ndarray, p: np.ndarray) -> np.ndarray:
        """1 / (1 + sum of correlations with other voters that the classes leave unexplained)."""
        values = np.array([-1.0, 0.0, 1.0])
        rest = votes - (p[:, None] * (self.toxic @ values) + (1 - p[:, None]) * (self.clean @ values))
        spread = rest.std(0) + 1e-9
        tied = np.abs(rest.T @ rest / len(rest) / np.outer(spread, spread))
        np.fill_diagonal(tied, 0)
        return 1 / (1 + np.where(tied > 0.1, tied, 0).sum(1))


def features(counts: Counter[str], spots: dict[str, int]) -> dict[int, float]:
    """Presence of each known term, and three totals of them, by feature number."""
    hits = [t for t in counts if t in spots]
    out = {spots[t]: 1.0 for t in hits}
    n = len(spots)
    words = [t for t in hits if not t.endswith("*")]
    out[n] = 1.0 if words else 0.0
    out[n + 1] = float(np.log1p(len(words)))
    out[n + 2] = float(np.log1p(len(hits) - len(words)))
    return {k: v for k, v in out.items() if v}


def train_linear(rows: list[dict[int, float]], wanted: np.ndarray, width: int, steps: int = 300, ridge: float = 1e-3) -> tuple[np.ndarray, float]:
    """Logistic regression on soft labels by gradient steps with momentum."""
    owner = np.concatenate([np.full(len(r), i) for i, r in enumerate(rows)]).astype(int) if rows else np.zeros(0, int)
    spot = np.array([k for r in rows for k in r], int)
    value = np.array([v for r in rows for v in r.values()], float)
    w, b = np.zeros(width), float(np.log(max(wanted.mean(), 1e-6) / max(1 - wanted.mean(), 1e-6))) if len(wanted) else 0.0
    speed_w, speed_b = np.zeros(width), 0.0
    for _ in range(steps):
        z = b + np.bincount(owner, value * w[spot], len(rows))
        error = 1 / (1 + np.exp(-np.clip(z, -30, 30))) - wanted
        grad = np.bincount(spot, value * error[owner], width) / len(rows) + ridge * w / 10
        speed_w, speed_b = 0.9 * speed_w - 2.0 * grad, 0.9 * speed_b - 0.5 * error.mean()
        w, b = w + speed_w, b + speed_b
    return w, b


@dataclass
class ToxicityModel:
    spots: dict[str, int]
    weights: np.ndarray
    bias: float

    def score(self, text: str) -> float:
        z = self.bias + sum(self.weights[k] * v for k, v in features(terms_of(text), self.spots).items())
        return float(1 / (1 + np.exp(-np.clip(z, -30, 30))))


def fit_toxicity(docs: DataFrame, labels: DataFrame, allowed: F.Column) -> ToxicityModel:
    """Mine, vote, model, train; the sample that reaches the driver has MAX_LABELLED rows of votes and features at most."""
    sample = labelled_sample(docs, labels, allowed).cache()
    odds, bad, good = mine_lexicon(sample)
    prior = float(np.clip((bad + 0.5) / (bad + good + 1.0), 0.001, 0.999))
    voters, spots = Voters(odds), {t: i for i, t in enumerate(odds)}
    if not odds:
        sample.unpersist()
        return ToxicityModel({}, np.zeros(3), float(np.log(prior / (1 - prior))))
    schema = T.StructType([T.StructField("votes", T.ArrayType(T.IntegerType())), T.StructField("spots", T.ArrayType(T.IntegerType())), T.StructField("values", T.ArrayType(T.DoubleType()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in in_pieces(whole, 0):
                counts = [terms_of(t) for t in batch.column(0).to_pylist()]
                rows = [features(c, spots) for c in counts]
                columns = [[voters.vote(c) for c in counts], [list(r) for r in rows], [list(r.values()) for r in rows]]
                kinds = [pa.list_(pa.int32()), pa.list_(pa.int32()), pa.list_(pa.float64())]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=schema.names)

    seen = sample.orderBy("doc_id").select("text").mapInArrow(run, schema).collect()
    sample.unpersist()
    votes = np.array([r["votes"] for r in seen], float)
    wanted = GenerativeModel(prior).fit(votes).posterior(votes)
    weights, bias = train_linear([dict(zip(r["spots"], r["values"], strict=True)) for r in seen], wanted, len(spots) + 3)
    return ToxicityModel(spots, weights, bias)


def score_toxicity(docs: DataFrame, model: ToxicityModel) -> DataFrame:
    """doc_id, score of every row."""
    fields = [("score", T.DoubleType(), pa.float64())]
    return with_text_columns(whole_texts(docs), lambda texts: [[model.score(t) for t in texts]], fields, keep_text=False)


def op7_weak_toxicity(docs: DataFrame, labels: DataFrame) -> DataFrame:
    model = fit_toxicity(docs, labels, crc_part("doc_id") != 2)
    held = (crc_part("doc_id") == 2).alias("held_out")
    return score_toxicity(docs, model).select("doc_id", held, "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
