"""Uniform samples of exact size, and other kinds."""

from __future__ import annotations

import random
from collections.abc import Iterable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def order_key(seed: int, sid: str = "sid") -> Column:
    """A seeded hash of the id that other SQL engines can compute too."""
    return F.md5(F.concat(F.lit(f"{seed}:"), F.col(sid).cast("string")))


def bottom_n(db: DataFrame, n: int, seed: int = 42, total: int | None = None) -> DataFrame:
    """The n sequences with the least hashes: every n of them are equally likely over seeds.

    Only hashes and ids are ranked; the n-th pair is the cut, and sequences are filtered
    by it, never sorted. A sample as large as the database is the database.
    """
    total = db.count() if total is None else total
    if n >= total:
        return db
    if n <= 0:
        return db.limit(0)
    keyed = F.struct(order_key(seed).alias("key"), F.col("sid").alias("sid"))
    cut = db.select(keyed.alias("x")).orderBy("x").limit(n).agg(F.max("x").alias("x")).first().x
    return db.where((order_key(seed) < cut.key) | ((order_key(seed) == cut.key) & (F.col("sid") <= cut.sid)))


def sequential(ids: Iterable, n: int, total: int, seed: int = 42) -> list:
    """In order, each id with probability (still needed) / (still to come): exactly n of ``total``. The reference for small data."""
    own, picked = random.Random(seed), []
    for seen, i in enumerate(ids):
        if own.random() * (total - seen) < n - len(picked):
            picked.append(i)
    return picked


def bernoulli(db: DataFrame, share: float, seed: int = 42) -> DataFrame:
    return db.sample(share, seed)


def stratified(db: DataFrame, column: str, shares: dict, seed: int = 42) -> DataFrame:
    return db.sampleBy(column, shares, seed)
