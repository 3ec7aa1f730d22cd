"""Connected components of a distributed edge list."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from noisyseq.llm.common import dropped, stored


def both_ways(edges: DataFrame) -> DataFrame:
    return edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))


def connected_components(edges: DataFrame, rounds: int = 40) -> DataFrame:
    """node, component of every node of ``edges`` (a, b): the least node reachable.

    Large-star and small-star steps alternate until the edges are stars around
    their least nodes; that takes about the logarithm of a component's
    diameter. Least neighbours come from pre-aggregated minima and joins, so a
    node with many edges is never gathered in a task, and each round is a table in the
    shared folder.
    """
    now = stored(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    for _ in range(rounds):
        # large star: larger neighbours of a node go to the least of its neighbourhood
        sides = both_ways(now)
        least = sides.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = sides.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        large = large.where("a <> b").distinct()
        # small star: a node and its smaller neighbours go to the least of them
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        new = stored(small.unionByName(low.select("a", F.col("m").alias("b"))).distinct(), "edges")
        # both are sets, so equal numbers and no row of its own make them equal
        same = new.count() == now.count() and new.join(now, ["a", "b"], "left_anti").isEmpty()
        dropped(now)
        now = new
        if same:
            break
    else:
        raise RuntimeError("components have not settled")
    roots = now.select(F.col("b").alias("node")).distinct()
    return now.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(roots.select("node", F.col("node").alias("component")))
