"""Connected components of an edge table by alternating large and small stars."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F


def _oriented(df: DataFrame) -> DataFrame:
    return df.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()


def _large_star(e: DataFrame) -> DataFrame:
    both = e.union(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
    # already oriented; rows repeated here are merged by the small star
    return both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))


def _small_star(e: DataFrame) -> DataFrame:
    least = e.groupBy("a").agg(F.min("b").alias("m"))
    moved = e.join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return _oriented(moved.union(least.select("a", F.col("m").alias("b"))))


def _settled(e: DataFrame) -> bool:
    """Whether oriented, distinct edges are stars: one smaller node for each larger one, which has no larger ones itself."""
    ends = e.select(F.col("a").alias("v"), F.lit(1).alias("up"), F.lit(0).alias("down")).union(e.select("b", F.lit(0), F.lit(1)))
    nodes = ends.groupBy("v").agg(F.sum("up").alias("up"), F.sum("down").alias("down"))
    return nodes.where("up > 1 OR (up > 0 AND down > 0)").agg(F.count("*")).first()[0] == 0


def shrink(edges: DataFrame, rounds: int = 1):
    """A written edge table (a > b) with the same components as ``edges``, after some rounds of stars."""
    from anonclust.llm.base import write

    held = None
    for _ in range(rounds):
        after_large = write(_large_star(edges if held is None else held.read()), "edges")
        if held is not None:
            held.drop()
        held = write(_small_star(after_large.read()), "edges")
        after_large.drop()
    return held


def labels(edges: DataFrame) -> DataFrame:
    """(node, root): nodes of one label are connected; nodes of ``edges`` (a > b) left out are their own."""
    return edges.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("root"))


def connected_components(edges: DataFrame, max_rounds: int = 60, scratch=None) -> DataFrame:
    """(node, root) for every node of ``edges`` (columns a, b); root is the smallest node reachable.

    Each round replaces the edges by stars around smaller nodes, until only stars are left.
    Every round is written to the shared folder, and the round before it deleted; the last
    one stays, or goes with ``scratch`` if given.
    Joins carry one aggregated row per node on one side, so a hub splits like any skewed join.
    """
    from anonclust.llm.base import write

    held = write(_oriented(edges), "edges")
    for _ in range(max_rounds):
        if _settled(held.read()):
            break
        before, held = held, shrink(held.read())
        before.drop()
    else:
        raise RuntimeError("components did not settle")
    stars = held.read() if scratch is None else scratch.keep(held)
    return stars.select(F.col("a").alias("node"), F.col("b").alias("root")).union(stars.select("b", "b").distinct())
