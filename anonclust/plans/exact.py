"""Gather on any number of distinct points, as frames: no grid cells and no instance in one task.

Coincident rows are one weighted node.  The lower bound is the largest r-th distance of
all rows.  A guess is tested in three steps: a walk by id opens centres; nodes meet the centres
within the guess, never each other; and an exact flow gives every centre its units from groups of
nodes that reach the same centres.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, functions as F

from anonclust.functions.metric import Metric
from anonclust.operators import kernels as K
from anonclust.plans import near, scale
from anonclust.plans.frames import components, cut, running
from anonclust.plans.scale import Clustering

#: groups of nodes whose flow one task works out
GROUPS = 200_000


def nodes_of(points: DataFrame, metric: Metric) -> DataFrame:
    """One row per distinct point: (key, cell, num, cat, wt, open_cost, pid), the smallest id standing for it."""
    return cut(scale.snap(points, metric, 0.0).withColumn("pid", F.col("cell")))


def lower_bound(nodes: DataFrame, metric: Metric, r: int) -> float:
    """Largest distance of a node to its r-th nearest record: no guess under it passes."""
    if (nodes.agg(F.sum("wt")).first()[0] or 0) < r:
        raise K.Infeasible("fewer records than r")
    return near.largest_rth(nodes, metric, r)


def dense_everywhere(points: DataFrame, metric: Metric, T: float, r: int) -> bool:
    """Whether every point has r records within T, itself included.

    Points of cells of that diameter with r records have them; for the others balls grow up to T.
    """
    nodes = nodes_of(points, metric)
    lacking = cut(near.thin(nodes, metric, T, r)) if metric.dims else nodes
    rho = min(T, near.first_reach(nodes, metric, r)) if metric.dims else T
    while not lacking.isEmpty():
        found = near.pairs(nodes, metric, rho, lacking).groupBy(F.col("a").alias("pid")).agg(F.sum("wt_b").alias("ball")).where(F.col("ball") >= r)
        lacking = cut(lacking.join(found.select("pid"), "pid", "left_anti"))
        if rho >= T:
            break
        rho = min(T, 2 * rho)
    return lacking.isEmpty()


def _flow(groups: DataFrame, r: int) -> DataFrame | None:
    """(g, center, units): r units for every centre of (g, centers, wt) groups, or None if that can't be.

    Few groups are one task's.  Of more, centres that have r units alone are settled first, and the
    rest is dealt by component; a settled centre leaves nothing that another one lacks, so both ways are exact.
    """

    def one(frame):
        names = np.unique(np.concatenate(frame["centers"].to_list()))
        got = K.supply([np.searchsorted(names, c).tolist() for c in frame["centers"]], len(names), [int(x) for x in frame["wt"]], r)
        rows = [(None, None, 0)] if got is None else [(int(frame["g"].iloc[s]), int(names[c]), u) for s, c, u in got]
        return pd.DataFrame(rows, columns=["g", "center", "units"])

    live, taken, placed = groups, None, groups.withColumn("root", F.lit(0).cast("bigint"))
    if groups.count() > GROUPS:
        while True:
            alone = live.where(F.size("centers") == 1).select("g", F.col("centers")[0].alias("center"), F.col("wt").alias("units"))
            settled = cut(alone.groupBy("center").agg(F.sum("units").alias("own")).where(F.col("own") >= r).select("center"))
            if settled.isEmpty():
                break
            mine = cut(alone.join(settled, "center").select("g", "center", "units"))
            taken = mine if taken is None else cut(taken.union(mine))
            kept = live.select("g", "wt", F.explode("centers").alias("center")).join(settled, "center", "left_anti")
            live = cut(kept.groupBy("g", "wt").agg(F.sort_array(F.collect_list("center")).alias("centers")))
        if live.isEmpty():
            return taken
        root = components(live.select(F.col("centers")[0].alias("a"), F.explode("centers").alias("b")))
        placed = live.withColumn("node", F.col("centers")[0]).join(root, "node").select("root", "g", "centers", "wt")
    out = cut(placed.groupBy("root").applyInPandas(one, "g bigint, center bigint, units bigint"))
    if not out.where("center IS NULL").isEmpty():
        return None
    return out if taken is None else out.union(taken)


def attempt(nodes: DataFrame, metric: Metric, T: float, r: int, k: int | None = None) -> DataFrame | None:
    """(cell, center_cell, units, how) of a guess, or None if it fails; with k, more than k centres fail too.

    Only distances to centres are worked out, and the test runs on groups of nodes that reach the same centres.
    """
    centres = near.walk_points(nodes, metric, T)
    n = centres.count()
    if k is not None and n > k:
        return None
    reach = near.pairs(nodes, metric, T, centres)
    sets = cut(reach.groupBy(F.col("b").alias("cell")).agg(F.first("wt_b").alias("wt"), F.sort_array(F.collect_list("a")).alias("centers"), F.min(F.struct("dist", F.col("a").alias("center")))["center"].alias("closest")))
    groups = cut(sets.groupBy("centers").agg(F.sum("wt").alias("wt"), F.min("cell").alias("g")))
    units = _flow(groups, r)
    if units is None or units.select("center").distinct().count() < n:
        return None
    # a node that one centre reaches is that one's; of other groups, the nodes follow each other by id, and each unit of the group is one place in that row
    alone = sets.where(F.size("centers") == 1).select("cell", F.col("closest").alias("center_cell"), F.col("wt").alias("units"), F.lit("flow").alias("how"))
    several = groups.where(F.size("centers") > 1)
    offers = F.aggregate("to", F.array().cast("array<struct<center:bigint,a:bigint,b:bigint>>"), lambda a, x: F.concat(a, F.array(F.struct(x["center"].alias("center"), F.coalesce(F.get(a, F.size(a) - 1)["b"], F.lit(0)).alias("a"), (F.coalesce(F.get(a, F.size(a) - 1)["b"], F.lit(0)) + x["units"]).alias("b")))))
    ends = units.join(several.select("g"), "g", "left_semi").groupBy("g").agg(F.sort_array(F.collect_list(F.struct("center", "units"))).alias("to")).select("g", offers.alias("offers"))
    shared = sets.where(F.size("centers") > 1)
    member = running(shared.join(several.select("centers", "g").join(ends, "g"), "centers").select("cell", "wt", "g", "offers"), "g", "cell", "wt", "upto")
    each = member.select("cell", "wt", "upto", F.explode("offers").alias("o"))
    size = F.least("upto", "o.b") - F.greatest(F.col("upto") - F.col("wt"), F.col("o.a"))
    dealt = cut(each.select("cell", F.col("o.center").alias("center"), size.alias("units")).where("units > 0"))
    spent = dealt.groupBy("cell").agg(F.sum("units").alias("spent"))
    rest = shared.join(spent, "cell", "left").select("cell", F.col("closest").alias("center"), (F.col("wt") - F.coalesce("spent", F.lit(0))).alias("units")).where("units > 0")
    both = dealt.withColumn("how", F.lit("flow")).unionByName(rest.withColumn("how", F.lit("rest")))
    shares = both.groupBy("cell", "center").agg(F.sum("units").alias("units"), F.min("how").alias("how")).select("cell", F.col("center").alias("center_cell"), "units", "how")
    return cut(alone.unionByName(shares))


def gather(points: DataFrame, metric: Metric, r: int, step: float = 0.1) -> Clustering:
    """Gather with factor 2 (1 + step): guesses are rungs ``T_lo (1 + step)^j``, the last at most 4 T_lo.

    A failing rung is under the smallest possible diameter of the widest cluster, so the rung that
    passes is at most (1 + step) times it; ``T_failed`` is the largest rung that failed.
    """
    nodes = nodes_of(points, metric)
    lo = lower_bound(nodes, metric, r)
    rungs = [lo]
    while rungs[-1] < 4 * lo:
        rungs.append(min(4 * lo, rungs[-1] * (1 + step)))
    at, end, best, tried = 0, len(rungs) - 1, None, 0
    while at <= end:
        mid = at if tried == 0 else (at + end) // 2
        got = attempt(nodes, metric, rungs[mid], r)
        tried += 1
        if got is None:
            at = mid + 1
        else:
            best, end = (mid, got), mid - 1
    if best is None:
        raise K.Infeasible("no guess passes")
    rung, given = best
    bounds = {"T": rungs[rung], "T_lo": lo, "T_failed": rungs[rung - 1] if rung else None, "tried": tried, "factor": 2 * (1 + step) if rung else 2, "delta": 0.0, "cells": nodes.count(), "snap_error": 0.0}
    return Clustering(points, metric, cut(scale.spread(points, metric, 0.0, nodes, given)), {"r": r, "step": step}, bounds)


def gather_disjoint(points: DataFrame, metric: Metric, r: int) -> Clustering:
    """Flow-free gather, factor 4: centres more than 2 T_lo apart keep the balls of T_lo around them, which don't meet."""
    nodes = nodes_of(points, metric)
    lo = lower_bound(nodes, metric, r)
    closest = near.pairs(nodes, metric, 2 * lo, near.walk_points(nodes, metric, 2 * lo)).groupBy("b").agg(F.min(F.struct("dist", "a")).alias("x"), F.first("wt_b").alias("units"))
    given = cut(closest.select(F.col("b").alias("cell"), F.col("x.a").alias("center_cell"), "units", F.lit("ball").alias("how")))
    bounds = {"T_lo": lo, "factor": 4, "delta": 0.0, "cells": nodes.count(), "snap_error": 0.0}
    return Clustering(points, metric, cut(scale.spread(points, metric, 0.0, nodes, given)), {"r": r}, bounds)
