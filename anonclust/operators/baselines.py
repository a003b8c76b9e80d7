"""Facility-location and capacitated baselines: kernels for bounded instances, and their Spark front.

They lack the guarantees of the gather and cellular solvers and serve as comparators.
"""

from __future__ import annotations

import functools
import heapq

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, functions as F

from anonclust.functions.metric import Metric
from anonclust.operators import kernels as K, solvers
from anonclust.plans import near, scale
from anonclust.plans.frames import cut
from anonclust.plans.scale import Clustering

#: cost factor of the greedy stars by dual fitting
GREEDY = 1.861


def greedy_stars(dist: np.ndarray, open_cost: np.ndarray, eps="0") -> tuple[np.ndarray, float]:
    """Facility location: (owner, lower bound of the optimum).

    The star of least cost a record joins next; an open facility costs nothing
    more.  With eps the last records that would join are left out (owner -1), and
    then there is no bound.
    """
    n = len(dist)
    setup, owner, price = open_cost.astype(float).copy(), np.full(n, -1), np.zeros(n)
    free, goal = np.ones(n, bool), K.need(n, eps)
    near = np.argsort(dist, axis=1, kind="stable")
    while (done := n - int(free.sum())) < goal:
        waiting = near[free[near]].reshape(n, -1)
        cost = (setup[:, None] + np.cumsum(np.take_along_axis(dist, waiting, 1), axis=1)) / np.arange(1, waiting.shape[1] + 1)
        cost = cost[:, : goal - done]
        at, size = divmod(int(np.argmin(cost)), cost.shape[1])
        members = waiting[at, : size + 1]
        owner[members], price[members], free[members], setup[at] = at, cost[at, size], False, 0.0
    return owner, float(price.sum()) / GREEDY if goal == n else 0.0


class Stars:
    """greedy_stars on the pairs within a radius, which is widened: state of a run that pairs only ever add to.

    A star costs no more per record than its farthest new record is away, so stars of at most the
    radius known are those that all pairs would give.  ``step`` makes all of them, cheapest
    first, ties by facility and then by size; what is left waits for a wider radius.
    """

    def __init__(self, open_cost: np.ndarray, eps="0"):
        n = len(open_cost)
        self.setup, self.owner, self.price = open_cost.astype(float).copy(), np.full(n, -1), np.zeros(n)
        self.free, self.left = np.ones(n, bool), K.need(n, eps)

    def _best(self, at: int):
        """(cost a record, size, records by distance) of the cheapest star of a facility on its known free records."""
        lo, hi = self.first[at], self.first[at + 1]
        open_ = self.free[self.to[lo:hi]]
        members, way = self.to[lo:hi][open_][: self.left], self.way[lo:hi][open_][: self.left]
        if not len(members):
            return np.inf, 0, members
        cost = (self.setup[at] + np.cumsum(way)) / np.arange(1, len(way) + 1)
        k = int(np.argmin(cost))
        return float(cost[k]), k + 1, members

    def step(self, facility: np.ndarray, record: np.ndarray, dist: np.ndarray, radius: float) -> None:
        """All stars of at most ``radius`` a record; the pairs are all those of a free record within it."""
        order = np.lexsort((record, dist, facility))
        self.to, self.way = record[order], dist[order]
        self.first = np.searchsorted(facility[order], np.arange(len(self.setup) + 1))
        heap = [(self._best(int(at))[0], int(at)) for at in np.unique(facility)]
        heapq.heapify(heap)
        while heap and self.left:
            _, at = heapq.heappop(heap)
            cost, size, members = self._best(at)
            if cost > radius + K.EPS:
                continue
            # records only go, so a cost found before is never too high
            if heap and (cost, at) > heap[0]:
                heapq.heappush(heap, (cost, at))
                continue
            members = members[:size]
            self.owner[members], self.price[members], self.free[members], self.setup[at] = at, cost, False, 0.0
            self.left -= size
            heapq.heappush(heap, (self._best(at)[0], at))


def least_half(dist: np.ndarray, open_cost: np.ndarray, r: int) -> tuple[np.ndarray, float]:
    """Facility location where every open facility serves at least ceil(r / 2).

    Setup costs grow by twice the way to the r nearest records; facilities that
    still serve too few are closed, the emptiest first.  The lower bound is that
    of the instance without a least size.
    """
    if len(dist) < r:
        raise K.Infeasible("fewer records than r")
    toll = np.sort(dist, axis=1)[:, :r].sum(axis=1)
    owner, _ = greedy_stars(dist, open_cost + 2 * toll)
    while True:
        opened, held = np.unique(owner, return_counts=True)
        if held.min() >= -(-r // 2) or len(opened) == 1:
            return owner, greedy_stars(dist, open_cost)[1]
        gone = opened[np.argmin(held)]
        rest = opened[opened != gone]
        lost = np.flatnonzero(owner == gone)
        owner[lost] = rest[np.argmin(dist[np.ix_(lost, rest)], axis=1)]


def _deal(near: np.ndarray, wt: np.ndarray, order: np.ndarray, most: int) -> np.ndarray | None:
    """units[record, centre] with every record placed and no centre over ``most``; None where that is impossible."""
    n, k = near.shape
    units, load = np.zeros((n, k), np.int64), np.zeros(k, np.int64)
    for p in range(n):
        left = int(wt[p])
        for c in order[p]:
            took = min(left, most - load[c]) if near[p, c] else 0
            units[p, c] += took
            load[c] += took
            left -= took
        while left:
            # shortest chain of moves from a centre near p to one with room
            came, queue = {int(c): None for c in np.flatnonzero(near[p])}, [int(c) for c in np.flatnonzero(near[p])]
            for c in queue:
                if load[c] < most:
                    break
                for d in np.flatnonzero(near[units[:, c] > 0].any(axis=0)):
                    if int(d) not in came:
                        came[int(d)] = c
                        queue.append(int(d))
            else:
                return None
            chain = [c]
            while came[chain[-1]] is not None:
                chain.append(came[chain[-1]])
            moved = [int(np.argmax(np.where(near[:, to], units[:, at], 0))) for to, at in zip(chain, chain[1:])]
            step = min([left, most - load[c], *[int(units[q, at]) for q, at in zip(moved, chain[1:])]])
            for q, to, at in zip(moved, chain, chain[1:]):
                units[q, at] -= step
                units[q, to] += step
            load[c] += step
            units[p, chain[-1]] += step
            left -= step
    return units


def capacitated(dist: np.ndarray, wt: np.ndarray, k: int, most: int):
    """k farthest-first centres, none with more than ``most`` records: (radius, rows).

    The radius is the least one for these centres (flow at each guess); the choice
    of centres has no proven factor.
    """
    if int(wt.sum()) > k * most:
        raise K.Infeasible("capacities are too small")
    _, owner = K.farthest_first(dist, k)
    centres = np.unique(owner)
    if int(wt.sum()) > len(centres) * most:
        raise K.Infeasible("too few different places")
    way = dist[:, centres]
    order, guesses = np.argsort(way, axis=1, kind="stable"), np.unique(way)
    lo, hi, best = 0, len(guesses) - 1, None
    while lo <= hi:
        mid = (lo + hi) // 2
        got = _deal(way <= guesses[mid], wt, order, most)
        if got is None:
            lo = mid + 1
        else:
            best, hi = (float(guesses[mid]), got), mid - 1
    radius, units = best
    return radius, [(int(p), int(centres[c]), int(units[p, c]), "dealt") for p, c in zip(*np.nonzero(units))]


def capacitated_k_centre(points: DataFrame, metric: Metric, k: int, most: int, delta: float | None = None) -> Clustering:
    """At most k clusters of at most ``most`` records."""

    def kernel(dist, wt, _):
        radius, rows = capacitated(dist, wt, k, most)
        return rows, {"radius": radius}

    return scale.solve(points, metric, kernel, {"k": k, "most": most}, delta)


def facility_location(points: DataFrame, metric: Metric, eps: str = "0") -> Clustering:
    """Facility location of the whole table, service by own distance; at most an eps share is left out.

    Every record is a facility and a record of one instance, so ``dual`` bounds the whole.  Only
    pairs of facilities with records that are still free meet, within a radius that doubles until
    nothing is left: most stars are small.  One task holds those pairs and the state of the run.
    """
    held = cut(points.select("pid", "num", "cat", F.lit(1).cast("bigint").alias("wt"), "open_cost"))
    n = held.count()
    schema = "pid bigint, open_cost double, setup double, center_pid bigint, price double, free boolean, known bigint"
    state = held.select("pid", "open_cost", F.col("open_cost").alias("setup"), F.col("pid").alias("center_pid"), F.lit(0.0).alias("price"), F.lit(True).alias("free"), F.lit(0).cast("bigint").alias("known"))
    goal, radius, rest = K.need(n, eps), near.first_reach(held, metric, 1) if n else 0.0, n

    def one(frame, met, radius):
        frame = frame.sort_values("pid", kind="stable").reset_index(drop=True)
        ids = frame["pid"].to_numpy()
        run = Stars(frame["open_cost"].to_numpy(float), eps)
        run.setup, run.free, run.price = frame["setup"].to_numpy(float).copy(), frame["free"].to_numpy(bool).copy(), frame["price"].to_numpy(float).copy()
        run.owner = np.where(run.free, -1, np.searchsorted(ids, frame["center_pid"].to_numpy()))
        run.left = goal - int((~run.free).sum())
        run.step(np.searchsorted(ids, met["a"].to_numpy()), np.searchsorted(ids, met["b"].to_numpy()), met["dist"].to_numpy(float), radius)
        return pd.DataFrame({"pid": ids, "open_cost": frame["open_cost"], "setup": run.setup, "center_pid": ids[run.owner], "price": run.price, "free": run.free, "known": len(met)})

    while n - rest < goal:
        waiting = held.join(state.where("free").select("pid"), "pid", "left_semi")
        met = near.pairs(held, metric, radius, waiting).select(F.col("b").alias("a"), F.col("a").alias("b"), "dist").withColumn("one", F.lit(0))
        now = state.withColumn("one", F.lit(0)).groupBy("one").cogroup(met.groupBy("one"))
        state = cut(now.applyInPandas(functools.partial(lambda reach, x, y: one(x, y, reach), radius), schema))
        row = state.agg(F.sum(F.col("free").cast("bigint")).alias("free"), F.max("known").alias("known")).first()
        # once every pair of a free record is known, no wider radius changes anything
        radius = float("inf") if row.known == n * rest else 2 * radius or 1.0
        rest = row.free
    centres = held.select(F.col("pid").alias("center_pid"), F.struct("num", "cat").alias("r"))
    given = state.select("pid", F.when(~F.col("free"), F.col("center_pid")).alias("center_pid"))
    assign = given.join(held.select("pid", F.struct("num", "cat").alias("l")), "pid").join(centres, "center_pid", "left")
    assign = cut(assign.select("pid", "center_pid", F.when(F.col("center_pid").isNotNull(), metric.column("l", "r")).alias("dist"), F.when(F.col("center_pid").isNull(), "deleted").otherwise("cell").alias("how")))
    whole = goal == n
    dual = float(state.agg(F.sum("price")).first()[0] or 0.0) / GREEDY if whole else 0.0
    return Clustering(points, metric, assign, {"eps": eps}, {"dual": dual, "factor": GREEDY if whole else None})


def lower_bounded_facility(points: DataFrame, metric: Metric, r: int, target: int = solvers.REGION) -> Clustering:
    """Facility location per region with at least half of r a facility."""
    return solvers._regional(points, metric, r, lambda d, f: least_half(d, f, r), {"r": r}, target)


def service_cost(cl: Clustering) -> DataFrame:
    """service (distances), opening and total cost of a facility-location answer."""
    opened = cl.points.join(cl.assign.select(F.col("center_pid").alias("pid")).distinct(), "pid", "left_semi").agg(F.coalesce(F.sum("open_cost"), F.lit(0.0)).alias("opening"))
    return cl.assign.agg(F.coalesce(F.sum("dist"), F.lit(0.0)).alias("service")).crossJoin(opened).withColumn("cost", F.col("service") + F.col("opening"))
