"""Solvers over POINTS frames: each returns a Clustering over every row."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, functions as F

from anonclust.functions.metric import Metric
from anonclust.operators import kernels as K
from anonclust.plans import exact, scale
from anonclust.plans.frames import cut, running
from anonclust.plans.scale import Clustering

#: points of one region for the cellular kernels, whose candidate cells are quadratic
REGION = 150


def gather(points: DataFrame, metric: Metric, r: int, order: str = "id", rest: str = "nearest", search: str = "bisect", delta: float | None = None) -> Clustering:
    """Minimises the largest radius with at least r records a cluster; factor 2.

    Up to ``MAX_POINTS`` distinct points are solved in one task; more are solved as frames
    (``plans.exact``: centres in id order, guesses a tenth apart, factor 2.2).  Grid cells are
    used only where a side ``delta`` is given; their bounds are then marked (``scale.solve``).
    """
    if delta is None and scale.over(points, metric):
        if order != "id":
            raise ValueError("more points than one task holds are walked by id")
        return exact.gather(points, metric, r)

    def kernel(dist, wt, _):
        T, rows, tried, t_lo = K.gather(dist, wt, r, order, rest, search)
        return rows, {"T": T, "T_lo": t_lo, "tried": tried, "factor": 2}

    return scale.solve(points, metric, kernel, {"r": r, "order": order, "rest": rest, "search": search}, delta or 0.0)


def gather_disjoint(points: DataFrame, metric: Metric, r: int, delta: float | None = None) -> Clustering:
    """Flow-free gather, factor 4; as frames beyond ``MAX_POINTS`` distinct points."""
    if delta is None and scale.over(points, metric):
        return exact.gather_disjoint(points, metric, r)

    def kernel(dist, wt, _):
        t_lo, rows = K.gather_disjoint(dist, wt, r)
        return rows, {"T_lo": t_lo, "factor": 4}

    return scale.solve(points, metric, kernel, {"r": r}, delta or 0.0)


def gather_outliers(points: DataFrame, metric: Metric, r: int, eps: str, order: str = "id", delta: float | None = None, readmit: bool = False) -> Clustering:
    """At most an eps share is deleted; factor 4 (on grid cells beyond ``MAX_POINTS`` distinct points, then without one)."""

    def kernel(dist, wt, _):
        T, rows, kept = K.outliers(dist, wt, r, eps, order, readmit)
        return rows, {"T": T, "factor": 4, "kept": float(wt[kept].sum())}

    return scale.solve(points, metric, kernel, {"r": r, "eps": eps}, delta)


def gather_member_centres(points: DataFrame, metric: Metric, r: int, eps: str, delta: float | None = None) -> Clustering:
    """Centres are records; at most an eps share is deleted; factor 3 (our construction)."""

    def kernel(dist, wt, _):
        rho, rows = K.member_centres(dist, wt, r, eps)
        return rows, {"rho": rho, "factor": 3}

    return scale.solve(points, metric, kernel, {"r": r, "eps": eps}, delta)


def centre(points: DataFrame, metric: Metric, k: int, r: int, order: str = "id", delta: float | None = None) -> Clustering:
    """At most k clusters of at least r; factor 2."""

    def kernel(dist, wt, _):
        T, rows = K.bounded_centres(dist, wt, k, r, order)
        return rows, {"T": T, "factor": 2}

    return scale.solve(points, metric, kernel, {"k": k, "r": r}, delta)


def centre_outliers(points: DataFrame, metric: Metric, k: int, r: int, eps: str, delta: float | None = None) -> Clustering:
    """At most k clusters of at least r, at most an eps share deleted; factor 4 (our construction)."""

    def kernel(dist, wt, _):
        T, rows = K.bounded_centres_outliers(dist, wt, k, r, eps)
        return rows, {"T": T, "factor": 4}

    return scale.solve(points, metric, kernel, {"k": k, "r": r, "eps": eps}, delta)


def k_centre_outliers(points: DataFrame, metric: Metric, k: int, eps: str, delta: float | None = None) -> Clustering:
    """Baseline: at most k clusters of any size, at most an eps share left out; factor 4."""
    return centre_outliers(points, metric, k, 1, eps, delta)


def k_centre(points: DataFrame, metric: Metric, k: int, delta: float | None = None) -> Clustering:
    """Farthest-first baseline without a size guarantee."""

    def kernel(dist, wt, _):
        radius, owner = K.farthest_first(dist, k)
        return [(p, int(c), int(wt[p]), "nearest") for p, c in enumerate(owner)], {"radius": radius, "factor": 2}

    return scale.solve(points, metric, kernel, {"k": k}, delta)


def zorder_key(metric: Metric, spans: list[tuple[float, float]], bits: int = 16) -> Column:
    """Place of a point on a Z-order curve: the bits of its coordinates, interleaved."""
    bits = max(1, min(bits, 62 // max(len(spans), 1)))
    key = F.lit(0).cast("bigint")
    for k, (low, wide) in enumerate(spans):
        step = F.least(F.floor((F.col("num")[k] - F.lit(low)) / F.lit(wide or 1.0) * (1 << bits)), F.lit((1 << bits) - 1)).cast("bigint")
        for bit in range(bits):
            key = key + F.shiftleft(F.shiftright(step, bit).bitwiseAND(F.lit(1).cast("bigint")), bit * len(spans) + k)
    return key


def _along_curve(points: DataFrame, metric: Metric, out: str) -> DataFrame:
    """points with ``out``: their rank, from 0, along a Z-order curve over all coordinates (at most 6), ties by categories and id."""
    dims = min(metric.dims, 6)
    spans = [(0.0, 1.0)] * dims
    if dims:
        row = points.agg(*[F.min(F.col("num")[k]).alias(f"a{k}") for k in range(dims)], *[F.max(F.col("num")[k]).alias(f"b{k}") for k in range(dims)]).first()
        spans = [(row[f"a{k}"] or 0.0, (row[f"b{k}"] or 0.0) - (row[f"a{k}"] or 0.0)) for k in range(dims)]
    keyed = points.withColumn("__all", F.lit(0)).withColumn("__one", F.lit(1).cast("bigint")).withColumn("__spot", F.struct(zorder_key(metric, spans).alias("z"), F.col("cat"), F.col("pid")))
    return running(keyed, "__all", "__spot", "__one", "__rank").withColumn(out, F.col("__rank") - 1).drop("__all", "__one", "__spot", "__rank")


def zorder_blocks(points: DataFrame, metric: Metric, r: int) -> DataFrame:
    """Blocks of r neighbours on a Z-order curve (the last of up to 2 r - 1), a floor for comparison: pid, block, num."""
    blocks = max(1, points.count() // r)
    return _along_curve(points, metric, "at").select("pid", F.least(F.floor(F.col("at") / r), F.lit(blocks - 1)).alias("block"), "num")


def regions(points: DataFrame, r: int, target: int = REGION, least: int | None = None, metric: Metric | None = None) -> DataFrame:
    """Adds a region: even shares of about ``target`` rows (at least 2 r, and never under ``least``) along a Z-order curve.

    A place on the curve is told by rank, ties by id, so equal coordinates of any number
    are cut like others, and every region has at least floor(n / regions) rows.
    """
    n = points.count()
    size = max(target, 2 * r, least or r, 1)
    parts = max(1, n // size)
    metric = metric or Metric("L2", len(points.select("num").first()[0]) if n else 0)
    if parts == 1:
        return points.withColumn("region", F.lit(0).cast("bigint"))
    return _along_curve(points, metric, "__at").withColumn("region", F.floor(F.col("__at") * parts / n).cast("bigint")).drop("__at")


def _frame_matrix(frame: pd.DataFrame, metric: Metric) -> np.ndarray:
    num = np.array(frame["num"].tolist(), float).reshape(len(frame), -1)
    cat = np.array([["\0" if x is None else x for x in c] for c in frame["cat"]], object).reshape(len(frame), -1)
    return metric.matrix(num, cat)


def _regional(points: DataFrame, metric: Metric, r: int, solve, params: dict, target: int = REGION, least: int | None = None) -> Clustering:
    """Runs a kernel per region: (dist, open_cost) -> (owner, dual value).

    ``bounds["dual"]`` bounds the whole only if one region holds all rows, else it is None: the
    sum of regional duals is no bound, as one cluster may serve several regions.
    ``by_region`` says each region's own.
    """
    cut_points = cut(regions(points, r, target, least, metric))
    schema = "pid bigint, center_pid bigint, dist double, how string, region bigint, dual double"

    def one(frame):
        frame = frame.sort_values("pid", kind="stable").reset_index(drop=True)
        dist = _frame_matrix(frame, metric)
        owner, dual = solve(dist, frame["open_cost"].to_numpy(float))
        ids = frame["pid"].to_numpy()
        return pd.DataFrame({
            "pid": ids,
            "center_pid": pd.array([int(ids[c]) if c >= 0 else None for c in owner], "Int64"),
            "dist": [float(dist[p, c]) if c >= 0 else None for p, c in enumerate(owner)],
            "how": ["deleted" if c < 0 else "cell" for c in owner],
            "region": frame["region"],
            "dual": dual,
        })

    got = cut(cut_points.groupBy("region").applyInPandas(one, schema))
    by_region = got.groupBy("region").agg(F.max("dual").alias("dual"), F.count("*").alias("n"))
    parts = by_region.agg(F.count("*").alias("k"), F.sum("dual").alias("d")).first()
    bounds = {"regions": parts.k, "dual": float(parts.d or 0.0) if parts.k <= 1 else None}
    made = Clustering(points, metric, got.drop("dual", "region"), params, bounds)
    made.by_region = by_region
    made.in_region = got.select("pid", "region")
    return made


def cellular(points: DataFrame, metric: Metric, target: int = REGION) -> Clustering:
    """Cellular clustering with opening costs; factor 4, in each region if there are several (then ``factor`` is None)."""
    made = _regional(points, metric, 1, lambda d, f: K.cellular(d, f)[:2], {}, target)
    made.bounds |= {"factor": 4 if made.bounds["regions"] <= 1 else None, "region_factor": 4}
    return made


def rcellular(points: DataFrame, metric: Metric, r: int, cap: float = float("inf"), target: int = REGION) -> Clustering:
    """Cellular clustering with at least r a cluster; with a cap only cells of at most that radius are candidates."""
    made = _regional(points, metric, r, lambda d, f: K.rcellular(d, f, r, cap)[:2], {"r": r, "cap": cap}, target)
    factor = 80 if cap == float("inf") else None
    made.bounds |= {"factor": factor if made.bounds["regions"] <= 1 else None, "region_factor": factor}
    return made


def rcellular_outliers(points: DataFrame, metric: Metric, r: int, eps: str, target: int = REGION) -> Clustering:
    """As rcellular, an eps share of every region deleted (our construction, no proven constant)."""
    least = r
    while K.need(least, eps) < r:
        least += 1
    return _regional(points, metric, r, lambda d, f: K.rcellular_outliers(d, f, r, eps), {"r": r, "eps": eps}, target, least)


def rcellular_shared(points: DataFrame, metric: Metric, r: int, target: int = REGION) -> DataFrame:
    """SHARED(region, center_pid, pid, dist): cells of at least r that may share records, per region; factor 8."""
    cut_points = cut(regions(points, r, target, None, metric))

    def one(frame):
        frame = frame.sort_values("pid", kind="stable").reset_index(drop=True)
        dist, ids = _frame_matrix(frame, metric), frame["pid"].to_numpy()
        _, _, cells = K.rcellular(dist, frame["open_cost"].to_numpy(float), r)
        rows = [(int(frame["region"][0]), int(ids[c["centre"]]), int(ids[p]), float(dist[c["centre"], p])) for c in cells for p in c["members"]]
        return pd.DataFrame(rows, columns=["region", "center_pid", "pid", "dist"])

    return cut_points.groupBy("region").applyInPandas(one, "region bigint, center_pid bigint, pid bigint, dist double")


def gather_by_distances(pairs: DataFrame, r: int, bound: int = K.MAX_POINTS) -> tuple[DataFrame, dict]:
    """Gather under any metric given as all PAIRS (a, b, dist) of at most ``bound`` records: assignment and facts."""
    n = pairs.select("a").distinct().limit(bound + 1).count()
    if n > bound:
        raise K.TooLargeForExact(n)
    schema = "pid bigint, center_pid bigint, dist double, T double, t_lo double"

    def one(batches):
        frames = [b for b in batches if len(b)]
        if not frames:
            return
        frame = pd.concat(frames)
        ids = np.unique(frame["a"].to_numpy())
        dist = np.zeros((len(ids), len(ids)))
        dist[np.searchsorted(ids, frame["a"]), np.searchsorted(ids, frame["b"])] = frame["dist"]
        T, rows, _, t_lo = K.gather(dist, np.ones(len(ids), np.int64), r)
        yield pd.DataFrame([(int(ids[p]), int(ids[c]), float(dist[p, c]), T, t_lo) for p, c, _, _ in rows], columns=["pid", "center_pid", "dist", "T", "t_lo"])

    got = pairs.select("a", "b", "dist").coalesce(1).mapInPandas(one, schema).persist()
    first = got.select("T", "t_lo").first()
    return got.select("pid", "center_pid", "dist"), {"T": first.T, "T_lo": first.t_lo} if first else {}


def coreset(points: DataFrame, metric: Metric, size: int = 1000, share: int = 4) -> tuple[DataFrame, float]:
    """Farthest-first weighted coreset for any metric: (POINTS of at most ``size`` rows, its radius).

    Each task keeps ``size`` far-apart points of every batch it reads, merged with those it
    holds; what the tasks keep is merged in one task per ``share`` tasks, level by level.  Every
    record is counted by one kept point; the radius bounds how far any of them is from its own.
    """

    def thin(batches):
        held = None
        for frame in batches:
            held = frame if held is None else pd.concat([held, frame])
            if len(held) > 4 * size:
                held = _far_apart(held, metric, size)
        if held is not None and len(held):
            yield _far_apart(held, metric, size)

    schema = "pid bigint, num array<double>, cat array<string>, wt bigint, open_cost double, reach double"
    kept = cut(points.select("pid", "num", "cat", "wt", "open_cost", F.lit(0.0).alias("reach")).mapInPandas(thin, schema))
    parts = kept.rdd.getNumPartitions()
    while parts > 1 or kept.count() > size:
        parts = max(1, parts // share)
        kept = cut(kept.coalesce(parts).mapInPandas(thin, schema))
    radius = kept.agg(F.max("reach")).first()[0]
    return kept.drop("reach"), float(radius or 0.0)


def _far_apart(frame: pd.DataFrame, metric: Metric, size: int) -> pd.DataFrame:
    """At most ``size`` rows by farthest-first, each with the weight and reach of the rows nearest to it."""
    frame = frame.sort_values("pid", kind="stable").reset_index(drop=True)
    if len(frame) <= size:
        return frame
    num = np.array(frame["num"].tolist(), float).reshape(len(frame), -1)
    cat = np.array([["\0" if x is None else x for x in c] for c in frame["cat"]], object).reshape(len(frame), -1)
    best, owner, chosen = np.full(len(frame), np.inf), np.zeros(len(frame), int), []
    at = 0
    while len(chosen) < size and (not chosen or best[at] > 0):
        d = metric.row(num, cat, at)
        closer = d < best
        owner[closer], best = len(chosen), np.minimum(best, d)
        chosen.append(at)
        at = int(np.argmax(best))
    out = frame.iloc[chosen].copy()
    out["wt"] = np.bincount(owner, frame["wt"].to_numpy(), minlength=len(chosen)).astype(np.int64)
    far = np.zeros(len(chosen))
    np.maximum.at(far, owner, best + frame["reach"].to_numpy())
    out["reach"] = far
    return out


def cellular_audit(points: DataFrame, metric: Metric, r: int | None = None, target: int = REGION) -> DataFrame:
    """Per region: records whose radius is over three times their variable, whether opening is unpaid, infeasible cells."""
    cut_points = cut(regions(points, r or 1, target, None, metric))

    def one(frame):
        frame = frame.sort_values("pid", kind="stable").reset_index(drop=True)
        far, unpaid, broken = K.lemma_audit(_frame_matrix(frame, metric), frame["open_cost"].to_numpy(float), r)
        return pd.DataFrame({"region": [int(frame["region"][0])], "n": [len(frame)], "far": [far], "unpaid": [unpaid], "infeasible": [broken]})

    return cut_points.groupBy("region").applyInPandas(one, "region bigint, n bigint, far bigint, unpaid bigint, infeasible bigint")
