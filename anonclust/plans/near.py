"""Neighbourhoods as joins: grid buckets turn a distance predicate into an equi-join."""

from __future__ import annotations

import functools
import itertools
import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window, functions as F

from anonclust.functions.metric import DIGITS, WIDE, Metric, rounded
from anonclust.plans import scale
from anonclust.plans.frames import cut as _cut

GRID_DIMS = 3
#: rows of a left and of a right tile where all points are compared
TILE = (1024, 4096)
#: points of which the r-th distance is sought at once, if cells tell those of the others
FEW = 10_000
#: points that are searched as far as the width of their cells at once, and pairs that they may meet
SCARCE, MEETINGS = 1_000, 50_000_000
#: widths of cells that are counted in one pass
LEVELS = 12
#: points of the first part of a walk
FIRST = 20_000
#: different category vectors that may meet each other where there are no coordinates
VECTORS = 5_000


class TooManyCategories(ValueError):
    """Points without coordinates have too many different category vectors to compare them all."""


def pairs(points: DataFrame, metric: Metric, rho: float, seekers: DataFrame | None = None, many: bool = False) -> DataFrame:
    """PAIRS(a, b, wt_b, dist) of points within rho, the point itself included; a only of ``seekers``, if given.

    With coordinates, points meet in grid cells of side rho (the first
    ``GRID_DIMS`` of them) and equal categories, where a different one alone is farther than
    rho; the seekers, else one side, visit the neighbouring cells.  The visiting side is larger than
    Spark expects, so it must not be broadcast.  Of all points, or ``many`` seekers, under L1, each set of (at most 3)
    categories that may differ has a join of its own, with smaller cells and the other categories
    in its key.  Points of more than ``WIDE`` coordinates are
    compared tile by tile.  Without coordinates the category vector of a point is no bucket, so a
    plain non-equi join is planned; that is for small instances.
    """
    p = points.select("pid", "num", "cat", "wt")
    dims = min(metric.dims, GRID_DIMS)
    some = p if seekers is None else seekers.select("pid", "num", "cat", "wt")
    if metric.dims > WIDE:
        return tiles(some, p, lambda l, r: _close(l, r, metric, rho), "a bigint, b bigint, wt_b bigint, dist double")
    if not dims:
        vectors = p.select("num", "cat").distinct()
        if vectors.limit(VECTORS + 1).count() > VECTORS:
            raise TooManyCategories(f"more than {VECTORS} different category vectors")
        met = vectors.alias("l").join(F.broadcast(vectors).alias("r"), metric.column("l", "r") <= rho + 1e-9).select(F.col("l.cat").alias("from"), F.col("r.cat").alias("to"), metric.column("l", "r").alias("dist"))
        return some.select(F.col("pid").alias("a"), F.col("cat").alias("from")).join(met, "from").join(p.select(F.col("pid").alias("b"), F.col("wt").alias("wt_b"), F.col("cat").alias("to")), "to").select("a", "b", "wt_b", "dist")
    # under L1 the categories that differ take their weights off what is left for the coordinates
    every = range(len(metric.cat_weights))
    sets = [u for n in range(len(every) + 1) for u in itertools.combinations(every, n)] if metric.norm == "L1" and (seekers is None or many) and len(every) <= 3 else []
    joins = [(left, u) for u in sets if (left := rho + 1e-6 - sum(metric.cat_weights[k] for k in u)) >= 0]
    if len(joins) < 2:
        return _cells(p, some, metric, rho, rho, [k for k in every if metric.cat_weights[k] > rho + 1e-6])
    return functools.reduce(DataFrame.unionByName, [_cells(p, some, metric, rho, left, [k for k in every if k not in u], u) for left, u in joins])


def _cells(p: DataFrame, some: DataFrame, metric: Metric, rho: float, left: float, alike, unlike=()) -> DataFrame:
    """PAIRS within rho whose coordinates are at most ``left`` apart, with equal categories ``alike`` and different ones ``unlike``."""
    dims = min(metric.dims, GRID_DIMS)
    side = max(float(left), 1e-6) * (1 + 1e-9)
    kind = lambda k: F.coalesce(F.col("cat")[k], F.lit("\0"))
    same = [kind(k).alias(f"c{k}") for k in alike]
    keys = [*(f"g{k}" for k in range(dims)), *(f"c{k}" for k in alike)]
    cell = [F.floor(F.col("num")[k] / side) for k in range(dims)]
    steps = F.array(*[F.array(*map(F.lit, s)) for s in itertools.product((-1, 0, 1), repeat=dims)])
    there = p.select("*", *[c.alias(f"g{k}") for k, c in enumerate(cell)], *same)
    going = some.withColumn("step", F.explode(steps)).select("pid", "num", "cat", "wt", *[(c + F.col("step")[k]).alias(f"g{k}") for k, c in enumerate(cell)], *same)
    met = going.alias("l").join(there.alias("r").hint("merge"), [F.col(f"l.{k}") == F.col(f"r.{k}") for k in keys])
    for k in (*alike, *unlike):  # the key takes a null for a text
        equal = F.col("l.cat")[k].eqNullSafe(F.col("r.cat")[k])
        met = met.where(equal if k in alike else ~equal)
    found = met.where(metric.within("l", "r", rho)).select(F.col("l.pid").alias("a"), F.col("r.pid").alias("b"), F.col("r.wt").alias("wt_b"), metric.exact("l", "r").alias("exact"))
    return found.select("a", "b", "wt_b", rounded(F.col("exact")).alias("dist"))


def tiles(left: DataFrame, right: DataFrame, run, schema: str) -> DataFrame:
    """``run(left tile, right tile)`` over all tiles of two frames of points, each tile of about ``TILE`` rows."""
    k, m = (max(1, -(-x.count() // n)) for x, n in zip((left, right), TILE))
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    here = left.withColumn("__l", F.pmod(F.xxhash64("pid"), F.lit(k)).cast("int")).withColumn("__r", every(m))
    there = right.withColumn("__r", F.pmod(F.xxhash64("pid"), F.lit(m)).cast("int")).withColumn("__l", every(k))
    return here.groupBy("__l", "__r").cogroup(there.groupBy("__l", "__r")).applyInPandas(run, schema)


def _arrays(frame: pd.DataFrame) -> tuple[np.ndarray, np.ndarray]:
    num = np.array(frame["num"].tolist(), float).reshape(len(frame), -1)
    return num, np.array([["\0" if x is None else x for x in c] for c in frame["cat"]], object).reshape(len(frame), -1)


def _meet(left: pd.DataFrame, right: pd.DataFrame, metric: Metric, limit):
    """(rows of left, rows of right, distance) of all pairs of two tiles with a distance of at most ``limit(bounds of the distances)`` per row of left.

    Under L2 a matrix product tells which pairs may be near enough; only their distances are then worked out.
    """
    (a, ca), (b, cb) = _arrays(left), _arrays(right)
    if metric.norm == "L2":
        rough = np.maximum((a * a).sum(1)[:, None] + (b * b).sum(1)[None] - 2 * a @ b.T, 0.0)
        for k, w in enumerate(metric.cat_weights):
            rough += np.where(ca[:, k, None] == cb[None, :, k], 0.0, w * w)
        slack = 1e-12 * (1 + float((a * a).sum(1).max()) + float((b * b).sum(1).max()))
        i, j = np.nonzero(rough <= (np.asarray(limit(np.sqrt(rough))) ** 2 * (1 + 1e-9) + 2 * slack + 1e-9).reshape(-1, 1))
    else:
        i, j = np.indices((len(a), len(b))).reshape(2, -1)
    out = np.empty(len(i))
    for at in range(0, len(i), 50_000):
        x, y = i[at : at + 50_000], j[at : at + 50_000]
        gap = np.concatenate([np.abs(a[x] - b[y]), np.where(ca[x] == cb[y], 0.0, np.array(metric.cat_weights, float).reshape(1, -1))], axis=1)
        out[at : at + 50_000] = np.sqrt((gap * gap).sum(1)) if metric.norm == "L2" else gap.sum(1) if metric.norm == "L1" else gap.max(axis=1, initial=0.0)
    return i, j, np.round(out, DIGITS)


def _close(left: pd.DataFrame, right: pd.DataFrame, metric: Metric, rho: float) -> pd.DataFrame:
    if not len(left) or not len(right):
        return pd.DataFrame({"a": [], "b": [], "wt_b": [], "dist": []})
    i, j, d = _meet(left, right, metric, lambda rough: np.full(len(rough), rho))
    i, j, d = (x[d <= rho + 1e-9] for x in (i, j, d))
    return pd.DataFrame({"a": left["pid"].to_numpy()[i], "b": right["pid"].to_numpy()[j], "wt_b": right["wt"].to_numpy()[j], "dist": d})


def _nearest(left: pd.DataFrame, right: pd.DataFrame, metric: Metric, r: int) -> pd.DataFrame:
    """Of each row of left the nearest rows of right that hold r records, or all that there are: a, dist, wt."""
    if not len(left) or not len(right):
        return pd.DataFrame({"a": [], "dist": [], "wt": []})
    k = min(r, len(right))
    i, j, d = _meet(left, right, metric, lambda rough: np.partition(rough, k - 1, axis=1)[:, k - 1])
    order = np.lexsort((j, d, i))
    i, j, d = i[order], j[order], d[order]
    first = np.searchsorted(i, np.arange(len(left)))
    near = np.arange(len(i)) - first[i] < k
    return pd.DataFrame({"a": left["pid"].to_numpy()[i[near]], "dist": d[near], "wt": right["wt"].to_numpy()[j[near]]})


def ball_sizes(points: DataFrame, metric: Metric, rho: float) -> DataFrame:
    """pid and number of records within rho, itself included."""
    return pairs(points, metric, rho).groupBy(F.col("a").alias("pid")).agg(F.sum("wt_b").alias("ball"))


def _extent(points: DataFrame, metric: Metric):
    """One row: points k, records n, and the widths s0, s1, ... of the grid's coordinates."""
    spans = [(F.max(F.col("num")[k]) - F.min(F.col("num")[k])).alias(f"s{k}") for k in range(min(metric.dims, GRID_DIMS))]
    return points.agg(F.count("*").alias("k"), F.sum("wt").alias("n"), *spans).first()


def first_reach(points: DataFrame, metric: Metric, r: int, extent=None) -> float:
    """A radius that holds about 2 r records if they were spread evenly over their bounding box.

    In more dimensions than the grid has, where all distances are much alike, half of the
    distance that two records have on average.
    """
    dims = min(metric.dims, GRID_DIMS)
    if not dims:
        return max([0.0, *metric.cat_weights])
    if metric.dims > GRID_DIMS:
        spread = points.agg(*[F.coalesce(F.var_pop(F.col("num")[k]), F.lit(0.0)).alias(f"v{k}") for k in range(metric.dims)]).first()
        return math.sqrt(2 * sum(spread)) / 2 or 1.0
    row = extent or _extent(points, metric)
    wide = [row[f"s{k}"] for k in range(dims) if row[f"s{k}"]]
    return (2 * r / max(row.n, 1)) ** (1 / len(wide)) * math.prod(wide) ** (1 / len(wide)) / 2 if wide else 1.0


def _wider(metric: Metric, rho: float, first: float) -> float:
    """The next radius of a search: twice as far, but under L1, from where further categories may differ, ``first`` beyond it."""
    sums = sorted({sum(u) for n in range(len(metric.cat_weights) + 1) for u in itertools.combinations(metric.cat_weights, n)}) if metric.norm == "L1" and len(metric.cat_weights) <= 3 else [0.0]
    beyond = lambda w: w + max(first, 1e-9 * max(w, 1.0))
    held = max(w for w in sums if w <= rho)
    wide = held + 2 * (rho - held) if rho > held else beyond(held)
    return next((beyond(w) for w in sums if rho < w <= wide), wide)


def rth_distance(points: DataFrame, metric: Metric, r: int, rho: float | None = None, seekers: DataFrame | None = None, start: float | None = None) -> DataFrame:
    """pid and distance to its r-th nearest record, the search widened until all are found; of ``seekers`` only, if given.

    Only points that lack r records within rho are searched again with twice rho, few ones
    with four times rho (``_wider``, by ``start``, if not by rho itself); the first rho is taken from the density, if not given.  Points of more than ``GRID_DIMS``
    coordinates, where a grid tells little, are compared tile by tile.
    """
    total = points.agg(F.sum("wt")).first()[0] or 0
    if total < r:
        raise ValueError("fewer records than r")
    reach = Window.partitionBy("a").orderBy("dist", "b").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    if metric.dims > GRID_DIMS and rho is None:
        some, p = (x.select("pid", "num", "cat", "wt") for x in (points if seekers is None else seekers, points))
        near = tiles(some, p, lambda x, y: _nearest(x, y, metric, r), "a bigint, dist double, wt bigint")
        near = near.groupBy("a", "dist").agg(F.sum("wt").alias("wt")).withColumn("b", F.lit(0)).withColumn("reach", F.sum("wt").over(reach))
        return _cut(near.where(F.col("reach") >= r).groupBy(F.col("a").alias("pid")).agg(F.min("dist").alias("rth")))
    rho = rho or first_reach(points, metric, r)

    lacking, done, many, first = points if seekers is None else seekers, None, True, rho
    while True:
        near = pairs(points, metric, rho, lacking, many).withColumn("reach", F.sum("wt_b").over(reach))
        rth = near.groupBy(F.col("a").alias("pid")).agg(F.min(F.when(F.col("reach") >= r, F.col("dist"))).alias("rth"))
        tried = _cut(lacking.select("pid", "num", "cat", "wt").join(rth, "pid", "left"))
        found, lacking = tried.where("rth IS NOT NULL").select("pid", "rth"), tried.where("rth IS NULL").drop("rth")
        done = found if done is None else done.unionByName(found)
        n = lacking.count()
        if not n:
            return done
        many = n * total > MEETINGS
        rho = _wider(metric, rho, start or first) if many else 4 * rho or 1.0


def _side(metric: Metric, rho: float) -> float:
    """Side of a grid cell of diameter rho."""
    return rho * (1 - 1e-9) / ({"L2": math.sqrt(metric.dims), "L1": metric.dims, "Linf": 1}[metric.norm] or 1)


def thin(points: DataFrame, metric: Metric, rho: float, r: int) -> DataFrame:
    """Points of the grid cells of diameter ``rho`` that hold fewer than r records; all others have r records within rho."""
    keyed = points.withColumn("__cell", scale.cell_key(metric, _side(metric, rho)))
    few = keyed.groupBy("__cell").agg(F.sum("wt").alias("__n")).where(F.col("__n") < r).select("__cell")
    return keyed.join(few.hint("merge"), "__cell", "left_semi").drop("__cell")


def thin_counts(points: DataFrame, metric: Metric, rho: float, r: int, levels: int) -> list[int]:
    """How many points ``thin`` has at rho, 2 rho, 4 rho and so on, in one pass: two neighbouring cells make one of the next level."""
    cells = points.groupBy(scale.cell_key(metric, _side(metric, rho)).alias("c")).agg(F.sum("wt").alias("n"), F.count("*").alias("k"))
    wide = cells.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(levels - 1))))
    coarse = F.transform("c.num", lambda x: F.floor(x / F.pow(F.lit(2.0), F.col("level"))))
    sums = wide.groupBy("level", coarse.alias("num"), F.col("c.cat").alias("cat")).agg(F.sum("n").alias("n"), F.sum("k").alias("k"))
    found = {x.level: x.k for x in sums.where(F.col("n") < r).groupBy("level").agg(F.sum("k").alias("k")).collect()}
    return [found.get(j, 0) for j in range(levels)]


def largest_rth(points: DataFrame, metric: Metric, r: int) -> float:
    """Largest distance of a point to its r-th nearest record.

    Points of cells that hold r records have their r-th within the cell's diameter.  So the points of
    thin cells are searched, and then only those that cells of the diameter found don't tell.
    """
    most = lambda df: float(df.agg(F.max("rth")).first()[0] or 0.0)
    if not 0 < metric.dims <= GRID_DIMS:
        return most(rth_distance(points, metric, r))
    row = _extent(points, metric)
    if (row.n or 0) < r:
        raise ValueError("fewer records than r")
    start = first_reach(points, metric, r, row)
    rho = 4 * start
    most_left, little = max(FEW, row.k // 50), min(SCARCE, MEETINGS // row.k)
    counts, widest = thin_counts(points, metric, rho, r, LEVELS), max(row[f"s{k}"] for k in range(metric.dims))
    while counts[-1] > most_left and _side(metric, rho * 2 ** (len(counts) - 1)) < widest:
        counts += thin_counts(points, metric, rho * 2 ** len(counts), r, LEVELS)
    # cells of the first width that leaves little, else not much, else about as few as any
    least = next((n for n in reversed(counts) if n), 0)
    limit = next((x for x in (little, most_left) if least <= x), least + least // 3)
    level = next(j for j, n in enumerate(counts) if n <= limit)
    while level and not counts[level]:
        level -= 1
    n, rho = counts[level], rho * 2**level
    if not n and thin(points, metric, 0.0, r).isEmpty():
        return 0.0
    some = _cut(thin(points, metric, rho, r)) if n else None
    while not n and rho:
        rho = rho / 2 if rho > 1e-7 else 0.0
        some = _cut(thin(points, metric, rho, r))
        n = some.count()
    if not n:
        return 0.0
    best = most(rth_distance(points, metric, r, max(start, rho if n <= little else rho / 4), some, start))
    if best < rho:
        left = _cut(thin(points, metric, best, r).join(some.select("pid"), "pid", "left_anti"))
        if not left.isEmpty():
            best = max(best, most(rth_distance(points, metric, r, max(start, best / 4), left, start)))
    return best


def core(points: DataFrame, metric: Metric, T: float, r: int) -> DataFrame:
    """Points of the largest subset in which each has r records of it within T."""
    near = pairs(points, metric, T).persist()
    kept = points.select("pid")
    before = -1
    try:
        while True:
            inside = near.join(kept.withColumnRenamed("pid", "b"), "b", "left_semi").join(kept.withColumnRenamed("pid", "a"), "a", "left_semi")
            kept = inside.groupBy(F.col("a").alias("pid")).agg(F.sum("wt_b").alias("w")).where(F.col("w") >= r).select("pid")
            kept = _cut(kept)
            now = kept.count()
            if now == before:
                return kept
            before = now
    finally:
        near.unpersist()


def open_centres(points: DataFrame, metric: Metric, T: float) -> DataFrame:
    """Greedy centres in id order, in rounds of local minima: ASSIGN(pid, center_pid).

    The result equals the sequential walk: a point's centre is the first of the walk
    that covers it, the smallest within T.
    """
    near = pairs(points, metric, T).select("a", "b").persist()
    try:
        opened = walk(near)
        return _cut(near.join(opened.withColumnRenamed("pid", "a"), "a").groupBy(F.col("b").alias("pid")).agg(F.min("a").alias("center_pid")))
    finally:
        near.unpersist()


def walk(near: DataFrame) -> DataFrame:
    """pid of the points that a walk by id opens; near: (a, b) within T, each point with itself.

    A point opens when no free neighbour has a smaller id, and covers its free neighbours;
    only pairs of free points stay for the next round.
    """
    live, opened = near.select("a", "b"), None
    while opened is None or not live.isEmpty():
        first = _cut(live.groupBy("a").agg(F.min("b").alias("m")).where("a = m").select(F.col("a").alias("pid")))
        opened = first if opened is None else opened.union(first)
        covered = live.join(first.withColumnRenamed("pid", "a"), "a").select("b").distinct()
        live = _cut(live.join(covered, "b", "left_anti").join(covered.withColumnRenamed("b", "a"), "a", "left_anti"))
    return opened


def walk_points(points: DataFrame, metric: Metric, T: float) -> DataFrame:
    """POINTS that a walk by id opens: each one farther than T from all that were opened before it.

    What a walk does with a point depends on earlier points only.  So the first part is walked,
    then all later points that its centres cover are dropped at once, and so on with a larger part of
    the rest.  One task reads a part row by row and keeps no more than its centres.
    """
    left, part, opened = points.select("pid", "num", "cat", "wt"), FIRST, None
    while True:
        n = left.count()
        if not n:
            return opened if opened is not None else left
        last = left.agg(F.percentile_approx("pid", min(1.0, part / n), 1000)).first()[0] if n > part else None
        now = left if last is None else left.where(F.col("pid") <= last)
        found = _cut(now.repartition(1).sortWithinPartitions("pid").mapInPandas(lambda batches: _walk(batches, metric, T), now.schema))
        opened = found if opened is None else _cut(opened.unionByName(found))
        if last is None:
            return opened
        later = left.where(F.col("pid") > last)
        left = _cut(later.join(pairs(later, metric, T, found).select(F.col("b").alias("pid")).distinct(), "pid", "left_anti"))
        part *= 4


def _walk(batches, metric: Metric, T: float):
    """The rows of batches in order of id that no earlier kept row covers."""
    side, dims = max(float(T), 1e-6) * (1 + 1e-9), min(metric.dims, GRID_DIMS)
    same = [k for k, w in enumerate(metric.cat_weights) if w > T + 1e-6]
    steps, held = list(itertools.product((-1, 0, 1), repeat=dims)), {}
    for frame in batches:
        if not len(frame):
            continue
        num, cat = _arrays(frame)
        cells, keep = np.floor(num[:, :dims] / side).astype(np.int64).tolist(), []
        for p, at in enumerate(cells):
            tag = tuple(cat[p, same])
            there = [held[key] for s in steps if (key := (*map(sum, zip(at, s)), tag)) in held]
            if there:
                x, c = np.array([v for h in there for v in h[0]]), [v for h in there for v in h[1]]
                c = np.array(c, object).reshape(len(x), cat.shape[1])
                if (metric.row(np.vstack([num[p : p + 1], x]), np.vstack([cat[p : p + 1], c]), 0)[1:] <= T + 1e-9).any():
                    continue
            mine = held.setdefault((*at, tag), ([], []))
            mine[0].append(num[p])
            mine[1].append(cat[p])
            keep.append(p)
        yield frame.iloc[keep]
