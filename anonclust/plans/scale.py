"""From any number of rows to one bounded weighted instance and back.

Rows are aggregated to grid cells of side ``delta`` (0: coincident rows only);
a kernel sees at most ``MAX_POINTS`` cells.  One shuffle with map-side combining
makes the cells, and one join returns the answer to the rows.  A gather radius
grows by at most three cell diameters; bounds found on cells are marked as such.
``plans.exact`` solves gather without cells.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

from anonclust.functions.metric import Metric
from anonclust.operators import kernels as K
from anonclust.plans.frames import cut, running


@dataclass
class Clustering:
    """ASSIGN(pid, center_pid, dist, how) with the parameters and bounds of the run."""

    points: DataFrame
    metric: Metric
    assign: DataFrame
    params: dict = field(default_factory=dict)
    bounds: dict = field(default_factory=dict)
    by_region: DataFrame | None = None
    in_region: DataFrame | None = None


def cell_key(metric: Metric, delta: float) -> Column:
    """Grid cell of a point, as one comparable key."""
    num = F.transform("num", lambda x: F.floor(x / delta).cast("double")) if delta else F.col("num")
    return F.struct(num.alias("num"), F.col("cat").alias("cat"))


def snap(points: DataFrame, metric: Metric, delta: float = 0.0) -> DataFrame:
    """CELLS(key, cell, num, cat, wt, open_cost): the member of the smallest id stands for a cell."""
    if not delta:  # members are equal, and sums and ids alone need no sort
        same = points.groupBy(cell_key(metric, delta).alias("key")).agg(F.min("pid").alias("cell"), F.sum("wt").alias("wt"), F.min_by("open_cost", "pid").alias("open_cost"))
        return same.select("key", "cell", "key.num", "key.cat", "wt", "open_cost")
    first = F.min(F.struct("pid", "num", "cat", "open_cost")).alias("x")
    return points.groupBy(cell_key(metric, delta).alias("key")).agg(first, F.sum("wt").alias("wt")).select("key", F.col("x.pid").alias("cell"), "x.num", "x.cat", "wt", "x.open_cost")


def over(points: DataFrame, metric: Metric, limit: int = K.MAX_POINTS) -> bool:
    """Whether there are more than ``limit`` distinct points."""
    return points.select(cell_key(metric, 0.0).alias("k")).distinct().limit(limit + 1).count() > limit


def choose_delta(points: DataFrame, metric: Metric, limit: int = K.MAX_POINTS, start: float = 0.0) -> float:
    """Smallest tried side (0, then doubling from a share of the widest axis) with at most ``limit`` cells."""
    delta = start
    while True:
        if points.select(cell_key(metric, delta).alias("k")).distinct().limit(limit + 1).count() <= limit:
            return delta
        if not metric.dims:
            raise K.TooLargeForExact("categories alone give too many cells")
        if not delta:
            spans = points.agg(*[(F.max(F.col("num")[k]) - F.min(F.col("num")[k])).alias(f"s{k}") for k in range(metric.dims)]).first()
            delta = max(spans) / 4096 or 1e-6
        else:
            delta *= 2


def _instance(frame: pd.DataFrame, metric: Metric):
    frame = frame.sort_values("cell", kind="stable").reset_index(drop=True)
    num = np.array(frame["num"].tolist(), float).reshape(len(frame), -1)
    cat = np.array([["\0" if x is None else x for x in c] for c in frame["cat"]], object).reshape(len(frame), -1)
    return frame, metric.matrix(num, cat)


def run_kernel(cells: DataFrame, metric: Metric, solve: Callable) -> tuple[DataFrame, DataFrame]:
    """Runs ``solve(dist, wt, open_cost) -> (rows, info)`` in one task over the bounded cells.

    rows: (position, centre position or -1, units, how).  Returns the cell
    assignment (cell, center_cell, units, how) and a one-row frame of facts.
    """
    schema = "cell bigint, center_cell bigint, units bigint, how string, facts map<string,double>"

    def one(batches):
        frames = [b.to_pandas() for b in batches if b.num_rows]
        if not frames:
            return
        frame, dist = _instance(pd.concat(frames), metric)
        rows, facts = solve(dist, frame["wt"].to_numpy(np.int64), frame["open_cost"].to_numpy(float))
        ids = frame["cell"].to_numpy()
        data = [(int(ids[p]), int(ids[c]) if c >= 0 else None, int(u), how, None) for p, c, u, how in rows]
        data.append((None, None, 0, "facts", [(k, float(v)) for k, v in facts.items()]))
        kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.map_(pa.string(), pa.float64())]
        yield pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(zip(*data), kinds)], ["cell", "center_cell", "units", "how", "facts"])

    out = cut(cells.select("cell", "num", "cat", "wt", "open_cost").coalesce(1).mapInArrow(one, schema))
    return out.where("how <> 'facts'").drop("facts"), out.where("how = 'facts'").select("facts")


def solve(points: DataFrame, metric: Metric, kernel: Callable, params: dict, delta: float | None = None, limit: int = K.MAX_POINTS) -> Clustering:
    """Cells, kernel, and the answer joined back to every row.

    Bounds of a run on cells wider than coincident rows are those of the cells: then
    ``factor`` and ``T_lo`` are None, and the guess of the cells is ``T`` (off by at most
    ``snap_error``), their lower bound ``cells_T_lo``.
    """
    side = choose_delta(points, metric, limit) if delta is None else delta
    cells = cut(snap(points, metric, side))
    n_cells = cells.count()
    if n_cells > limit:
        raise K.TooLargeForExact(n_cells)
    given, facts = run_kernel(cells, metric, kernel)
    row = facts.first()
    bounds = dict(row.facts) if row else {}
    bounds |= {"delta": side, "cells": n_cells, "snap_error": 3 * side * math.sqrt(max(metric.dims, 1))}
    if side:
        bounds |= {"factor": None, "cells_T_lo": bounds.get("T_lo"), "T_lo": None}
    return Clustering(points, metric, spread(points, metric, side, cells, given, small=True), params, bounds)


def spread(points: DataFrame, metric: Metric, side: float, cells: DataFrame, given: DataFrame, small: bool = False) -> DataFrame:
    """ASSIGN rows from an assignment of cells (cell, center_cell, units, how).

    A cell given to several centres is dealt out by rank; whole cells need no rank.
    small: the cells are few enough to be broadcast.
    """
    hint = F.broadcast if small else lambda x: x
    ends = F.aggregate("to", F.array().cast("array<bigint>"), lambda a, x: F.concat(a, F.array(F.coalesce(F.get(a, F.size(a) - 1), F.lit(0)) + x["units"])))
    parts = given.groupBy("cell").agg(F.sort_array(F.collect_list(F.struct(F.coalesce("center_cell", F.lit(-1)).alias("c"), "units", "how"))).alias("to")).withColumn("ends", ends)
    keyed = points.withColumn("key", cell_key(metric, side)).join(hint(cells.select("key", "cell").join(parts, "cell")), "key")
    whole = keyed.where(F.size("to") == 1).select("pid", "num", "cat", F.col("to")[0].alias("t"))
    ranked = running(keyed.where(F.size("to") > 1).select("pid", "num", "cat", "wt", "cell", "to", "ends"), "cell", "pid", "wt", "k")
    dealt = ranked.select("pid", "num", "cat", F.get("to", F.size(F.filter("ends", lambda e: e < F.col("k")))).alias("t"))
    chosen = whole.unionByName(dealt).select("pid", "num", "cat", F.nullif(F.col("t.c"), F.lit(-1)).alias("center_pid"), F.col("t.how").alias("how"))
    centres = cells.select(F.col("cell").alias("center_pid"), F.struct("num", "cat").alias("r"))
    joined = chosen.select("pid", "center_pid", "how", F.struct("num", "cat").alias("l")).join(hint(centres), "center_pid", "left")
    return joined.select("pid", "center_pid", F.when(F.col("center_pid").isNotNull(), metric.column("l", "r")).alias("dist"), "how")
