"""Hard instances: graphs made from formulas, and shortest-path distances."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession


def from_cnf(clauses: list[list[int]], r: int) -> tuple[list[str], list[tuple[str, str]]]:
    """Graph whose gather radius is 1 exactly if the formula is satisfiable.

    A variable has two literal vertices joined to r - 2 fillers of its own, so one
    ball of each variable needs one literal; a clause vertex hangs on its literals.
    Literals are +v and -v; r must exceed 6 with a literal in at most 3 clauses.
    """
    names, edges = [], []
    for v in sorted({abs(x) for c in clauses for x in c}):
        names += [f"+{v}", f"-{v}"]
        edges.append((f"+{v}", f"-{v}"))
        for k in range(r - 2):
            names.append(f"f{v}.{k}")
            edges += [(f"+{v}", f"f{v}.{k}"), (f"-{v}", f"f{v}.{k}")]
    for k, c in enumerate(clauses):
        names.append(f"c{k}")
        edges += [(f"c{k}", f"{'+' if x > 0 else '-'}{abs(x)}") for x in c]
    return names, edges


def shortest_paths(names: list[str], edges: list[tuple[str, str]]) -> np.ndarray:
    """All hop distances of a small graph."""
    at = {v: k for k, v in enumerate(names)}
    dist = np.full((len(names), len(names)), np.inf)
    np.fill_diagonal(dist, 0)
    for a, b in edges:
        dist[at[a], at[b]] = dist[at[b], at[a]] = 1
    for k in range(len(names)):
        np.minimum(dist, dist[:, k, None] + dist[None, k], out=dist)
    return dist


def radius_one(clauses: list[list[int]]) -> bool:
    """Whether some choice of one literal a variable satisfies every clause."""
    variables = sorted({abs(x) for c in clauses for x in c})
    for mask in range(1 << len(variables)):
        true = {v if mask >> k & 1 else -v for k, v in enumerate(variables)}
        if all(true & set(c) for c in clauses):
            return True
    return False


def clustering_of_radius(dist: np.ndarray, r: int, radius: float = 1.0, limit: int = 16) -> bool:
    """Whether some gather clustering of the vertices has at most that radius, decided by trying all centre sets.

    Only vertices with r others near enough can be centres; at most ``limit`` of them are tried.
    """
    from anonclust.operators import kernels as K

    near = dist <= radius + 1e-9
    able = np.flatnonzero(near.sum(axis=1) >= r)
    if len(able) > limit:
        raise K.TooLargeForExact(len(able))
    one = np.ones(len(dist), np.int64)
    for mask in range(1, 1 << len(able)):
        chosen = able[[k for k in range(len(able)) if mask >> k & 1]]
        # a centre belongs to its own cluster, so it serves no other
        reach = near[chosen].copy()
        reach[:, chosen] = np.eye(len(chosen), dtype=bool)
        if reach.any(axis=0).all() and K.demand(reach, one, r) is not None:
            return True
    return False


def from_graph(edges: list[tuple[int, int]], open_cost: float) -> tuple[np.ndarray, np.ndarray]:
    """Distances and opening costs of a cellular instance in which small dominating sets are cheap.

    A dominating set of s vertices gives cells of radius 1, so a cost of at most
    s * open_cost + n.
    """
    names = sorted({v for e in edges for v in e})
    return shortest_paths(names, edges), np.full(len(names), float(open_cost))


def dominating_number(edges: list[tuple[int, int]], limit: int = 16) -> int:
    """Fewest vertices that every vertex is or neighbours, by trying all sets."""
    import itertools

    dist, _ = from_graph(edges, 0.0)
    if len(dist) > limit:
        raise ValueError("too many vertices to try all sets")
    return next(s for s in range(1, len(dist) + 1) for x in itertools.combinations(range(len(dist)), s) if (dist[list(x)] <= 1).any(axis=0).all())


def graph_metric(vertices: DataFrame, edges: DataFrame, max_rounds: int = 64) -> DataFrame:
    """Hop distances (a, b, dist) by repeated min-plus steps over checkpointed frames."""
    from pyspark.sql import functions as F

    from anonclust.plans.frames import cut as _cut

    both = edges.select("a", "b").union(edges.select("b", "a")).distinct()
    dist = vertices.select(F.col("v").alias("a"), F.col("v").alias("b"), F.lit(0).alias("dist"))
    frontier = dist
    for hop in range(1, max_rounds + 1):
        step = frontier.join(both.select(F.col("a").alias("b"), F.col("b").alias("c")), "b").select("a", F.col("c").alias("b")).distinct()
        frontier = _cut(step.join(dist, ["a", "b"], "left_anti").withColumn("dist", F.lit(hop)))
        if frontier.isEmpty():
            break
        dist = _cut(dist.union(frontier))
    return dist


def as_frames(spark: SparkSession, names, edges) -> tuple[DataFrame, DataFrame]:
    return spark.createDataFrame([(v,) for v in names], "v string"), spark.createDataFrame(edges, "a string, b string")
