"""Baselines against exhaustive answers on small instances."""

import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from anonclust.functions import measure, metric
from anonclust.operators import baselines as B, kanon, kernels as K


def plane(n, seed):
    x = np.random.default_rng(seed).random((n, 2)) * 10
    return np.round(np.sqrt(((x[:, None] - x[None]) ** 2).sum(-1)), 9)


def best_location(dist, cost):
    n = len(dist)
    sets = itertools.chain.from_iterable(itertools.combinations(range(n), k) for k in range(1, n + 1))
    return min(cost[list(s)].sum() + dist[list(s)].min(axis=0).sum() for s in sets)


@pytest.mark.parametrize("seed", range(8))
def test_facility_location_is_within_its_factor(seed):
    dist = plane(9, seed)
    cost = np.random.default_rng(seed).random(9) * 12
    owner, bound = B.greedy_stars(dist, cost)
    total = dist[np.arange(9), owner].sum() + cost[np.unique(owner)].sum()
    best = best_location(dist, cost)
    assert bound <= best + 1e-9 and best - 1e-9 <= total <= B.GREEDY * best + 1e-9
    kept, none = B.greedy_stars(dist, cost, "0.3")
    assert (kept >= 0).sum() == K.need(9, "0.3") and none == 0.0


@pytest.mark.parametrize("seed", range(6))
def test_facilities_serve_half_of_r(seed):
    owner, _ = B.least_half(plane(25, seed), np.zeros(25), 5)
    assert np.unique(owner, return_counts=True)[1].min() >= 3
    with pytest.raises(K.Infeasible):
        B.least_half(plane(3, seed), np.zeros(3), 5)


@pytest.mark.parametrize("seed", range(8))
def test_capacities_are_kept_at_the_least_radius(seed):
    dist = plane(7, seed)
    radius, rows = B.capacitated(dist, np.ones(7, np.int64), 3, 3)
    centres = np.unique(K.farthest_first(dist, 3)[1])
    deals = [d for d in itertools.product(centres, repeat=7) if max(d.count(c) for c in centres) <= 3]
    assert radius == min(max(dist[p, c] for p, c in enumerate(d)) for d in deals)
    assert sorted(p for p, _, _, _ in rows) == list(range(7)) and max(dist[p, c] for p, c, _, _ in rows) <= radius


def test_capacities_split_weighted_places():
    dist = np.abs(np.subtract.outer([0.0, 1.0, 5.0], [0.0, 1.0, 5.0]))
    radius, rows = B.capacitated(dist, np.array([4, 1, 1]), 2, 3)
    assert sum(u for _, _, u, _ in rows) == 6 and radius == 5.0
    with pytest.raises(K.Infeasible):
        B.capacitated(dist, np.array([9, 1, 1]), 2, 3)


def test_partition_with_ties_and_few_rows(spark):
    rows = [(k, 7 if k < 40 else k, 0) for k in range(90)]
    out = kanon.partition(spark.createDataFrame(rows, "id int, x int, y int"), ["x", "y"], 5)
    held = {}
    for r in out.collect():
        held.setdefault(r.block, []).append(r.x)
    assert sum(map(len, held.values())) == 90 and min(map(len, held.values())) >= 5
    assert sum(7 in v for v in held.values()) == 1
    assert max(len(v) for v in held.values() if 7 not in v) < 10
    few = kanon.partition(spark.createDataFrame(rows[:3], "id int, x int, y int"), ["x", "y"], 5)
    assert few.select("block").distinct().count() == 1
    assert kanon.partition(spark.createDataFrame([], "id int, x int, y int"), ["x", "y"], 5).count() == 0


def test_order_statistics_are_exact(spark):
    rng = np.random.default_rng(3)
    values = sorted(float(v) for v in rng.integers(0, 40, 500))
    df = spark.createDataFrame([(v,) for v in rng.permutation(values).tolist()], "x double")
    assert measure.order_statistics(df, "x", [1, 250, 251, 500, 501]) == [values[0], values[249], values[250], values[499], None]


def test_edit_distances_and_their_bound(spark):
    df = spark.createDataFrame([(1, "kitten"), (2, "sitting"), (3, None)], "id int, t string")
    got = {(r.a, r.b): r.dist for r in metric.edit_pairs(df, "id", "t").collect()}
    assert len(got) == 9 and got[1, 2] == got[2, 1] == 3 and got[3, 1] == 6 and got[3, 3] == 0
    with pytest.raises(ValueError):
        metric.edit_pairs(df, "id", "t", bound=2)


def test_regions_of_equal_and_of_few_coordinates(spark):
    from anonclust.operators import solvers

    rows = [(k, float(0 if k < 400 else 2), float(k % 7)) for k in range(800)] + [(800, 1.0, 0.0), (801, 1.0, 1.0)]
    df = spark.createDataFrame(rows, "id bigint, x double, y double")
    points, m = metric.build(df, [metric.Attribute("x"), metric.Attribute("y")], pid="id")
    few = points.where("pid % 4 > 0 OR pid >= 800")
    for frame in (points, few):
        sizes = [x["count"] for x in solvers.regions(frame, 5, 40).groupBy("region").count().collect()]
        assert sum(sizes) == frame.count() and min(sizes) >= 5 and max(sizes) <= 80
    halves = points.where("pid < 300 OR (pid >= 400 AND pid < 700) OR pid >= 800")
    sizes = [x["count"] for x in solvers.regions(halves, 5).groupBy("region").count().collect()]
    assert sum(sizes) == 602 and min(sizes) >= 5 and max(sizes) < 300
    for cl in (solvers.rcellular(halves, m, 5), solvers.rcellular_outliers(halves, m, 5, "0.05")):
        assert cl.assign.count() == 602
        assert cl.assign.where("center_pid IS NOT NULL").groupBy("center_pid").count().agg({"count": "min"}).first()[0] >= 5


@pytest.mark.parametrize("eps", ["0", "0.1"])
def test_facility_location_of_the_whole_table(spark, eps):
    """More rows than a region had: the answer and the bound are those of one instance."""
    x = np.random.default_rng(5).random((320, 2)) * 60
    df = spark.createDataFrame([(k, float(a), float(b), float(k % 9) * 4) for k, (a, b) in enumerate(x)], "id bigint, x double, y double, f double")
    points, m = metric.build(df, [metric.Attribute("x"), metric.Attribute("y")], pid="id", open_cost=df["f"])
    dist = m.matrix(x, np.zeros((320, 0), object))
    owner, bound = B.greedy_stars(dist, np.arange(320) % 9 * 4.0, eps)
    cl = B.facility_location(points, m, eps)
    got = {r.pid: r for r in cl.assign.collect()}
    assert [got[p].center_pid for p in range(320)] == [None if c < 0 else c for c in owner]
    assert abs(cl.bounds["dual"] - bound) < 1e-6 and all(r.dist is None or abs(r.dist - dist[r.pid, r.center_pid]) < 1e-9 for r in got.values())


def test_facilities_that_only_pay_for_all(spark):
    df = spark.createDataFrame([(k, float(k)) for k in range(12)], "id bigint, x double")
    points, m = metric.build(df, [metric.Attribute("x")], pid="id", open_cost=F.lit(1e6))
    cl = B.facility_location(points, m)
    assert cl.assign.select("center_pid").distinct().count() == 1 and cl.assign.agg({"dist": "sum"}).first()[0] == 36.0


def test_greedy_regions_of_one_value(spark):
    """A value that most rows share is dealt over many regions, and still every group has k rows."""
    df = spark.createDataFrame([(k, 0 if k < 1900 else k % 7, "abc"[k % 3]) for k in range(2000)], "id bigint, x int, c string")
    made = kanon.greedy_suppress(df, "id", ["x", "c"], 5, 100).persist()
    assert made.count() == 2000 and kanon.verify(made, ["x", "c"], 5)
    assert made.groupBy("block").count().agg({"count": "max"}).first()[0] < 10
    sizes = made._jdf.queryExecution().logical().toString()
    assert "__rank" in sizes and "pmod" not in sizes


@pytest.mark.parametrize("seed", range(4))
def test_greedy_blocks_take_the_nearest_rows(seed):
    rows = np.random.default_rng(seed).integers(0, 3, (43, 3)).astype(str).astype(object)
    free, want = list(range(43)), []
    while len(free) >= 10:
        gap = [int((rows[free[0]] != rows[p]).sum()) for p in free]
        chosen = [free[i] for i in sorted(range(len(free)), key=lambda i: (gap[i], i))[:5]]
        want.append(chosen)
        free = [p for p in free if p not in chosen]
    assert kanon.greedy_blocks(rows, 5) == [*want, free]
