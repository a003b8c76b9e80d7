"""Frame plans against the kernels, and measures against plain recomputation."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from anonclust.functions import measure, metric, publish
from anonclust.operators import kernels as K, solvers
from anonclust.plans import exact, frames, near, scale


def instance(spark, n, seed, wide=60):
    """Points on a small grid, so that some coincide."""
    x = np.random.default_rng(seed).integers(0, wide, (n, 2)).astype(float)
    df = spark.createDataFrame([(k, float(a), float(b)) for k, (a, b) in enumerate(x)], "id bigint, x double, y double")
    points, m = metric.build(df, [metric.Attribute("x"), metric.Attribute("y")], pid="id")
    return points, m, x


def distances(x):
    return np.round(np.sqrt(((x[:, None] - x[None]) ** 2).sum(-1)), 9)


@pytest.mark.parametrize("n,r,seed", [(120, 4, 1), (90, 7, 2)])
def test_gather_as_frames(spark, n, r, seed):
    points, m, x = instance(spark, n, seed)
    dist = distances(x)
    T, _, _, lo = K.gather(dist, np.ones(n, np.int64), r)
    cl = exact.gather(points, m, r)
    assert cl.bounds["T_lo"] == lo and T - 1e-9 <= cl.bounds["T"] <= 1.1 * T + 1e-9
    got = cl.assign.collect()
    assert sorted(g.pid for g in got) == list(range(n))
    assert all(abs(g.dist - dist[g.pid, g.center_pid]) < 1e-9 and g.dist <= cl.bounds["T"] + 1e-9 for g in got)
    assert cl.assign.groupBy("center_pid").count().agg(F.min("count")).first()[0] >= r
    assert cl.bounds["T_failed"] is None or exact.attempt(exact.nodes_of(points, m), m, cl.bounds["T_failed"], r) is None


def test_a_guess_that_needs_the_flow(spark):
    """Two centres share what lies between them: the walk alone would starve one."""
    x = np.array([[0, 0], [4, 0], [2, 0], [2, 1], [2, -1], [-1, 0], [5, 0]], float)
    df = spark.createDataFrame([(k, float(a), float(b)) for k, (a, b) in enumerate(x)], "id bigint, x double, y double")
    points, m = metric.build(df, [metric.Attribute("x"), metric.Attribute("y")], pid="id")
    nodes = exact.nodes_of(points, m)
    got = exact.attempt(nodes, m, 2.3, 3)
    assert got.groupBy("center_cell").agg(F.sum("units").alias("n")).agg(F.min("n"), F.sum("n")).first()[0:2] == (3, 7)
    assert exact.attempt(nodes, m, 2.3, 4) is None and exact.attempt(nodes, m, 2.3, 3, k=1) is None


def test_disjoint_balls_as_frames(spark):
    points, m, x = instance(spark, 100, 3)
    lo = float(K.rth_distance(distances(x), np.ones(100, np.int64), 5).max())
    cl = exact.gather_disjoint(points, m, 5)
    assert cl.bounds["T_lo"] == lo and measure.max_radius(cl) <= 2 * lo + 1e-9
    assert cl.assign.groupBy("center_pid").count().agg(F.min("count")).first()[0] >= 5 and cl.assign.count() == 100


def test_coincident_rows_are_split_by_rank(spark):
    df = spark.createDataFrame([(k, 0.0 if k < 40 else 1.0) for k in range(50)], "id bigint, x double")
    points, m = metric.build(df, [metric.Attribute("x")], pid="id")
    cells = frames.cut(scale.snap(points, m, 0.0))
    first, second = sorted(c.cell for c in cells.collect())
    given = spark.createDataFrame([(first, second, 7, "flow"), (first, first, 33, "rest"), (second, second, 10, "flow")], "cell bigint, center_cell bigint, units bigint, how string")
    got = scale.spread(points, m, 0.0, cells, given)
    assert {(r.center_pid, r["count"]) for r in got.groupBy("center_pid").count().collect()} == {(first, 33), (second, 17)}


def test_bounds_of_cells_are_marked(spark):
    points, m, _ = instance(spark, 80, 4)
    cl = solvers.gather(points, m, 4, delta=5.0)
    assert cl.bounds["factor"] is None and cl.bounds["T_lo"] is None and cl.bounds["cells_T_lo"] >= 0 and measure.gather_certificate(cl) is None


def test_regional_sums_are_no_bound(spark):
    """Sixty points on a line and dear centres: the whole costs less than the regional duals together."""
    df = spark.createDataFrame([(k, float(k)) for k in range(60)], "id bigint, x double")
    points, m = metric.build(df, [metric.Attribute("x")], pid="id", open_cost=F.lit(1000.0))
    cl, whole = solvers.cellular(points, m, target=15), solvers.cellular(points, m)
    per = measure.region_certificates(cl).collect()
    assert len(per) == 4 and cl.bounds["dual"] is None and cl.bounds["factor"] is None and measure.certificate(cl) is None
    assert all(p.dual - 1e-6 <= p.cost <= 4 * p.dual for p in per)
    assert whole.bounds["factor"] == 4 and 1 <= measure.certificate(whole) <= 4 and measure.cellular(whole).first().cost < sum(p.dual for p in per)


def test_neighbour_bound_is_under_the_optimum(spark):
    for seed in range(3):
        points, m, x = instance(spark, 8, seed, 12)
        assert measure.neighbour_bound(points, m, 3) <= K.exact(distances(x), 3, "cellular") + 1e-6


def test_diameters_and_best_members(spark):
    points, m, x = instance(spark, 60, 6)
    dist = distances(x)
    cl = solvers.gather(points, m, 6)
    groups = {}
    for g in cl.assign.collect():
        groups.setdefault(g.center_pid, []).append(g.pid)
    assert {r.center_pid: round(r.diameter, 6) for r in measure.diameter(cl).collect()} == {c: round(dist[np.ix_(g, g)].max(), 6) for c, g in groups.items()}
    best = {r.center_pid: tuple(r.num) for r in publish.centres(cl, "best_member").collect()}
    for c, g in groups.items():
        far = dist[np.ix_(g, g)].max(axis=1)
        assert far[[tuple(x[p]) == best[c] for p in g]].min() == far.min()


def test_a_release_tells_radius_and_no_record(spark):
    points, m, _ = instance(spark, 70, 8)
    cl = solvers.gather(points, m, 5)
    out = publish.release(cl).persist()
    assert {r.radius for r in out.collect()} == {measure.max_radius(cl)}
    again = publish.release(cl)
    assert not {r.cluster_no for r in out.collect()} & {r.cluster_no for r in again.collect()}
    assert all(publish.audit_release(out, cl, 5).first())
    assert not publish.audit_release(out, cl, 50).first().size_ok
    assert not publish.audit_release(out.withColumn("radius", F.col("radius") / 2), cl, 5).first().radius_ok
    assert not publish.audit_release(out.withColumn("c_name", F.lit("x")), cl, 5, ["c_name"]).first().names_ok


def test_running_sums_of_a_hot_key(spark):
    df = spark.createDataFrame([(0 if k < 500 else k, k, k % 3) for k in range(520)], "key int, at int, w int").repartition(6)
    got = {(r.key, r["at"]): r.s for r in frames.running(df, "key", "at", "w", "s").collect()}
    total = 0
    for k in range(500):
        total += k % 3
        assert got[0, k] == total
    assert all(got[k, k] == k % 3 for k in range(500, 520)) and len(got) == 520


def test_components_of_frames(spark):
    edges = [(k, k + 1) for k in range(40)] + [(100, k) for k in range(101, 130)] + [(200, 201), (202, 201)]
    got = {r.node: r.root for r in frames.components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert got == {**{k: 0 for k in range(41)}, **{k: 100 for k in range(100, 130)}, **{k: 200 for k in range(200, 203)}}


def test_pairs_without_coordinates(spark):
    df = spark.createDataFrame([(k, "abc"[k % 3], "xy"[k % 2]) for k in range(30)], "id bigint, p string, q string")
    points, m = metric.build(df, [metric.Attribute("p"), metric.Attribute("q", weight=2.0)], "L1", pid="id")
    got = near.pairs(points, m, 1.0).collect()
    assert {(r.a, r.b) for r in got} == {(a, b) for a in range(30) for b in range(30) if (a % 3 != b % 3) + 2 * (a % 2 != b % 2) <= 1}


def test_coreset_covers_every_row(spark):
    points, m, x = instance(spark, 400, 11, 1000)
    kept, radius = solvers.coreset(points, m, 30)
    rows = kept.collect()
    spots = np.array([r.num for r in rows])
    assert len(rows) <= 30 and sum(r.wt for r in rows) == 400
    assert np.sqrt(((x[:, None] - spots[None]) ** 2).sum(-1)).min(axis=1).max() <= radius + 1e-9


def test_the_metric_of_a_function(spark):
    df = spark.createDataFrame([(k, float(k * k)) for k in range(6)], "id bigint, x double")
    pairs = metric.function_pairs(df, "id", "x", lambda a, b: (a - b).abs())
    assert pairs.count() == 36 and tuple(metric.broken_axioms(pairs).first()) == (0, 0, 0, 0)
    assert metric.broken_axioms(metric.function_pairs(df, "id", "x", lambda a, b: a - b)).first().sign > 0
    with pytest.raises(ValueError):
        metric.function_pairs(df, "id", "x", lambda a, b: a - b, bound=3)


def test_loss_and_table_functions(spark):
    from anonclust.functions import table_functions

    df = spark.createDataFrame([(1, 0.0, "a"), (1, 5.0, "a"), (2, 10.0, "b"), (2, 10.0, "c")], "g int, x double, c string")
    assert abs(measure.loss(df, "g", ["x"], ["c"]).first().loss - (0.5 / 2 * 2 + 0.5 / 2 * 2) / 4) < 1e-9
    table_functions.register(spark)
    assert spark.sql("SELECT * FROM formula_edges('1 2; -1', 7)").count() == 2 * (1 + 10) + 3
    assert [r.guess for r in spark.sql("SELECT * FROM guess_ladder(1.0D, 0.5D)").collect()] == [1.0, 1.5, 2.25, 3.375, 4.0]
    assert spark.sql("SELECT * FROM neighbour_cells(CAST(NULL AS DOUBLE), 1.0D, 1.0D)").count() == 0


def test_visits_of_cells_are_never_broadcast(spark):
    """Each row visits nine cells, so the side is larger than its table says; sent to the driver, it fills it."""
    points, m, _ = instance(spark, 50, 1)
    plan = near.pairs(points, m, 2.0)._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" not in plan and "SortMergeJoin" in plan


def test_largest_rth_of_uneven_points(spark):
    rng = np.random.default_rng(9)
    x = np.round(np.vstack([rng.random((300, 2)), rng.random((60, 2)) * 40, [[90.0, 0.0]] * 3]), 3)
    df = spark.createDataFrame([(k, float(a), float(b)) for k, (a, b) in enumerate(x)], "id bigint, x double, y double")
    points, m = metric.build(df, [metric.Attribute("x"), metric.Attribute("y")], pid="id")
    dist = np.sort(distances(x), axis=1)
    nodes = exact.nodes_of(points, m)
    for r in (1, 2, 3, 4, 20):
        assert near.largest_rth(nodes, m, r) == dist[:, r - 1].max()
        lo = dist[:, r - 1].max()
        assert exact.dense_everywhere(points, m, lo, r) and (not lo or not exact.dense_everywhere(points, m, lo * 0.99, r))


def test_dense_points_are_told_by_cells(spark, monkeypatch):
    """Only points of thin cells are compared with others."""
    rows = [(k, k % 50 / 50, k // 50 / 50) for k in range(2500)] + [(2500, 9.0, 9.0), (2501, 9.5, 9.0)]
    points, m = metric.build(spark.createDataFrame(rows, "id bigint, x double, y double"), [metric.Attribute("x"), metric.Attribute("y")], pid="id")
    asked, plain = [], near.pairs
    monkeypatch.setattr(near, "pairs", lambda p, m, rho, seekers=None: asked.append(seekers.count()) or plain(p, m, rho, seekers))
    assert not exact.dense_everywhere(points, m, 2.0, 3) and asked and max(asked) < 100


def test_only_distances_to_centres_are_worked_out(spark, monkeypatch):
    points, m, _ = instance(spark, 400, 2, 200)
    nodes, made, plain = exact.nodes_of(points, m), [], near.pairs
    monkeypatch.setattr(near, "pairs", lambda p, m, rho, seekers=None: made.append(seekers is not None and seekers.count()) or plain(p, m, rho, seekers))
    assert exact.attempt(nodes, m, 60.0, 3) is not None and all(0 < n < 40 for n in made)


def test_parts_of_a_walk_equal_the_whole(spark, monkeypatch):
    points, m, x = instance(spark, 300, 5)
    _, by = K.open_centres(distances(x), 7.0, np.arange(300))
    monkeypatch.setattr(near, "FIRST", 20)
    assert sorted(r.pid for r in near.walk_points(points, m, 7.0).collect()) == sorted({int(c) for c in by})


def test_flows_of_many_groups_equal_those_of_few(spark, monkeypatch):
    points, m, _ = instance(spark, 150, 7)
    nodes = exact.nodes_of(points, m)
    few = [exact.attempt(nodes, m, T, 6) is None for T in (9.0, 11.0, 14.0, 20.0)]
    monkeypatch.setattr(exact, "GROUPS", 1)
    assert [exact.attempt(nodes, m, T, 6) is None for T in (9.0, 11.0, 14.0, 20.0)] == few


def test_wide_points_by_tiles(spark, monkeypatch):
    x = np.random.default_rng(4).random((90, 12))
    x[50:] = x[:40] + 0.001
    df = spark.createDataFrame([(k, [float(v) for v in row], "ab"[k % 2]) for k, row in enumerate(x)], "id bigint, v array<double>, c string")
    monkeypatch.setattr(near, "TILE", (16, 32))
    for norm in ("L2", "L1", "Linf"):
        points, m = metric.build(df, [metric.Attribute("v"), metric.Attribute("c", weight=0.5)], norm, pid="id", vec_dims=12)
        dist = m.matrix(x, np.array([["ab"[k % 2]] for k in range(90)], object))
        got = {(r.a, r.b): r.dist for r in near.pairs(points, m, 1.2).collect()}
        assert set(got) == {(int(a), int(b)) for a, b in zip(*np.nonzero(dist <= 1.2 + 1e-9))} and all(abs(d - dist[k]) < 1e-8 for k, d in got.items())
        assert abs(near.largest_rth(points, m, 4) - np.sort(dist, axis=1)[:, 3].max()) < 1e-8


def test_rounded_equals_round_and_pairs_need_little_of_it(spark):
    """The cheap form has the same bits, halves, edges and large values included, and pairs under rho aren't rounded to be found."""
    rng = np.random.default_rng(11)
    x = np.concatenate([rng.random(20000) * 10.0 ** rng.integers(-9, 9, 20000), (rng.integers(0, 10**6, 5000) + 0.5) / 1e6, (rng.integers(0, 10**6, 5000) + 0.5) / 1e9, rng.integers(0, 10**9, 5000) / 1e9, [0.0, -0.3, 9999.9999999995, 1e4, 1e15, 1e300, float("inf")]])
    df = spark.createDataFrame([(float(v),) for v in x], "x double")
    for digits in (6, 9):
        assert df.where(~metric.rounded(F.col("x"), digits).eqNullSafe(F.round("x", digits))).count() == 0
    for norm, rho in (("L2", 0.3), ("L1", 0.5), ("Linf", 0.2)):
        rows = [(k, [round(float(a), 1), round(float(b), 1)], ["u" if k % 3 else None], 1) for k, (a, b) in enumerate(rng.random((150, 2)) * 2)]
        points, m = spark.createDataFrame(rows, "pid bigint, num array<double>, cat array<string>, wt bigint"), metric.Metric(norm, 2, (0.1,))
        dist = m.matrix(np.array([r[1] for r in rows]), np.array([r[2] for r in rows], object))
        got = near.pairs(points, m, rho)
        assert {(r.a, r.b, r.dist) for r in got.collect()} == {(int(a), int(b), dist[a, b]) for a, b in zip(*np.nonzero(dist <= rho + 1e-9))}
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert "Join Inner" in plan and "<= 0.2)" in plan


def test_categories_that_differ_leave_less_for_the_coordinates(spark):
    """Under L1 all sets of categories that may differ are joined apart: the pairs are those of the matrix, each once."""
    rng = np.random.default_rng(12)
    rows = [(k, [round(float(a), 2), round(float(b), 2)], [["u", "v", None][k % 3], ["x", None, "z", "\0"][k // 7 % 4]], 1) for k, (a, b) in enumerate(rng.random((120, 2)) * 8)]
    points, m = spark.createDataFrame(rows, "pid bigint, num array<double>, cat array<string>, wt bigint"), metric.Metric("L1", 2, (5.0, 2.0))
    dist = m.matrix(np.array([r[1] for r in rows]), np.array([r[2] for r in rows], object))
    for rho, joins in ((6.0, 3), (1.0, 1), (2.0, 2)):
        got = near.pairs(points, m, rho)
        assert sorted((r.a, r.b, r.dist) for r in got.collect()) == [(int(a), int(b), dist[a, b]) for a, b in zip(*np.nonzero(dist <= rho + 1e-9))]
        assert got._jdf.queryExecution().optimizedPlan().toString().count("Join Inner") == joins


def test_widths_of_cells_are_counted_in_one_pass(spark):
    rng = np.random.default_rng(13)
    rows = [(k, [float(a), float(b)], ["uv"[k % 2], None if k % 5 else "x"], 1 + k % 2) for k, (a, b) in enumerate(rng.normal(0, 3, (300, 2)))]
    points = spark.createDataFrame(rows, "pid bigint, num array<double>, cat array<string>, wt bigint")
    for norm in ("L2", "L1", "Linf"):
        m = metric.Metric(norm, 2, (5.0, 2.0))
        counts = near.thin_counts(points, m, 0.3, 5, 8)
        assert counts == [near.thin(points, m, 0.3 * 2**j, 5).count() for j in range(8)] and counts[0] > counts[-1]


def test_bound_of_uneven_texts_takes_few_rounds(spark, monkeypatch):
    """Sizes, languages and sources as documents have them, some of them rare: few joins, and an end if more points than sought at once are rare."""
    rng = np.random.default_rng(14)
    size = np.log1p(np.floor(np.exp(rng.normal(7, 1.5, 1500))))
    lang, source = rng.choice(["en", "de", "fr"], 1500, p=[0.6, 0.3, 0.1]).tolist(), [f"src{k}" for k in rng.geometric(0.3, 1500) % 12]
    rows = [(k, float(s), lang[k], f"rare{k % 9}" if k < 27 else source[k]) for k, s in enumerate(size)]
    points, m = metric.build(spark.createDataFrame(rows, "id bigint, size double, lang string, source string"), [metric.Attribute("size"), metric.Attribute("lang", weight=2.0), metric.Attribute("source")], "L1", pid="id")
    dist = np.sort(m.matrix(size.reshape(-1, 1), np.array([[x[2], x[3]] for x in rows], object)), axis=1)
    nodes, asked, plain = exact.nodes_of(points, m), [], near.pairs
    monkeypatch.setattr(near, "pairs", lambda p, m, rho, *more: asked.append(rho) or plain(p, m, rho, *more))
    assert near.largest_rth(nodes, m, 5) == dist[:, 4].max() and len(asked) <= 4
    monkeypatch.setattr(near, "LEVELS", 3)
    monkeypatch.setattr(near, "SCARCE", 2)
    monkeypatch.setattr(near, "FEW", 2)
    for r in (2, 5):
        assert near.largest_rth(nodes, m, r) == dist[:, r - 1].max()
    # many points that lack neighbours of their own source are sought just beyond its weight, not at twice the width
    monkeypatch.setattr(near, "MEETINGS", 0)
    asked.clear()
    assert near.largest_rth(nodes, m, 5) == dist[:, 4].max() > 1.0 and any(1.0 < x < 1.1 for x in asked)
    got = {x.pid: x.rth for x in near.rth_distance(points, m, 5).collect()}
    assert sorted(got.values()) == sorted(dist[:, 4].tolist())


def test_radii_of_a_search_stop_just_beyond_categories():
    m = metric.Metric("L1", 1, (2.0, 1.0))
    steps = [0.5]
    while steps[-1] < 6:
        steps.append(near._wider(m, steps[-1], 0.01))
    assert all(a < b for a, b in zip(steps, steps[1:])) and {1.01, 2.01, 3.01} <= set(steps)
    assert near._wider(metric.Metric("L1", 1, (1e6,)), 1e6, 1e-12) > 1e6 and near._wider(metric.Metric("L2", 1, (2.0,)), 1.5, 0.01) == 3.0


def test_cost_of_coincident_points_is_that_of_the_smallest_id(spark):
    rows = [(5, [1.0, 2.0], ["u"], 1, 5.0), (3, [1.0, 2.0], ["u"], 2, 7.0), (4, [1.0, 2.0], [None], 1, 1.0), (9, [-0.0, 2.0], ["u"], 1, 2.0), (8, [0.0, 2.0], ["u"], 1, 3.0)]
    points = spark.createDataFrame(rows, "pid bigint, num array<double>, cat array<string>, wt bigint, open_cost double")
    cells = scale.snap(points, metric.Metric("L2", 2, (1.0,)))
    assert sorted((x.cell, x.num, x.cat, x.wt, x.open_cost) for x in cells.collect()) == [(3, [1.0, 2.0], ["u"], 3, 7.0), (4, [1.0, 2.0], [None], 1, 1.0), (8, [0.0, 2.0], ["u"], 2, 3.0)]
    assert "SortAggregate" not in cells._jdf.queryExecution().executedPlan().toString()
