"""Queries against DuckDB on the smallest tables."""

import os

import duckdb
import pytest

import __spark_entry__ as E
from anonclust import workloads

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def frames(spark, name):
    con = duckdb.connect()
    for t in TABLES:
        p = f"{SF}/{t}.parquet"
        con.sql(f"create view {t} as select * from '{p + '/*.parquet' if os.path.isdir(p) else p}'")
    return workloads.QUERIES[name](spark, SF).toPandas(), con.sql(workloads.ORACLES[name]).df()


def normal(df):
    cols = sorted(df.columns)
    out = df[cols].copy()
    for c in cols:
        out[c] = out[c].round(5).map(str) if out[c].dtype.kind == "f" else out[c].map(str)
    return out.sort_values(cols).reset_index(drop=True)


@pytest.mark.parametrize("name", sorted(workloads.ORACLES))
def test_matches_sql(spark, name):
    if not os.path.isdir(SF):
        pytest.skip("no tables here")
    got, want = frames(spark, name)
    assert normal(got).equals(normal(want))
    spark.catalog.clearCache()


@pytest.mark.parametrize("name", ["metric_customer_whole", "metric_part_whole"])
def test_every_row_has_its_pairs(spark, name):
    """Each row is at distance 0 of itself, so none may be left out."""
    got = workloads.QUERIES[name](spark, SF).select("a").distinct().count()
    assert got == spark.read.parquet(f"{SF}/{name.split('_')[1]}.parquet").count()


def test_bounds_of_rows_where_cells_are_snapped(spark, tmp_path):
    import numpy as np

    x = np.random.default_rng(3).random((5000, 2)) * [9000, 25]
    rows = [(k, float(round(a, 2)), int(b), "s") for k, (a, b) in enumerate(x)]
    spark.createDataFrame(rows, "c_custkey bigint, c_acctbal double, c_nationkey int, c_mktsegment string").write.parquet(f"{tmp_path}/customer.parquet")
    at = np.array([(a / 100, b) for _, a, b, _ in rows])
    dist = np.sort(np.round(np.sqrt(((at[:, None] - at[None]) ** 2).sum(-1)), 9), axis=1)
    got = {r.r: r for r in workloads.QUERIES["r_sweep_customer"](spark, str(tmp_path)).collect()}
    assert {r: x.t_lo for r, x in got.items()} == {r: round(float(dist[:, r - 1].max()), 6) for r in (2, 5, 10, 20)}
    assert all(x.factor_ok for x in got.values())
    row = workloads.QUERIES["gather_disjoint_customer"](spark, str(tmp_path)).first()
    assert row.min_size_ok and row.each_once and row.radius_ok and row.n_rows == 5000


def test_rounds_equal_the_sequential_walk(spark):
    import numpy as np

    from anonclust.operators import kernels as K
    from anonclust.plans import near

    points, m = workloads.customers(spark, SF)
    rows = points.orderBy("pid").collect()
    ids = [r.pid for r in rows]
    dist = m.matrix(np.array([r.num for r in rows]), np.zeros((len(rows), 0), object))
    _, by = K.open_centres(dist, 8.0, np.arange(len(ids)))
    got = {r.pid: r.center_pid for r in near.open_centres(points, m, 8.0).collect()}
    assert got == {ids[p]: ids[c] for p, c in enumerate(by)}
    kept = {r.pid for r in near.core(points, m, 8.0, 5).collect()}
    assert kept == {ids[p] for p in np.flatnonzero(K.core(dist, np.ones(len(ids), np.int64), 8.0, 5))}


def test_entry(spark):
    assert E.entry(spark).count() >= 0
    assert set(E.oracle_sql()) <= set(E.queries())


def test_null_policies(spark):
    from anonclust.functions import metric

    df = spark.createDataFrame([(1, 1.0, "a"), (2, None, "b"), (3, 2.0, None)], "id bigint, x double, c string")
    attributes = [metric.Attribute("x"), metric.Attribute("c")]
    with pytest.raises(metric.NullQuasiIdentifier):
        metric.build(df, attributes, pid="id")
    assert metric.build(df, attributes, pid="id", null_qi="drop")[0].count() == 1
    assert metric.build(df, attributes, pid="id", null_qi="category")[0].count() == 2


def test_orders_are_never_clustered_by_cells(spark, tmp_path, monkeypatch):
    """More than 1,500 different orders are solved as they are, like fewer are."""
    import datetime

    day = datetime.datetime(1995, 1, 1)
    rows = [(k, k * 7919 % 400000 / 1.0, day + datetime.timedelta(days=k * 31 % 2000), "x") for k in range(2200)]
    spark.createDataFrame(rows, "o_orderkey bigint, o_totalprice double, o_orderdate timestamp, o_orderpriority string").write.parquet(f"{tmp_path}/orders.parquet")
    made, plain = [], workloads.solvers.gather
    monkeypatch.setattr(workloads.solvers, "gather", lambda *a, **b: made.append(plain(*a, **b)) or made[0])
    assert tuple(workloads.QUERIES["gather_orders_price_date"](spark, str(tmp_path)).first()) == (True, True, True, True, 2200)
    assert made[0].bounds["snap_error"] == 0 and made[0].bounds["T_lo"] > 0 and made[0].bounds["factor"] in (2, 2.2)


def test_lower_bounds_meet_coincident_rows_once(spark, monkeypatch):
    from anonclust.functions import metric
    from anonclust.plans import near, scale

    df = spark.createDataFrame([(k, float(k % 20)) for k in range(2000)], "id bigint, x double")
    points, m = metric.build(df, [metric.Attribute("x")], pid="id")
    seen, plain = [], near.pairs
    monkeypatch.setattr(near, "pairs", lambda p, *a: seen.append(p.count()) or plain(p, *a))
    assert workloads._true_lo(scale.Clustering(points, m, points), 150) == 1.0 and seen and max(seen) == 20


def test_user_averages_are_worked_out_once(spark, tmp_path):
    """Sums in another order differ in their last bits, which would lose users when points are joined by value."""
    import datetime

    rows = [(k, datetime.datetime(2024, 1, 1, k % 24), k % 30, "view", k / 7) for k in range(600)]
    spark.createDataFrame(rows, "event_id bigint, ts timestamp, user_id bigint, event_type string, value double").write.parquet(f"{tmp_path}/events.parquet")
    seen, plain = [], workloads.solvers.gather
    try:
        workloads.solvers.gather = lambda points, *a: seen.append(points) or plain(points, *a)
        assert workloads.QUERIES["events_user_clusters"](spark, str(tmp_path)).first().n_rows == 30
    finally:
        workloads.solvers.gather = plain
    assert "Aggregate" not in seen[0]._jdf.queryExecution().optimizedPlan().toString()
