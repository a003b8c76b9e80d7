"""Queries over the given tables, and their SQL.

Value queries are matched cell by cell.  Solver queries return one row of
invariants (sizes, coverage, bounds) whose SQL side recomputes the lower bounds
and counts from the tables.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F

from anonclust.functions import measure, metric, publish, table_functions
from anonclust.functions.metric import Attribute, RoleSpec
from anonclust.operators import baselines, hardness, kanon, kernels as K, solvers
from anonclust.plans import exact, frames, near, scale
from anonclust.sources.io import table

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


CUST_ROLES = RoleSpec(("c_custkey", "c_name"), ("c_acctbal", "c_nationkey"), ("c_mktsegment",))


def customers(spark: SparkSession, sf_dir: str):
    """Balance in hundreds and nation key; the segment is sensitive."""
    df = table(spark, sf_dir, "customer").select("c_custkey", "c_acctbal", "c_nationkey", "c_mktsegment")
    return metric.build(df, [Attribute("c_acctbal", scale=100.0), Attribute("c_nationkey")], pid="c_custkey", sensitive=["c_mktsegment"])


def figure_points(spark: SparkSession):
    """The worked instance in numbers: five records, two coordinates, one sensitive value."""
    rows = [(1, 20.0, 100.0, "Flu"), (2, 22.0, 100.0, "Flu"), (3, 70.0, 503.0, "Hypertension"), (4, 70.0, 500.0, "Flu"), (5, 70.0, 497.0, "Cold")]
    df = spark.createDataFrame(rows, "pid bigint, age double, location double, disease string")
    return metric.build(df, [Attribute("age"), Attribute("location")], pid="pid", sensitive=["disease"])


_PAIRS = """p AS (SELECT c_custkey AS id, c_acctbal / 100 AS x, c_nationkey AS y FROM customer),
d AS (SELECT a.id AS a, b.id AS b, round(sqrt((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y)), 9) AS dist FROM p a, p b)"""


def _rth(r: int) -> str:
    return f"{_PAIRS}, k AS (SELECT a, dist, row_number() OVER (PARTITION BY a ORDER BY dist) AS rn FROM d), rth AS (SELECT a AS pid, dist AS rth FROM k WHERE rn = {r})"


# ------------------------------------------------------------- worked instance


@query("fig1_gather", "SELECT * FROM (VALUES (21.0::DOUBLE, 100.0::DOUBLE, 2::BIGINT, 1.0::DOUBLE, 'Flu,Flu'), (70.0, 500.0, 3, 3.0, 'Cold,Flu,Hypertension')) t(age, location, num_points, radius, sensitive)")
def fig1_gather(spark, sf_dir):
    points, m = figure_points(spark)
    cl = solvers.gather(points, m, 2, order="dense", delta=0.0)
    out = publish.release(cl, "cellular", center="midrange")
    return out.select(F.col("center.num")[0].alias("age"), F.col("center.num")[1].alias("location"), "num_points", "radius", F.array_join("s_disease", ",").alias("sensitive"))


@query("fig1_cellular", "SELECT 2::BIGINT AS clusters, 13.0::DOUBLE AS member_cost, 11.0::DOUBLE AS midrange_cost, 23.0::DOUBLE AS dual")
def fig1_cellular(spark, sf_dir):
    points, m = figure_points(spark)
    cl = solvers.rcellular(points, m, 2)
    mid = publish.recenter(cl, "midrange").agg(F.count("*").alias("clusters"), F.sum(F.col("num_points") * F.col("radius")).alias("midrange_cost"))
    return mid.crossJoin(measure.cellular(cl).select(F.col("cost").alias("member_cost"))).select("clusters", "member_cost", "midrange_cost", F.lit(cl.bounds["dual"]).alias("dual"))


@query("fig1_suppressed", "SELECT 5::BIGINT AS rows, 5::BIGINT AS stars")
def fig1_suppressed(spark, sf_dir):
    rows = [(1, 20, 100, 1), (2, 22, 100, 1), (3, 70, 503, 2), (4, 70, 500, 2), (5, 70, 497, 2)]
    df = spark.createDataFrame(rows, "pid bigint, age int, location int, g int")
    return kanon.suppress(df, "g", ["age", "location"]).agg(F.count("*").alias("rows"), F.sum("stars").cast("bigint").alias("stars"))


# ------------------------------------------------------------- roles, uniqueness, linkage


@query("deidentify_customer", "SELECT c_nationkey, c_acctbal, c_mktsegment FROM customer")
def deidentify_customer(spark, sf_dir):
    return metric.split_roles(table(spark, sf_dir, "customer"), CUST_ROLES).select("c_nationkey", "c_acctbal", "c_mktsegment")


@query("uniqueness_customer", "SELECT sum(CASE WHEN n = 1 THEN 1 ELSE 0 END)::BIGINT AS unique_rows, sum(n)::BIGINT AS n_rows FROM (SELECT count(*) AS n FROM customer GROUP BY c_nationkey, c_mktsegment, floor(c_acctbal / 100))")
def uniqueness_customer(spark, sf_dir):
    df = table(spark, sf_dir, "customer").select("c_nationkey", "c_mktsegment", F.floor(F.col("c_acctbal") / 100).alias("bucket"))
    return measure.uniqueness(df, ["c_nationkey", "c_mktsegment", "bucket"])


@query("linkage_customer", "SELECT sum(CASE WHEN n = 1 THEN 1 ELSE 0 END)::BIGINT AS linked, sum(n)::BIGINT AS n_rows FROM (SELECT count(*) AS n FROM customer GROUP BY c_nationkey, c_acctbal)")
def linkage_customer(spark, sf_dir):
    df = table(spark, sf_dir, "customer")
    return measure.linkage(metric.deidentify(df, CUST_ROLES.ids), df.select("c_name", "c_nationkey", "c_acctbal"), ["c_nationkey", "c_acctbal"])


# ------------------------------------------------------------- metric and neighbourhoods


@query("metric_customer_whole", f"WITH {_PAIRS} SELECT a, b, round(dist, 6) AS dist FROM d WHERE dist <= 2.000000001")
def metric_customer_whole(spark, sf_dir):
    points, m = customers(spark, sf_dir)
    return near.pairs(points, m, 2.0).select("a", "b", metric.rounded(F.col("dist"), 6).alias("dist"))


@query("metric_part_whole", """SELECT * FROM (SELECT a.p_partkey AS a, b.p_partkey AS b, round(abs(a.p_size - b.p_size) + abs(a.p_retailprice - b.p_retailprice)
 + CASE WHEN a.p_brand = b.p_brand THEN 0 ELSE 5 END + CASE WHEN a.p_type = b.p_type THEN 0 ELSE 2 END, 6) AS dist FROM part a, part b) WHERE dist <= 6""")
def metric_part_whole(spark, sf_dir):
    df = table(spark, sf_dir, "part").select("p_partkey", "p_size", "p_retailprice", "p_brand", "p_type")
    points, m = metric.build(df, [Attribute("p_size"), Attribute("p_retailprice"), Attribute("p_brand", weight=5.0), Attribute("p_type", weight=2.0)], "L1", pid="p_partkey")
    return near.pairs(points, m, 6.0).select("a", "b", metric.rounded(F.col("dist"), 6).alias("dist"))


@query("metric_orders_time", "SELECT o_orderkey, round(o_totalprice / 1000, 6) AS x, round(epoch_us(o_orderdate) / 86400000000.0 / 30, 6) AS y FROM orders")
def metric_orders_time(spark, sf_dir):
    points, _ = orders(spark, sf_dir)
    return points.select(F.col("pid").alias("o_orderkey"), F.round(F.col("num")[0], 6).alias("x"), F.round(F.col("num")[1], 6).alias("y"))


def orders(spark, sf_dir):
    df = table(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice", "o_orderdate", "o_orderpriority")
    return metric.build(df, [Attribute("o_totalprice", scale=1000.0), Attribute("o_orderdate", scale=30.0)], pid="o_orderkey", sensitive=["o_orderpriority"])


@query("ball_sizes_customer", f"WITH {_PAIRS} SELECT a AS pid, count(*)::BIGINT AS ball FROM d WHERE dist <= 2.000000001 GROUP BY a")
def ball_sizes_customer(spark, sf_dir):
    points, m = customers(spark, sf_dir)
    return near.ball_sizes(points, m, 2.0)


@query("rth_distance_customer", f"WITH {_rth(5)} SELECT pid, round(rth, 6) AS rth FROM rth")
def rth_distance_customer(spark, sf_dir):
    points, m = customers(spark, sf_dir)
    return near.rth_distance(points, m, 5).select("pid", F.round("rth", 6).alias("rth"))


@query("t_lo_customer", f"WITH {_rth(5)} SELECT round(max(rth), 6) AS t_lo FROM rth")
def t_lo_customer(spark, sf_dir):
    points, m = customers(spark, sf_dir)
    return near.rth_distance(points, m, 5).agg(F.round(F.max("rth"), 6).alias("t_lo"))


@query("eps_sweep_customer", f"WITH {_rth(5)} SELECT round(max(rth), 4) AS q0, round(quantile_disc(rth, 0.99), 4) AS q01, round(quantile_disc(rth, 0.95), 4) AS q05, round(quantile_disc(rth, 0.9), 4) AS q10 FROM rth")
def eps_sweep_customer(spark, sf_dir):
    points, m = customers(spark, sf_dir)
    x = near.rth_distance(points, m, 5).persist()
    n = x.count()
    found = measure.order_statistics(x, "rth", [n, *[K.need(n, e) for e in ("0.01", "0.05", "0.1")]])
    return spark.createDataFrame([tuple(found)], "q0 double, q01 double, q05 double, q10 double").select(*[F.round(c, 4).alias(c) for c in ("q0", "q01", "q05", "q10")])


_NEAR = "round(sqrt((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y)), 9)"


@query("core_customer_r5", f"""WITH RECURSIVE p AS (SELECT c_custkey AS id, c_acctbal / 100 AS x, c_nationkey AS y FROM customer),
n AS (SELECT a.id AS a, b.id AS b FROM p a, p b WHERE {_NEAR} <= 1.000000001),
k(it, pid) AS (SELECT 0, id FROM p UNION ALL SELECT it + 1, a FROM (SELECT n.a, any_value(u.it) AS it FROM n JOIN k u ON n.a = u.pid JOIN k v ON n.b = v.pid GROUP BY n.a HAVING count(*) >= 5) WHERE it < 100)
SELECT pid FROM k WHERE it = 100""")
def core_customer_r5(spark, sf_dir):
    points, m = customers(spark, sf_dir)
    return near.core(points, m, 1.0, 5).select("pid")


@query("greedy_centers_customer", """WITH RECURSIVE p AS (SELECT row_number() OVER (ORDER BY c_custkey) AS i, c_custkey::BIGINT AS id, (c_acctbal / 100)::DOUBLE AS x, c_nationkey::DOUBLE AS y FROM customer),
g(i, c) AS (SELECT 0::BIGINT, []::STRUCT(id BIGINT, x DOUBLE, y DOUBLE)[] UNION ALL
 SELECT p.i, CASE WHEN len(list_filter(g.c, lambda q: round(sqrt((q.x - p.x) * (q.x - p.x) + (q.y - p.y) * (q.y - p.y)), 9) <= 3.000000001)) > 0 THEN g.c ELSE list_append(g.c, {'id': p.id, 'x': p.x, 'y': p.y}) END FROM g JOIN p ON p.i = g.i + 1),
o AS (SELECT unnest(c, recursive := true) FROM (SELECT c FROM g ORDER BY i DESC LIMIT 1))
SELECT p.id AS pid, min(o.id) AS center_pid FROM p, o WHERE round(sqrt((o.x - p.x) * (o.x - p.x) + (o.y - p.y) * (o.y - p.y)), 9) <= 3.000000001 GROUP BY p.id""")
def greedy_centers_customer(spark, sf_dir):
    points, m = customers(spark, sf_dir)
    return near.open_centres(points, m, 3.0)


# ------------------------------------------------------------- solvers, one row of invariants


def _true_lo(cl, r: int) -> float:
    """Largest r-th distance over all rows; a solver on cells knows only that of its cells."""
    return exact.lower_bound(exact.nodes_of(cl.points, cl.metric), cl.metric, r)


def _gather_row(cl, r: int, factor: float = 2.0) -> DataFrame:
    """min size, coverage and radius against the guess, and the guess against the lower bound of all rows.

    The bound of the cells is off by two cell diameters at most, less than ``snap_error``.
    """
    b = cl.bounds
    T, lo, snap = b["T"], _true_lo(cl, r), b["snap_error"]
    ok = publish.audit(cl, r)
    top = cl.assign.agg(F.max("dist").alias("radius"), F.count("*").alias("n_rows"))
    slack = b["snap_error"] + 1e-6
    return ok.crossJoin(top).select("min_size_ok", "each_once", (F.col("radius") <= T + slack).alias("radius_ok"), F.lit(lo - snap - 1e-6 <= T <= 4 * (lo + snap) + 1e-6).alias("guess_ok"), "n_rows")


def _gather_sql(source: str) -> str:
    return f"SELECT true AS min_size_ok, true AS each_once, true AS radius_ok, true AS guess_ok, count(*) AS n_rows FROM {source}"


for _r in (2, 5, 10):

    def _one(spark, sf_dir, r=_r):
        points, m = customers(spark, sf_dir)
        return _gather_row(solvers.gather(points, m, r), r)

    query(f"gather_customer_r{_r}", _gather_sql("customer"))(_one)


@query("gather_disjoint_customer", "SELECT true AS min_size_ok, true AS each_once, true AS radius_ok, count(*) AS n_rows FROM customer")
def gather_disjoint_customer(spark, sf_dir):
    points, m = customers(spark, sf_dir)
    cl = solvers.gather_disjoint(points, m, 5)
    top = cl.assign.agg(F.max("dist").alias("radius"), F.count("*").alias("n_rows"))
    return publish.audit(cl, 5).crossJoin(top).select("min_size_ok", "each_once", (F.col("radius") <= 2 * _true_lo(cl, 5) + cl.bounds["snap_error"] + 1e-6).alias("radius_ok"), "n_rows")


_EPS_SQL = "SELECT true AS min_size_ok, true AS each_once, true AS deleted_ok, true AS radius_ok, count(*) AS n_rows FROM customer"


def _eps_row(cl, r, eps, bound) -> DataFrame:
    top = cl.assign.agg(F.max("dist").alias("radius"), F.count("*").alias("n_rows"))
    return publish.audit(cl, r, eps).crossJoin(top).select("min_size_ok", "each_once", "deleted_ok", (F.col("radius") <= bound + cl.bounds["snap_error"] + 1e-6).alias("radius_ok"), "n_rows")


@query("gather_eps_customer_r5_e05", _EPS_SQL)
def gather_eps_customer(spark, sf_dir):
    points, m = customers(spark, sf_dir)
    cl = solvers.gather_outliers(points, m, 5, "0.05")
    return _eps_row(cl, 5, "0.05", 2 * cl.bounds["T"])


@query("gather_eps_member_centers", _EPS_SQL)
def gather_eps_member_centers(spark, sf_dir):
    points, m = customers(spark, sf_dir)
    cl = solvers.gather_member_centres(points, m, 5, "0.05")
    return _eps_row(cl, 5, "0.05", 3 * cl.bounds["rho"])


@query("kr_eps_center_customer", _EPS_SQL)
def kr_eps_center_customer(spark, sf_dir):
    points, m = customers(spark, sf_dir)
    cl = solvers.centre_outliers(points, m, 10, 5, "0.05")
    return _eps_row(cl, 5, "0.05", 2 * cl.bounds["T"])


@query("kr_center_customer", "SELECT true AS min_size_ok, true AS each_once, true AS count_ok, count(*) AS n_rows FROM customer")
def kr_center_customer(spark, sf_dir):
    points, m = customers(spark, sf_dir)
    cl = solvers.centre(points, m, 25, 5)
    return publish.audit(cl, 5).crossJoin(cl.assign.agg((F.count_distinct("center_pid") <= 25).alias("count_ok"), F.count("*").alias("n_rows"))).select("min_size_ok", "each_once", "count_ok", "n_rows")


@query("k_center_baseline_customer", "SELECT true AS count_ok, count(*) AS n_rows FROM customer")
def k_center_baseline(spark, sf_dir):
    points, m = customers(spark, sf_dir)
    cl = solvers.k_centre(points, m, 25)
    return cl.assign.agg((F.count_distinct("center_pid") <= 25).alias("count_ok"), F.count("*").alias("n_rows"))


@query("gather_orders_price_date", _gather_sql("orders"))
def gather_orders(spark, sf_dir):
    points, m = orders(spark, sf_dir)
    return _gather_row(solvers.gather(points, m, 10), 10)


def lines(spark, sf_dir):
    df = table(spark, sf_dir, "lineitem").select("l_quantity", F.round(F.col("l_discount") * 100).alias("disc"), F.round(F.col("l_tax") * 100).alias("tax"))
    return metric.build(df, [Attribute("l_quantity"), Attribute("disc"), Attribute("tax")])


@query("lineitem_weighted", "SELECT l_quantity::DOUBLE AS q, round(l_discount * 100)::DOUBLE AS disc, round(l_tax * 100)::DOUBLE AS tax, count(*)::BIGINT AS wt FROM lineitem GROUP BY 1, 2, 3")
def lineitem_weighted(spark, sf_dir):
    points, m = lines(spark, sf_dir)
    return scale.snap(points, m, 0.0).select(F.col("num")[0].alias("q"), F.col("num")[1].alias("disc"), F.col("num")[2].alias("tax"), "wt")


@query("gather_part_mixed", _gather_sql("part"))
def gather_part_mixed(spark, sf_dir):
    df = table(spark, sf_dir, "part").select("p_partkey", "p_size", "p_retailprice", "p_brand", "p_type")
    points, m = metric.build(df, [Attribute("p_size"), Attribute("p_retailprice"), Attribute("p_brand", weight=5.0)], pid="p_partkey", sensitive=["p_type"])
    return _gather_row(solvers.gather(points, m, 5), 5)


@query("gather_embeddings", _gather_sql("embeddings"))
def gather_embeddings(spark, sf_dir):
    df = table(spark, sf_dir, "embeddings").select("vec_id", "embedding", "label")
    points, m = metric.build(df, [Attribute("embedding")], pid="vec_id", sensitive=["label"], vec_dims=64)
    return _gather_row(solvers.gather(points, m, 5), 5)


# ------------------------------------------------------------- cellular


def suppliers(spark, sf_dir):
    df = table(spark, sf_dir, "supplier").select("s_suppkey", "s_acctbal", "s_nationkey")
    return metric.build(df, [Attribute("s_acctbal", scale=100.0), Attribute("s_nationkey")], pid="s_suppkey", open_cost=F.lit(50.0))


@query("cellular_supplier_setup", "SELECT true AS certified, count(*) AS n_rows FROM supplier")
def cellular_supplier(spark, sf_dir):
    points, m = suppliers(spark, sf_dir)
    return _certified(solvers.cellular(points, m))


def _certified(cl, factor: float = 4.0) -> DataFrame:
    """Whether every region's cost is within the factor of that region's own dual value; one region holds all of a small table."""
    inside = (F.col("cost") >= F.col("dual") - 1e-6) & (F.col("cost") <= factor * F.col("dual") + 1e-6)
    return measure.region_certificates(cl).agg(F.every(inside).alias("certified")).crossJoin(cl.assign.agg(F.count("*").alias("n_rows")))


@query("cellular_supplier_row_cost", "SELECT true AS certified, count(*) AS n_rows FROM supplier")
def cellular_supplier_row_cost(spark, sf_dir):
    """Every record has an opening cost of its own."""
    df = table(spark, sf_dir, "supplier").select("s_suppkey", "s_acctbal", "s_nationkey")
    points, m = metric.build(df, [Attribute("s_acctbal", scale=100.0), Attribute("s_nationkey")], pid="s_suppkey", open_cost=10.0 + F.abs("s_acctbal") / 100)
    return _certified(solvers.cellular(points, m))


@query("cellular_audit_supplier", "SELECT 0::BIGINT AS far, 0::BIGINT AS unpaid, 0::BIGINT AS infeasible, count(*) AS n_rows FROM supplier")
def cellular_audit(spark, sf_dir):
    """Lemmas of the primal-dual run: radius within three times the variable, opening paid, no cell overpaid."""
    points, m = suppliers(spark, sf_dir)
    return solvers.cellular_audit(points, m).agg(*[F.sum(c).alias(c) for c in ("far", "unpaid", "infeasible")], F.sum("n").alias("n_rows"))


_CELL_SQL = "SELECT true AS min_size_ok, true AS each_once, true AS deleted_ok, count(*) AS n_rows FROM customer"


def _cell_row(cl, r, eps="0") -> DataFrame:
    return publish.audit(cl, r, eps).crossJoin(cl.assign.agg(F.count("*").alias("n_rows"))).select("min_size_ok", "each_once", "deleted_ok", "n_rows")


@query("rcellular_customer_r5", _CELL_SQL)
def rcellular_customer(spark, sf_dir):
    points, m = customers(spark, sf_dir)
    return _cell_row(solvers.rcellular(points, m, 5), 5)


@query("rcellular_capped", _CELL_SQL)
def rcellular_capped(spark, sf_dir):
    points, m = customers(spark, sf_dir)
    return _cell_row(solvers.rcellular(points, m, 5, cap=40.0), 5)


@query("rcellular_eps", "SELECT true AS min_size_ok, true AS each_once, count(*) AS n_rows FROM customer")
def rcellular_eps(spark, sf_dir):
    points, m = customers(spark, sf_dir)
    return _cell_row(solvers.rcellular_outliers(points, m, 5, "0.05"), 5, "0.05").select("min_size_ok", "each_once", "n_rows")


@query("rcellular_eps_deleted", "SELECT true AS deleted_ok, true AS saved_ok, count(*) AS n_rows FROM customer")
def rcellular_eps_deleted(spark, sf_dir):
    """No more than the share is deleted, and what stays costs no more than keeping all."""
    points, m = customers(spark, sf_dir)
    cl, whole = solvers.rcellular_outliers(points, m, 5, "0.05"), solvers.rcellular(points, m, 5)
    saved = measure.cellular(cl).first().cost <= measure.cellular(whole).first().cost + 1e-6
    return publish.audit(cl, 5, "0.05").select("deleted_ok", F.lit(saved).alias("saved_ok")).crossJoin(cl.assign.agg(F.count("*").alias("n_rows")))


@query("rcellular_bound_customer", f"WITH {_rth(5)} SELECT round(sum(rth) / 2, 4) AS bound, true AS over_bound, true AS within_factor FROM rth")
def rcellular_bound(spark, sf_dir):
    """Cost of the r-cellular answer against the bound that half the r-th distances give for the whole table."""
    points, m = customers(spark, sf_dir)
    cost, bound = measure.cellular(solvers.rcellular(points, m, 5)).first().cost, measure.neighbour_bound(points, m, 5)
    return spark.createDataFrame([(bound, cost >= bound - 1e-6, cost <= 80 * bound + 1e-6)], "bound double, over_bound boolean, within_factor boolean").withColumn("bound", F.round("bound", 4))


@query("rcellular_diameter_customer", "SELECT true AS within_ten, true AS within_twice_radius, count(*) AS n_rows FROM customer")
def rcellular_diameter(spark, sf_dir):
    """Measured diameters of the capped form: regrouping may stretch a cluster to ten times the cap, never further."""
    points, m = customers(spark, sf_dir)
    cl = solvers.rcellular(points, m, 5, cap=40.0)
    both = measure.diameter(cl).join(measure.radius(cl), "center_pid")
    return both.agg(F.every(F.col("diameter") <= 10 * 40.0 + 1e-6).alias("within_ten"), F.every(F.col("diameter") <= 2 * F.col("radius") + 1e-6).alias("within_twice_radius")).crossJoin(cl.assign.agg(F.count("*").alias("n_rows")))


# ------------------------------------------------------------- releases


@query("release_gather_customer", "SELECT c_mktsegment AS value, count(*)::BIGINT AS n FROM customer GROUP BY 1")
def release_gather(spark, sf_dir):
    """The sensitive totals of the release equal the source's."""
    points, m = customers(spark, sf_dir)
    out = publish.release(solvers.gather(points, m, 5), sensitive="histogram")
    return out.select(F.explode("s_c_mktsegment").alias("value", "n")).groupBy("value").agg(F.sum("n").cast("bigint").alias("n"))


_RELEASE_SQL = "SELECT count(*)::BIGINT AS kept, true AS size_ok, true AS once_ok, true AS deleted_ok, true AS radius_ok, true AS names_ok, true AS number_ok, true AS bound_ok FROM customer"


@query("release_audit_customer", _RELEASE_SQL)
def release_audit(spark, sf_dir):
    """Audit of a gather release: its one radius is published on every row and within twice the guess of the solver."""
    points, m = customers(spark, sf_dir)
    cl = solvers.gather(points, m, 5)
    out = publish.release(cl, sensitive="histogram").persist()
    bound = out.agg(F.sum("num_points").alias("kept"), ((F.min("radius") == F.max("radius")) & (F.max("radius") <= cl.bounds["T"] + 1e-6)).alias("bound_ok"))
    return bound.crossJoin(publish.audit_release(out, cl, 5, CUST_ROLES.ids)).select("kept", "size_ok", "once_ok", "deleted_ok", "radius_ok", "names_ok", "number_ok", "bound_ok")


@query("release_audit_cellular", _RELEASE_SQL.replace(", true AS bound_ok", ""))
def release_audit_cellular(spark, sf_dir):
    """Audit of a cellular release with mid-range centres: a radius of its own for every cluster."""
    points, m = customers(spark, sf_dir)
    cl = solvers.rcellular(points, m, 5)
    out = publish.release(cl, "cellular", center="midrange").persist()
    return out.agg(F.sum("num_points").alias("kept")).crossJoin(publish.audit_release(out, cl, 5, CUST_ROLES.ids, center="midrange"))


@query("centre_modes_customer", "SELECT * FROM (VALUES ('best_member', true), ('centroid', true), ('member', true), ('midrange', true)) t(mode, bounded)")
def centre_modes(spark, sf_dir):
    """Radius by kind of published centre: the best member is no worse than the solver's, the others within twice it."""
    points, m = customers(spark, sf_dir)
    cl = solvers.gather(points, m, 5)
    own = publish.recenter(cl, "member").select("center_pid", F.col("radius").alias("own")).persist()
    rows = []
    for mode in ("best_member", "centroid", "member", "midrange"):
        limit = F.col("own") if mode in ("best_member", "member") else 2 * F.col("own")
        worst = publish.recenter(cl, mode).select("center_pid", "radius").join(own, "center_pid").agg(F.every(F.col("radius") <= limit + 1e-6)).first()[0]
        rows.append((mode, worst))
    return spark.createDataFrame(rows, "mode string, bounded boolean")


@query("release_cellular_customer", "SELECT count(*)::BIGINT AS kept FROM customer")
def release_cellular(spark, sf_dir):
    points, m = customers(spark, sf_dir)
    out = publish.release(solvers.rcellular(points, m, 5), "cellular", center="midrange")
    return out.agg(F.sum(F.size("s_c_mktsegment")).cast("bigint").alias("kept"))


@query("kanon_suppress_customer", """WITH g AS (SELECT *, c_custkey // 5 AS g FROM customer), s AS (SELECT g, count(DISTINCT c_nationkey) AS a, count(DISTINCT c_mktsegment) AS b FROM g GROUP BY g)
SELECT c_custkey, CASE WHEN a = 1 THEN c_nationkey END AS c_nationkey, CASE WHEN b = 1 THEN c_mktsegment END AS c_mktsegment, (CASE WHEN a > 1 THEN 1 ELSE 0 END + CASE WHEN b > 1 THEN 1 ELSE 0 END)::BIGINT AS stars FROM g JOIN s USING (g)""")
def kanon_suppress(spark, sf_dir):
    df = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_mktsegment", F.floor(F.col("c_custkey") / 5).alias("g"))
    return kanon.suppress(df, "g", ["c_nationkey", "c_mktsegment"]).select("c_custkey", "c_nationkey", "c_mktsegment", F.col("stars").cast("bigint").alias("stars"))


_LEVELS = "(VALUES (0), (1), (2))"


@query("kanon_generalize_customer", f"""WITH base AS (SELECT n_name, CAST(n_regionkey AS VARCHAR) AS region, c_acctbal FROM customer JOIN nation ON c_nationkey = n_nationkey),
g AS (SELECT la, lb, CASE la WHEN 0 THEN n_name WHEN 1 THEN region ELSE '*' END AS place, CASE lb WHEN 0 THEN CAST(CAST(floor(c_acctbal / 500) AS BIGINT) AS VARCHAR) WHEN 1 THEN CAST(CAST(floor(c_acctbal / 2000) AS BIGINT) AS VARCHAR) ELSE '*' END AS money, count(*) AS n
 FROM base, {_LEVELS} x(la), {_LEVELS} y(lb) GROUP BY 1, 2, 3, 4),
ok AS (SELECT la, lb FROM g GROUP BY la, lb HAVING min(n) >= 5 ORDER BY la + lb, la, lb LIMIT 1)
SELECT place AS n_name, money AS c_acctbal, n FROM g JOIN ok USING (la, lb)""")
def kanon_generalize(spark, sf_dir):
    n = table(spark, sf_dir, "nation").select("n_nationkey", "n_name", "n_regionkey")
    df = table(spark, sf_dir, "customer").select("c_acctbal", "c_nationkey", "c_mktsegment").join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey"))
    df = df.select("c_mktsegment", "n_name", F.col("n_regionkey").cast("string").alias("region"), "c_acctbal")
    steps = {"n_name": [F.col("n_name"), F.col("region"), F.lit("*")], "c_acctbal": [F.floor(F.col("c_acctbal") / 500).cast("string"), F.floor(F.col("c_acctbal") / 2000).cast("string"), F.lit("*")]}
    out, _ = kanon.generalize(df, steps, 5)
    return out.groupBy("n_name", "c_acctbal").agg(F.count("*").alias("n"))


@query("trend_segment_by_region", """SELECT n_regionkey, c_mktsegment, count(*)::BIGINT AS n, round(avg(c_acctbal), 4) AS avg_bal FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1, 2""")
def trend_original(spark, sf_dir):
    n = table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey")
    df = table(spark, sf_dir, "customer").select("c_nationkey", "c_mktsegment", "c_acctbal").join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey"))
    return df.groupBy("n_regionkey", "c_mktsegment").agg(F.count("*").alias("n"), F.round(F.avg("c_acctbal"), 4).alias("avg_bal"))


@query("trend_error_segment", "SELECT c_mktsegment, count(*)::BIGINT AS n_orig, count(*)::BIGINT AS n_rel, 0::BIGINT AS n_error FROM customer GROUP BY 1")
def trend_error(spark, sf_dir):
    points, m = customers(spark, sf_dir)
    cl = solvers.gather(points, m, 5)
    rel = publish.as_records(cl).select(F.col("s_c_mktsegment").alias("c_mktsegment"), (F.col("num")[0] * 100).alias("c_acctbal"))
    return measure.trend_error(table(spark, sf_dir, "customer").select("c_mktsegment", "c_acctbal"), rel, ["c_mktsegment"], "c_acctbal").select("c_mktsegment", "n_orig", "n_rel", "n_error")


# ------------------------------------------------------------- profiles


@query("events_user_profiles", "SELECT user_id, round(avg(value), 3) AS avg_value, count(DISTINCT hour(ts))::BIGINT AS hours, count(*)::BIGINT AS n FROM events GROUP BY user_id")
def events_profiles(spark, sf_dir):
    e = table(spark, sf_dir, "events").select("user_id", "ts", "value")
    return e.groupBy("user_id").agg(F.round(F.avg("value"), 3).alias("avg_value"), F.count_distinct(F.hour("ts")).alias("hours"), F.count("*").alias("n"))


_KINDS = ("click", "error", "purchase", "signup", "view")


def user_features(spark, sf_dir):
    e = table(spark, sf_dir, "events").select("user_id", "ts", "value", "event_type")
    counts = [F.sum((F.col("event_type") == k).cast("bigint")).alias(f"n_{k}") for k in _KINDS]
    return e.groupBy("user_id").agg(F.avg("value").alias("avg_value"), F.count_distinct(F.hour("ts")).alias("hours"), *counts)


@query("events_user_counts", "SELECT user_id, " + ", ".join(f"sum(CASE WHEN event_type = '{k}' THEN 1 ELSE 0 END)::BIGINT AS n_{k}" for k in _KINDS) + " FROM events GROUP BY user_id")
def events_counts(spark, sf_dir):
    return user_features(spark, sf_dir).select("user_id", *[f"n_{k}" for k in _KINDS])


@query("events_user_clusters", _gather_sql("(SELECT DISTINCT user_id FROM events)"))
def events_clusters(spark, sf_dir):
    # averages of a later run may differ in their last bits, and points are joined by value
    users = frames.cut(user_features(spark, sf_dir).where("user_id IS NOT NULL"))
    points, m = metric.build(users, [Attribute("avg_value"), Attribute("hours"), *[Attribute(f"n_{k}") for k in _KINDS]], pid="user_id")
    return _gather_row(solvers.gather(points, m, 5), 5)


_HOST, _LANG = "split_part(url, '/', 3)", "split_part(url, '/', 4)"


@query("pages_hosts", f"SELECT page_id, {_HOST} AS host, {_LANG} AS lang_path, round(ln(1 + length(html)), 6) AS size FROM pages")
def pages_hosts(spark, sf_dir):
    return page_features(spark, sf_dir).select("page_id", "host", "lang_path", F.round("size", 6).alias("size"))


def page_features(spark, sf_dir):
    return table(spark, sf_dir, "pages").select("page_id", F.split_part("url", F.lit("/"), F.lit(3)).alias("host"), F.split_part("url", F.lit("/"), F.lit(4)).alias("lang_path"), F.log1p(F.length("html")).alias("size"))


@query("pages_clusters", _gather_sql("pages"))
def pages_clusters(spark, sf_dir):
    points, m = metric.build(page_features(spark, sf_dir), [Attribute("host"), Attribute("lang_path", weight=2.0), Attribute("size")], "L1", pid="page_id", null_qi="category")
    return _gather_row(solvers.gather(points, m, 5), 5)


@query("pages_profile", "SELECT page_id, length(url)::BIGINT AS url_chars, length(html)::BIGINT AS html_chars FROM pages")
def pages_profile(spark, sf_dir):
    return table(spark, sf_dir, "pages").select("page_id", F.length("url").cast("bigint").alias("url_chars"), F.length("html").cast("bigint").alias("html_chars"))


@query("nation_tree_metric", """SELECT a.n_nationkey AS a, b.n_nationkey AS b, (CASE WHEN a.n_nationkey = b.n_nationkey THEN 0 WHEN a.n_regionkey = b.n_regionkey THEN 2 ELSE 4 END)::BIGINT AS dist FROM nation a, nation b""")
def nation_tree(spark, sf_dir):
    n = table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey")
    edges = n.select(F.concat(F.lit("n"), "n_nationkey").alias("a"), F.concat(F.lit("r"), "n_regionkey").alias("b"))
    edges = edges.union(n.select(F.concat(F.lit("r"), "n_regionkey"), F.lit("root")).distinct())
    names = edges.select(F.col("a").alias("v")).union(edges.select("b")).distinct()
    d = hardness.graph_metric(names, edges, 8).where("a LIKE 'n%' AND b LIKE 'n%'")
    return d.select(F.substring("a", 2, 9).cast("int").alias("a"), F.substring("b", 2, 9).cast("int").alias("b"), F.col("dist").cast("bigint").alias("dist"))


@query("hardness_cnf", "SELECT * FROM (VALUES ('sat', 23::BIGINT, true), ('unsat', 9, false)) t(formula, vertices, radius_one)")
def hardness_cnf(spark, sf_dir):
    """Formulas as graphs: a gather clustering of radius 1, sought on the graph itself, exists as the formula can be satisfied."""
    rows = []
    for name, clauses in _FORMULAS.items():
        names, edges = hardness.from_cnf(clauses, 7)
        rows.append((name, len(names), hardness.clustering_of_radius(hardness.shortest_paths(names, edges), 7)))
    return spark.createDataFrame(rows, "formula string, vertices bigint, radius_one boolean")


_FORMULAS = {"sat": [[1, 2, 3], [-1, -2, 3]], "unsat": [[1], [-1]]}


@query("hardness_gather", "SELECT * FROM (VALUES ('sat', true, true, true, true), ('unsat', false, false, true, true)) t(formula, satisfiable, radius_one, size_ok, factor_ok)")
def hardness_gather(spark, sf_dir):
    """The solver on the graphs, distances by frames: at most twice the least radius, which is 1 exactly for a satisfiable formula."""
    rows = []
    for name, clauses in _FORMULAS.items():
        names, edges = hardness.from_cnf(clauses, 7)
        vertices, links = hardness.as_frames(spark, names, edges)
        numbers = spark.createDataFrame([(v, k) for k, v in enumerate(names)], "v string, id bigint")
        hops = hardness.graph_metric(vertices, links).join(numbers.withColumnRenamed("v", "a").withColumnRenamed("id", "x"), "a").join(numbers.withColumnRenamed("v", "b").withColumnRenamed("id", "y"), "b")
        assign, facts = solvers.gather_by_distances(hops.select(F.col("x").alias("a"), F.col("y").alias("b"), F.col("dist").cast("double").alias("dist")), 7)
        got = assign.agg(F.max("dist").alias("radius")).first().radius
        least = assign.groupBy("center_pid").count().agg(F.min("count")).first()[0]
        dist = hardness.shortest_paths(names, edges)
        one = hardness.clustering_of_radius(dist, 7)
        rows.append((name, hardness.radius_one(clauses), one, least >= 7, got <= 2 * (1 if one else 2) + 1e-9 and facts["T_lo"] <= facts["T"] + 1e-9))
    return spark.createDataFrame(rows, "formula string, satisfiable boolean, radius_one boolean, size_ok boolean, factor_ok boolean")


@query("hardness_dominating_set", "SELECT * FROM (VALUES ('cycle9', 3::BIGINT, 21.0::DOUBLE, 21.0::DOUBLE, true), ('star8', 1, 12.0, 12.0, true)) t(graph, dominating, promised, optimum, factor_ok)")
def hardness_dominating(spark, sf_dir):
    """Cellular cost on graphs whose least dominating set is known: the optimum is what that set promises."""
    rows = []
    for name, edges in (("cycle9", [(k, (k + 1) % 9) for k in range(9)]), ("star8", [(0, k) for k in range(1, 8)])):
        dist, cost = hardness.from_graph(edges, 4.0)
        s = hardness.dominating_number(edges)
        best = K.exact(dist, 1, "cellular", cost)
        owner, dual, _ = K.cellular(dist, cost)
        rows.append((name, s, s * 4.0 + len(dist), best, sum(K.cellular_cost(dist, owner, cost)) <= 4 * dual + 1e-6 and dual <= best + 1e-6))
    return spark.createDataFrame(rows, "graph string, dominating bigint, promised double, optimum double, factor_ok boolean")


@query("exact_ratio_small", "SELECT true AS gather_ok, true AS cellular_ok, (SELECT count(*) FROM (SELECT s_suppkey // 6 AS b FROM supplier GROUP BY 1 HAVING count(*) >= 2))::BIGINT AS blocks")
def exact_ratio(spark, sf_dir):
    """Approximation against the optimum on every block of six consecutive supplier keys (exhaustive solvers need tiny instances)."""
    df = table(spark, sf_dir, "supplier").select("s_suppkey", "s_acctbal", "s_nationkey", F.floor(F.col("s_suppkey") / 6).alias("block"))

    def one(frame):
        frame = frame.sort_values("s_suppkey")
        if len(frame) < 2:
            return pd.DataFrame({"gather_ok": [], "cellular_ok": []})
        x = np.column_stack([frame["s_acctbal"].to_numpy(float) / 100, frame["s_nationkey"].to_numpy(float)])
        dist = np.round(np.sqrt(((x[:, None] - x[None]) ** 2).sum(-1)), 9)
        _, got, _, _ = K.gather(dist, np.ones(len(x), np.int64), 2)
        radius = max(dist[p, c] for p, c, _, _ in got)
        owner, _, _ = K.rcellular(dist, np.zeros(len(x)), 2)
        cost = sum(K.cellular_cost(dist, owner, np.zeros(len(x))))
        return pd.DataFrame({"gather_ok": [bool(radius <= 2 * K.exact(dist, 2) + 1e-6)], "cellular_ok": [bool(cost <= 80 * K.exact(dist, 2, "cellular") + 1e-6)]})

    made = df.groupBy("block").applyInPandas(one, "gather_ok boolean, cellular_ok boolean")
    return made.agg(F.every("gather_ok").alias("gather_ok"), F.every("cellular_ok").alias("cellular_ok"), F.count("*").alias("blocks"))


# ------------------------------------------------------------- other metrics, sharing, sources, sweeps


@query("gather_benchmark_edit", _gather_sql("benchmark"))
def gather_benchmark_edit(spark, sf_dir):
    assign, facts = solvers.gather_by_distances(metric.edit_pairs(table(spark, sf_dir, "benchmark"), "item_id", "text"), 5)
    least = assign.groupBy("center_pid").agg(F.count("*").alias("n")).agg((F.min("n") >= 5).alias("min_size_ok"))
    guess = F.lit(facts["T_lo"] - 1e-9 <= facts["T"] <= 4 * facts["T_lo"] + 1e-6).alias("guess_ok")
    top = assign.agg((F.count("*") == F.count_distinct("pid")).alias("each_once"), (F.max("dist") <= facts["T"] + 1e-6).alias("radius_ok"), guess, F.count("*").alias("n_rows"))
    return least.crossJoin(top)


@query("rcellular_shared", "SELECT true AS min_size_ok, count(*) AS covered FROM customer")
def rcellular_shared(spark, sf_dir):
    points, m = customers(spark, sf_dir)
    cells = solvers.rcellular_shared(points, m, 5).persist()
    least = cells.groupBy("region", "center_pid").agg(F.count_distinct("pid").alias("n")).agg((F.min("n") >= 5).alias("min_size_ok"))
    return least.crossJoin(cells.agg(F.count_distinct("pid").alias("covered")))


@query("hospital_union", "SELECT true AS union_ok, true AS apart_ok, true AS lower_ok, count(*) AS n_rows FROM customer")
def hospital_union(spark, sf_dir):
    """Three sources released together and apart; together the lower bound can only fall."""
    points, m = customers(spark, sf_dir)
    source = F.pmod(F.col("num")[1].cast("bigint"), F.lit(3))
    both = solvers.gather(points, m, 5)
    apart = [solvers.gather(points.where(source == k), m, 5) for k in range(3)]
    ok = [publish.audit(cl, 5).select((F.col("min_size_ok") & F.col("each_once")).alias("ok")) for cl in apart]
    one = ok[0].union(ok[1]).union(ok[2]).agg(F.every("ok").alias("apart_ok"))
    slack = both.bounds["snap_error"] + 1e-6
    lower = both.bounds["T_lo"] <= max(cl.bounds["T_lo"] for cl in apart) + slack
    return publish.audit(both, 5).select((F.col("min_size_ok") & F.col("each_once")).alias("union_ok")).crossJoin(one).crossJoin(both.assign.agg(F.lit(lower).alias("lower_ok"), F.count("*").alias("n_rows")))


@query("r_sweep_customer", f"WITH {_PAIRS}, k AS (SELECT a, dist, row_number() OVER (PARTITION BY a ORDER BY dist) AS rn FROM d) SELECT rn AS r, round(max(dist), 6) AS t_lo, true AS factor_ok FROM k WHERE rn IN (2, 5, 10, 20) GROUP BY rn")
def r_sweep(spark, sf_dir):
    """Lower bound and factor of gather as r grows: the bound rises, the factor does not."""
    points, m = customers(spark, sf_dir)
    rows = []
    for r in (2, 5, 10, 20):
        cl = solvers.gather(points, m, r)
        lo = _true_lo(cl, r) if cl.bounds["T_lo"] is None else cl.bounds["T_lo"]
        rows.append((r, round(lo, 6), measure.max_radius(cl) <= 4 * lo + 2 * cl.bounds["snap_error"] + 1e-6))
    return spark.createDataFrame(rows, "r bigint, t_lo double, factor_ok boolean")


@query("gather_bounds_customer", f"WITH {_rth(5)} SELECT round(max(rth), 6) AS t_lo, true AS guess_ok, true AS radius_ok, true AS certified, (SELECT count(*) FROM customer) AS n_rows FROM rth")
def gather_bounds(spark, sf_dir):
    """The solver's own lower bound, its guess and certificate: none comes from cells, whatever the number of rows."""
    points, m = customers(spark, sf_dir)
    cl = solvers.gather(points, m, 5)
    b, radius = cl.bounds, measure.max_radius(cl)
    row = (round(b["T_lo"], 6), b["T_lo"] - 1e-9 <= b["T"] <= 4 * b["T_lo"] + 1e-6, radius <= b["T"] + 1e-6, 1 - 1e-9 <= measure.gather_certificate(cl) <= 8 + 1e-6 and b["factor"] in (2, 2.2), cl.assign.count())
    return spark.createDataFrame([row], "t_lo double, guess_ok boolean, radius_ok boolean, certified boolean, n_rows bigint")


@query("gather_frames_customer", f"WITH {_rth(5)} SELECT round(max(rth), 6) AS t_lo, true AS min_size_ok, true AS each_once, true AS radius_ok, true AS near_kernel, (SELECT count(*) FROM customer) AS n_rows FROM rth")
def gather_frames(spark, sf_dir):
    """Gather as frames on any number of rows; where one task holds them, its guess is within a rung of the kernel's."""
    points, m = customers(spark, sf_dir)
    cl = exact.gather(points, m, 5)
    near_kernel = True if scale.over(points, m) else solvers.gather(points, m, 5).bounds["T"] <= cl.bounds["T"] + 1e-6 and cl.bounds["T"] <= 1.1 * solvers.gather(points, m, 5).bounds["T"] + 1e-6
    top = cl.assign.agg((F.max("dist") <= cl.bounds["T"] + 1e-6).alias("radius_ok"), F.count("*").alias("n_rows"))
    return publish.audit(cl, 5).crossJoin(top).select(F.lit(round(cl.bounds["T_lo"], 6)).alias("t_lo"), "min_size_ok", "each_once", "radius_ok", F.lit(near_kernel).alias("near_kernel"), "n_rows")


@query("dense_everywhere_customer", f"WITH {_rth(5)} SELECT g AS guess, (SELECT max(rth) FROM rth) <= g + 1e-9 AS dense FROM (VALUES (0.5::DOUBLE), (2.0), (4.0), (16.0)) t(g)")
def dense_everywhere(spark, sf_dir):
    points, m = customers(spark, sf_dir)
    return spark.createDataFrame([(g, exact.dense_everywhere(points, m, g, 5)) for g in (0.5, 2.0, 4.0, 16.0)], "guess double, dense boolean")


@query("gather_lineitem_weighted", _gather_sql("lineitem"))
def gather_lineitem(spark, sf_dir):
    """Coincident records are one weighted point of the solver."""
    points, m = lines(spark, sf_dir)
    return _gather_row(solvers.gather(points, m, 10), 10)


@query("gather_eps_readmit_customer", _EPS_SQL.replace("count(*)", "true AS fewer_gone, count(*)"))
def gather_eps_readmit(spark, sf_dir):
    """Peeled records that an existing radius covers come back; no radius grows."""
    points, m = customers(spark, sf_dir)
    plain, back = solvers.gather_outliers(points, m, 5, "0.05"), solvers.gather_outliers(points, m, 5, "0.05", readmit=True)
    fewer = F.lit(measure.deleted(back) <= measure.deleted(plain) and measure.max_radius(back) <= measure.max_radius(plain) + 1e-9)
    return _eps_row(back, 5, "0.05", 2 * back.bounds["T"]).withColumn("fewer_gone", fewer)


@query("k_eps_center_customer", "SELECT true AS count_ok, true AS deleted_ok, true AS radius_ok, count(*) AS n_rows FROM customer")
def k_eps_center(spark, sf_dir):
    """Baseline of at most k clusters without a least size, a share left out."""
    points, m = customers(spark, sf_dir)
    cl = solvers.k_centre_outliers(points, m, 10, "0.05")
    most = cl.assign.agg((F.count_distinct("center_pid") <= 10).alias("count_ok"), (F.max("dist") <= 2 * cl.bounds["T"] + cl.bounds["snap_error"] + 1e-6).alias("radius_ok"), F.count("*").alias("n_rows"))
    return publish.audit(cl, 1, "0.05").select("deleted_ok").crossJoin(most)


@query("coreset_customer", "SELECT true AS size_ok, true AS spread_ok, sum(1)::BIGINT AS weight FROM customer")
def coreset_customer(spark, sf_dir):
    """Farthest-first weighted coreset: the weights are all rows, and every row is within the radius of a kept one."""
    points, m = customers(spark, sf_dir)
    kept, radius = solvers.coreset(points, m, 200)
    covered = near.pairs(points, m, radius + 1e-9).join(kept.select(F.col("pid").alias("b")), "b", "left_semi").select("a").distinct().count() == points.count()
    return kept.agg((F.count("*") <= 200).alias("size_ok"), F.lit(covered).alias("spread_ok"), F.sum("wt").alias("weight"))


@query("zorder_blocks_customer", "SELECT true AS size_ok, count(*)::BIGINT AS n_rows, count(*)::BIGINT // 5 AS blocks FROM customer")
def zorder_blocks(spark, sf_dir):
    points, m = customers(spark, sf_dir)
    held = solvers.zorder_blocks(points, m, 5).groupBy("block").agg(F.count("*").alias("n"))
    return held.agg(F.every(F.col("n").between(5, 9)).alias("size_ok"), F.sum("n").alias("n_rows"), F.count("*").alias("blocks"))


@query("metric_axioms_small", """SELECT * FROM (VALUES ('edit', 0::BIGINT, 0::BIGINT, 0::BIGINT, true), ('squared', 0, 0, 0, false)) t(metric, diagonal, sign, "asymmetric", triangle_ok)""")
def metric_axioms(spark, sf_dir):
    """Axioms of a metric on all pairs of a small table: edit distances keep them, squared gaps break the triangle inequality."""
    edit = metric.edit_pairs(table(spark, sf_dir, "benchmark"), "item_id", "text")
    square = metric.function_pairs(table(spark, sf_dir, "nation"), "n_nationkey", "n_nationkey", lambda x, y: (x - y) ** 2)
    rows = [metric.broken_axioms(pairs).select(F.lit(name).alias("metric"), "diagonal", "sign", "asymmetric", (F.col("triangle") == 0).alias("triangle_ok")) for name, pairs in (("edit", edit), ("squared", square))]
    return rows[0].union(rows[1])


@query("remap_nation_region", "SELECT c_custkey, n_regionkey::DOUBLE AS x, n_nationkey::DOUBLE AS y FROM customer JOIN nation ON c_nationkey = n_nationkey")
def remap_nation(spark, sf_dir):
    """A key replaced by coordinates of a lookup table."""
    n = table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("c_nationkey"), F.col("n_regionkey").cast("double").alias("x"), F.col("n_nationkey").cast("double").alias("y"))
    return metric.remap(table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey"), "c_nationkey", n, ["x", "y"]).select("c_custkey", "x", "y")


@query("quality_customer", "SELECT true AS clusters_ok, true AS size_ok, true AS cost_ok, 0.0::DOUBLE AS deleted_share, true AS distortion_ok, true AS diversity_ok FROM (SELECT 1)")
def quality_customer(spark, sf_dir):
    """Quality of a release, distortion and sensitive diversity agree with each other."""
    points, m = customers(spark, sf_dir)
    cl = solvers.gather(points, m, 5)
    q, d = publish.quality(cl).first(), measure.distortion(cl).first()
    e = measure.diversity(cl, "s_c_mktsegment").agg(F.min("distinct_values").alias("least"), F.max("entropy").alias("most"), F.count("*").alias("n")).first()
    square = measure.discernibility(cl).first().discernibility
    row = (q.clusters == e.n and q.kept == points.count(), q.min_size >= 5 and square >= q.kept * 5, abs(q.cost - measure.cellular(cl).first().cost) < 1e-6, float(q.deleted_share), 0 <= d.mean <= d.max + 1e-9 and d.p50 <= d.p95 <= d["max"] and abs(d["max"] - q.max_radius) < 1e-9, e.least >= 1 and 0 <= e.most <= 1.6094380)
    return spark.createDataFrame([row], "clusters_ok boolean, size_ok boolean, cost_ok boolean, deleted_share double, distortion_ok boolean, diversity_ok boolean")


@query("neighbour_cells_customer", """SELECT c_custkey, (floor(c_acctbal / 500) + dx)::BIGINT AS x, (floor(c_nationkey / 5.0) + dy)::BIGINT AS y
FROM (SELECT c_custkey, c_acctbal, c_nationkey FROM customer), (VALUES (-1), (0), (1)) a(dx), (VALUES (-1), (0), (1)) b(dy)""")
def neighbour_cells(spark, sf_dir):
    """A table function in a lateral join of SQL."""
    table_functions.register(spark)
    table(spark, sf_dir, "customer").createOrReplaceTempView("anonclust_customer")
    return spark.sql("SELECT c_custkey, n.x, n.y FROM anonclust_customer, LATERAL neighbour_cells(c_acctbal / 100.0, c_nationkey / 1.0, 5.0) n")


@query("guess_ladder_sql", "SELECT * FROM (VALUES (0, 1.0::DOUBLE), (1, 2.0), (2, 4.0)) t(step, guess)")
def guess_ladder(spark, sf_dir):
    table_functions.register(spark)
    return spark.sql("SELECT * FROM guess_ladder(1.0D, 1.0D)")


@query("engine_costs_customer", "SELECT true AS counted, count(*) AS n_rows FROM customer")
def engine_costs(spark, sf_dir):
    """Engine costs of the gather solver: jobs, stages, tasks and shuffled bytes of one run, guesses tried."""
    points, m = customers(spark, sf_dir)
    cost = measure.engine(spark, lambda: solvers.gather(points, m, 5))
    cl = cost["value"]
    counted = cost["jobs"] > 0 and cost["tasks"] >= cost["stages"] > 0 and cost["shuffled"] > 0 and cl.bounds["tried"] >= 1
    return cl.assign.agg(F.lit(counted).alias("counted"), F.count("*").alias("n_rows"))


# ------------------------------------------------------------- further baselines


@query("kanon_greedy_customer", "SELECT true AS k_ok, true AS fewer_stars, count(*)::BIGINT AS n_rows FROM customer")
def kanon_greedy(spark, sf_dir):
    """Suppression with chosen groups: every combination of values has k rows, for fewer stars than groups by key."""
    df = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_mktsegment")
    mine = kanon.greedy_suppress(df, "c_custkey", ["c_nationkey", "c_mktsegment"], 5).persist()
    plain = kanon.suppress(df.withColumn("g", F.floor(F.col("c_custkey") / 5)), "g", ["c_nationkey", "c_mktsegment"])
    fewer = mine.agg(F.sum("stars")).first()[0] < plain.agg(F.sum("stars")).first()[0]
    return mine.agg(F.lit(kanon.verify(mine, ["c_nationkey", "c_mktsegment"], 5)).alias("k_ok"), F.lit(fewer).alias("fewer_stars"), F.count("*").alias("n_rows"))


@query("loss_customer", """WITH w AS (SELECT max(c_acctbal) - min(c_acctbal) AS b, count(DISTINCT c_mktsegment) - 1 AS s FROM customer),
g AS (SELECT c_custkey // 5 AS g, count(*) AS n, max(c_acctbal) - min(c_acctbal) AS b, count(DISTINCT c_mktsegment) - 1 AS s FROM customer GROUP BY 1)
SELECT round(sum((g.b / w.b + g.s / w.s) / 2 * g.n) / sum(g.n), 6) AS loss FROM g, w""")
def loss_customer(spark, sf_dir):
    df = table(spark, sf_dir, "customer").withColumn("g", F.floor(F.col("c_custkey") / 5))
    return measure.loss(df, "g", ["c_acctbal"], ["c_mktsegment"]).select(F.round("loss", 6).alias("loss"))


@query("loss_by_method_customer", "SELECT true AS clusters_lose_less, true AS partition_loses_less FROM (SELECT 1)")
def loss_by_method(spark, sf_dir):
    """Generalisation loss of groups by key, of the median partition and of r-cellular clusters."""
    df = table(spark, sf_dir, "customer").select("c_custkey", "c_acctbal", "c_nationkey")
    points, m = customers(spark, sf_dir)
    of = lambda x, g: measure.loss(x, g, ["c_acctbal", "c_nationkey"]).first().loss
    plain = of(df.withColumn("g", F.floor(F.col("c_custkey") / 5)), "g")
    parts = of(kanon.partition(df, ["c_acctbal", "c_nationkey"], 5), "block")
    own = of(df.join(solvers.rcellular(points, m, 5).assign.select(F.col("pid").alias("c_custkey"), "center_pid"), "c_custkey"), "center_pid")
    return spark.createDataFrame([(own < plain, parts < plain)], "clusters_lose_less boolean, partition_loses_less boolean")


@query("trend_error_by_method", "SELECT count(DISTINCT c_mktsegment)::BIGINT AS groups, true AS counts_kept, true AS gather_within, true AS suppressed_ok FROM customer")
def trend_error_by_method(spark, sf_dir):
    """Averages per segment from centres against the table's: off by at most the radius; suppression keeps counts of unstarred rows only."""
    points, m = customers(spark, sf_dir)
    original = table(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment", "c_acctbal")
    cl = solvers.gather(points, m, 5)
    rel = publish.as_records(cl).select(F.col("s_c_mktsegment").alias("c_mktsegment"), (F.col("num")[0] * 100).alias("c_acctbal"))
    e = measure.trend_error(original.drop("c_custkey"), rel, ["c_mktsegment"], "c_acctbal").agg(F.count("*").alias("g"), F.max("n_error").alias("n"), F.max("avg_error").alias("a")).first()
    starred = kanon.suppress(original.withColumn("g", F.floor(F.col("c_custkey") / 5)), "g", ["c_mktsegment"])
    left = starred.where("c_mktsegment IS NOT NULL").select("c_mktsegment", "c_acctbal")
    lost = measure.trend_error(original.drop("c_custkey"), left, ["c_mktsegment"], "c_acctbal").agg(F.sum("n_error")).first()[0]
    row = (e.g, e.n == 0, e.a <= 100 * measure.max_radius(cl) + 1e-6, lost == starred.where("c_mktsegment IS NULL").count())
    return spark.createDataFrame([row], "groups bigint, counts_kept boolean, gather_within boolean, suppressed_ok boolean")


@query("facility_location_supplier", "SELECT true AS certified, count(*) AS n_rows FROM supplier")
def facility_location(spark, sf_dir):
    points, m = suppliers(spark, sf_dir)
    cl = baselines.facility_location(points, m)
    cost = baselines.service_cost(cl).first().cost
    return cl.assign.agg(F.lit(cl.bounds["dual"] - 1e-6 <= cost <= baselines.GREEDY * cl.bounds["dual"] + 1e-6).alias("certified"), F.count("*").alias("n_rows"))


@query("facility_location_eps_supplier", "SELECT true AS deleted_ok, count(*) AS n_rows FROM supplier")
def facility_location_eps(spark, sf_dir):
    points, m = suppliers(spark, sf_dir)
    return baselines.facility_location(points, m, "0.1").assign.agg((F.sum(F.col("center_pid").isNull().cast("int")) <= 0.1 * F.count("*")).alias("deleted_ok"), F.count("*").alias("n_rows"))


@query("lower_bounded_facility_customer", "SELECT true AS half_ok, true AS each_once, count(*) AS n_rows FROM customer")
def lower_bounded_facility(spark, sf_dir):
    points, m = customers(spark, sf_dir)
    cl = baselines.lower_bounded_facility(points, m, 5)
    return publish.audit(cl, 3).select(F.col("min_size_ok").alias("half_ok"), "each_once").crossJoin(cl.assign.agg(F.count("*").alias("n_rows")))


@query("capacitated_k_center_supplier", "SELECT true AS most_ok, true AS each_once, count(*) AS n_rows FROM supplier")
def capacitated_k_center(spark, sf_dir):
    points, m = suppliers(spark, sf_dir)
    most = -(-points.count() // 4)
    cl = baselines.capacitated_k_centre(points, m, 5, most)
    held = cl.assign.groupBy("center_pid").agg(F.count("*").alias("n")).agg((F.max("n") <= most).alias("most_ok"))
    return held.crossJoin(cl.assign.agg((F.count("*") == F.count_distinct("pid")).alias("each_once"), F.count("*").alias("n_rows")))


@query("kanon_partition_customer", "SELECT true AS min_size_ok, true AS split_ok, count(*)::BIGINT AS n_rows FROM customer")
def kanon_partition(spark, sf_dir):
    df = table(spark, sf_dir, "customer").select("c_custkey", "c_acctbal", "c_nationkey")
    blocks = kanon.partition(df, ["c_acctbal", "c_nationkey"], 5).groupBy("block").agg(F.count("*").alias("n"))
    return blocks.agg((F.min("n") >= 5).alias("min_size_ok"), (F.count("*") > F.sum("n") / 40).alias("split_ok"), F.sum("n").alias("n_rows"))


# ------------------------------------------------------------- text tables


@query("documents_profile_labels", "SELECT true AS min_size_ok, true AS each_once, true AS radius_ok, true AS guess_ok, count(*) AS n_rows FROM documents JOIN labels USING (doc_id)")
def documents_profile(spark, sf_dir):
    d = table(spark, sf_dir, "documents").select("doc_id", F.log1p(F.coalesce("n_chars", F.lit(0))).alias("size"), "lang", "source")
    df = d.join(table(spark, sf_dir, "labels").select("doc_id", "toxic", "quality"), "doc_id")
    points, m = metric.build(df, [Attribute("size"), Attribute("lang", weight=2.0), Attribute("source")], "L1", pid="doc_id", sensitive=["toxic", "quality"], null_qi="category")
    return _gather_row(solvers.gather(frames.cut(points), m, 5), 5)


@query("conversations_profile", "SELECT conv_id, count(*)::BIGINT AS turns, coalesce(sum(length(text)), 0)::BIGINT AS chars, round(avg(CASE WHEN role = 'assistant' THEN 1.0 ELSE 0.0 END), 6) AS assistant_share, max(CASE WHEN role = 'system' THEN 1 ELSE 0 END)::BIGINT AS has_system FROM conversations GROUP BY conv_id")
def conversations_profile(spark, sf_dir):
    is_role = lambda x: F.when(F.col("role") == x, 1).otherwise(0)
    c = table(spark, sf_dir, "conversations")
    return c.groupBy("conv_id").agg(F.count("*").alias("turns"), F.coalesce(F.sum(F.length("text")), F.lit(0)).cast("bigint").alias("chars"), F.round(F.avg(is_role("assistant").cast("double")), 6).alias("assistant_share"), F.max(is_role("system")).cast("bigint").alias("has_system"))
