"""Cost and accuracy measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F

from anonclust.functions import publish
from anonclust.plans import near
from anonclust.plans.scale import Clustering


def radius(cl: Clustering) -> DataFrame:
    return publish.sizes(cl).select("center_pid", "radius")


def max_radius(cl: Clustering) -> float:
    return float(cl.assign.agg(F.max("dist")).first()[0] or 0.0)


def cellular(cl: Clustering) -> DataFrame:
    """service, opening and total cost."""
    return publish.sizes(cl).agg(F.sum("service_cost").alias("service"), F.sum("open_cost").alias("opening"), F.sum("cell_cost").alias("cost"))


def deleted(cl: Clustering) -> float:
    row = cl.assign.agg(F.count("*").alias("n"), F.sum(F.col("center_pid").isNull().cast("bigint")).alias("gone")).first()
    return (row.gone or 0) / row.n if row.n else 0.0


def certificate(cl: Clustering) -> float | None:
    """Cost over the dual lower bound of the same run; None where the run has no bound of the whole."""
    dual = cl.bounds.get("dual")
    return float(cellular(cl).first().cost) / dual if dual else None


def region_certificates(cl: Clustering) -> DataFrame:
    """region, cost and dual of each region of a cellular run: a bound of that region alone."""
    cost = publish.sizes(cl).select(F.col("center_pid").alias("pid"), "cell_cost").join(cl.in_region, "pid").groupBy("region").agg(F.sum("cell_cost").alias("cost"))
    return cl.by_region.join(cost, "region", "left").select("region", F.coalesce("cost", F.lit(0.0)).alias("cost"), "dual")


def neighbour_bound(points: DataFrame, metric, r: int) -> float:
    """Lower bound of any clustering with at least r a cluster: half of every record's distance to its r-th nearest, summed.

    Two members of a cluster are at most twice its radius apart, so each record pays at
    least half that distance.  It holds for any number of rows and needs no dual.
    """
    rth = near.rth_distance(points, metric, r).join(points.select("pid", "wt"), "pid")
    return float(rth.agg(F.sum(F.col("rth") * F.col("wt") / 2)).first()[0] or 0.0)


def gather_certificate(cl: Clustering) -> float | None:
    """Largest radius over half the Condition-1 lower bound."""
    lo = cl.bounds.get("T_lo")
    return max_radius(cl) / (lo / 2) if lo else None


def diameter(cl: Clustering) -> DataFrame:
    """Largest distance inside each cluster.

    Only members far enough from the centre can be an end of it: with L the distance from the
    farthest member to its own farthest one, both ends are at least L - radius from the centre.
    Equal members meet as one.
    """
    m = cl.assign.where("center_pid IS NOT NULL").select("pid", "center_pid", "dist").join(cl.points.select("pid", "num", "cat"), "pid")
    m = m.groupBy("center_pid", "num", "cat").agg(F.max("dist").alias("dist")).select("center_pid", "dist", F.struct("num", "cat").alias("x"))
    tip = m.groupBy("center_pid").agg(F.max("dist").alias("radius"), F.max_by("x", "dist").alias("l"))
    wide = m.select("center_pid", F.col("x").alias("r")).join(tip, "center_pid").groupBy("center_pid").agg(F.max("radius").alias("radius"), F.max(cl.metric.column("l", "r")).alias("least"))
    ends = m.join(wide, "center_pid").where(F.col("dist") >= F.col("least") - F.col("radius") - 1e-9)
    pair = ends.select("center_pid", F.col("x").alias("l")).join(ends.select("center_pid", F.col("x").alias("r")), "center_pid")
    return pair.groupBy("center_pid").agg(F.max(cl.metric.column("l", "r")).alias("diameter"))


def loss(df: DataFrame, group: str, numeric: list[str] = (), categorical: list[str] = ()) -> DataFrame:
    """Generalisation loss of publishing each group by its intervals and sets: one row, ``loss``, from 0 to 1.

    A record loses, per column, the width of its group's interval over the table's, or the
    group's other values over the table's other values; the mean over columns and records.
    """
    columns = [*numeric, *categorical]
    whole = df.agg(*[(F.max(c) - F.min(c)).cast("double").alias(c) for c in numeric], *[(F.count_distinct(c) - 1).cast("double").alias(c) for c in categorical]).first()
    held = df.groupBy(group).agg(F.count("*").alias("__n"), *[(F.max(c) - F.min(c)).cast("double").alias(c) for c in numeric], *[(F.count_distinct(c) - 1).cast("double").alias(c) for c in categorical])
    share = sum((F.coalesce(F.col(c), F.lit(0.0)) / F.lit(float(whole[c] or 1.0)) for c in columns), F.lit(0.0)) / max(len(columns), 1)
    return held.agg((F.sum(share * F.col("__n")) / F.sum("__n")).alias("loss"))


def engine(spark, run) -> dict:
    """Engine costs of ``run()``: its value, seconds, jobs, stages, tasks and bytes shuffled."""
    import time
    import uuid

    context, group, began = spark.sparkContext, f"engine-{uuid.uuid4().hex}", time.perf_counter()
    before = context.getLocalProperty("spark.jobGroup.id")
    context.setLocalProperty("spark.jobGroup.id", group)
    try:
        value = run()
    finally:
        context.setLocalProperty("spark.jobGroup.id", before)
    tracker, store = context.statusTracker(), context._jsc.sc().statusStore()
    jobs = tracker.getJobIdsForGroup(group)
    stages = {s for j in jobs if (info := tracker.getJobInfo(j)) for s in info.stageIds}
    known = [x for x in (store.lastStageAttempt(s) for s in stages) if x.numCompleteTasks()]
    return {"value": value, "seconds": time.perf_counter() - began, "jobs": len(jobs), "stages": len(known), "tasks": sum(x.numCompleteTasks() for x in known), "shuffled": sum(x.shuffleWriteBytes() for x in known)}


def distortion(cl: Clustering) -> DataFrame:
    """Mean, median, 95th percentile and maximum of the record-to-centre distance."""
    return cl.assign.where("center_pid IS NOT NULL").agg(F.avg("dist").alias("mean"), F.percentile_approx("dist", 0.5).alias("p50"), F.percentile_approx("dist", 0.95).alias("p95"), F.max("dist").alias("max"))


def uniqueness(df: DataFrame, qis: list[str]) -> DataFrame:
    """Share of rows whose quasi-identifier values no other row has."""
    g = df.groupBy(*qis).agg(F.count("*").alias("n"))
    return g.agg(F.sum(F.when(F.col("n") == 1, 1).otherwise(0)).cast("bigint").alias("unique_rows"), F.sum("n").cast("bigint").alias("n_rows"))


def linkage(private: DataFrame, public: DataFrame, on: list[str]) -> DataFrame:
    """Rows of ``private`` that meet exactly one row of ``public`` on the shared columns."""
    hits = public.groupBy(*on).agg(F.count("*").alias("n_public"))
    own = private.groupBy(*on).agg(F.count("*").alias("n_private"))
    both = own.join(hits, on, "left")
    return both.agg(F.sum(F.when((F.col("n_public") == 1) & (F.col("n_private") == 1), 1).otherwise(0)).cast("bigint").alias("linked"), F.sum("n_private").cast("bigint").alias("n_rows"))


def discernibility(cl: Clustering) -> DataFrame:
    """Sum of squared cluster sizes."""
    return publish.sizes(cl).agg(F.sum(F.col("num_points") * F.col("num_points")).alias("discernibility"))


def diversity(cl: Clustering, column: str) -> DataFrame:
    """Distinct sensitive values and entropy (nats) of each cluster."""
    m = cl.assign.where("center_pid IS NOT NULL").select("pid", "center_pid").join(cl.points.select("pid", column), "pid")
    p = m.groupBy("center_pid", column).agg(F.count("*").alias("n")).withColumn("t", F.sum("n").over(Window.partitionBy("center_pid")))
    return p.groupBy("center_pid").agg(F.count("*").alias("distinct_values"), (-F.sum(F.col("n") / F.col("t") * F.log(F.col("n") / F.col("t")))).alias("entropy"))


def trend_error(original: DataFrame, released: DataFrame, by: list[str], value: str) -> DataFrame:
    """COUNT and AVG per group, original against released."""
    side = lambda df, tag: df.groupBy(*by).agg(F.count("*").alias(f"n_{tag}"), F.avg(value).alias(f"avg_{tag}"))
    both = side(original, "orig").join(side(released, "rel"), by, "full_outer")
    return both.withColumn("n_error", F.abs(F.coalesce("n_orig", F.lit(0)) - F.coalesce("n_rel", F.lit(0)))).withColumn("avg_error", F.abs(F.col("avg_orig") - F.col("avg_rel")))


def order_statistics(df: DataFrame, value: str, positions: list[int]) -> list:
    """The values at 1-based positions in ascending order, exactly.

    Rows are dealt by ranges of the value, so only counts of ranges meet, and rank
    runs inside a range.
    """
    from anonclust.plans.frames import cut as _cut

    dealt = _cut(df.select(F.col(value).alias("v")).repartitionByRange("v").withColumn("part", F.spark_partition_id()))
    before, wanted = 0, []
    for r in dealt.groupBy("part").agg(F.count("*").alias("n")).orderBy("part").collect():
        wanted += [(r.part, p - before, p) for p in positions if before < p <= before + r.n]
        before += r.n
    spots = df.sparkSession.createDataFrame(wanted, "part int, k int, position bigint")
    near = dealt.join(F.broadcast(spots.select("part").distinct()), "part", "left_semi")
    ranked = near.withColumn("k", F.row_number().over(Window.partitionBy("part").orderBy("v")))
    found = {r.position: r.v for r in ranked.join(F.broadcast(spots), ["part", "k"]).collect()}
    return [found.get(p) for p in positions]
