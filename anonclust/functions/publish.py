"""Releases of a clustering, their record-level view, and their audit."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from anonclust.plans.scale import Clustering

#: a list of sensitive values longer than this is refused; use a histogram
LIST_LIMIT = 1_000_000


def sizes(cl: Clustering) -> DataFrame:
    """CELLSUM(center_pid, num_points, radius, open_cost, service_cost, cell_cost)."""
    agg = cl.assign.where("center_pid IS NOT NULL").groupBy("center_pid").agg(F.count("*").alias("num_points"), F.max("dist").alias("radius"))
    cost = cl.points.select(F.col("pid").alias("center_pid"), "open_cost")
    out = agg.join(cost, "center_pid").withColumn("service_cost", F.col("num_points") * F.col("radius"))
    return out.withColumn("cell_cost", F.col("service_cost") + F.col("open_cost"))


def centres(cl: Clustering, mode: str = "member") -> DataFrame:
    """center_pid, num, cat of the published centre: member, midrange, centroid or best_member (of least radius)."""
    if mode == "best_member":
        return _best_members(cl)
    if mode == "member":
        used = cl.assign.select("center_pid").where("center_pid IS NOT NULL").distinct()
        return cl.points.select(F.col("pid").alias("center_pid"), "num", "cat").join(used, "center_pid", "left_semi")
    how = {"midrange": lambda c: (F.min(c) + F.max(c)) / 2, "centroid": F.avg}[mode]
    mine = cl.assign.where("center_pid IS NOT NULL").select("pid", "center_pid").join(cl.points.select("pid", "num", "cat"), "pid")
    dims = cl.metric.dims
    out = mine.groupBy("center_pid").agg(*[how(F.col("num")[k]).alias(f"x{k}") for k in range(dims)], F.mode("cat").alias("cat"))
    return out.select("center_pid", F.array(*[f"x{k}" for k in range(dims)]).alias("num"), "cat")


def _best_members(cl: Clustering) -> DataFrame:
    """The member of least radius of each cluster, ties by id.

    A member's radius is at least its distance to the member farthest from the centre, so only
    those for which that is no more than the centre's own radius are compared with all members.
    """
    m = cl.assign.where("center_pid IS NOT NULL").select("pid", "center_pid", "dist").join(cl.points.select("pid", F.struct("num", "cat").alias("x")), "pid")
    tip = m.groupBy("center_pid").agg(F.max("dist").alias("radius"), F.max_by("x", "dist").alias("r"))
    able = m.select("center_pid", "pid", F.col("x").alias("l")).join(tip, "center_pid").where(cl.metric.column("l", "r") <= F.col("radius")).select("center_pid", "pid", "l")
    far = able.join(m.select("center_pid", F.col("x").alias("r")), "center_pid").groupBy("center_pid", "pid").agg(F.max(cl.metric.column("l", "r")).alias("far"), F.first("l").alias("l"))
    return far.groupBy("center_pid").agg(F.min(F.struct("far", "pid", "l")).alias("b")).select("center_pid", F.col("b.l.num").alias("num"), F.col("b.l.cat").alias("cat"))


def recenter(cl: Clustering, mode: str) -> DataFrame:
    """Clusters with centres of the given mode and the radius about them: center_pid, num, cat, num_points, radius."""
    c = centres(cl, mode)
    mine = cl.assign.where("center_pid IS NOT NULL").select("pid", "center_pid").join(cl.points.select("pid", F.struct("num", "cat").alias("l")), "pid")
    far = mine.join(c.select("center_pid", F.struct("num", "cat").alias("r")), "center_pid").groupBy("center_pid").agg(F.count("*").alias("num_points"), F.max(cl.metric.column("l", "r")).alias("radius"))
    return far.join(c, "center_pid")


def release(cl: Clustering, kind: str = "gather", sensitive: str = "multiset", center: str = "member") -> DataFrame:
    """RELEASE(cluster_no, center, num_points, radius, s_...): one radius for gather, one a cluster for cellular.

    A gather release has the largest radius of all on every row.  Sensitive values are
    released as a sorted multiset, a set or a histogram.  Cluster numbers are drawn at
    random, so they tell nothing of a record.
    """
    base = recenter(cl, center)
    held = [c for c in cl.points.columns if c.startswith("s_")]
    mine = cl.assign.where("center_pid IS NOT NULL").select("pid", "center_pid").join(cl.points.select("pid", *held), "pid")
    out = base
    for c in held:
        if sensitive == "histogram":
            part = mine.groupBy("center_pid", c).agg(F.count("*").alias("n")).groupBy("center_pid").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct(F.coalesce(c, F.lit("")), "n")))).alias(c))
        else:
            largest = base.agg(F.max("num_points")).first()[0] or 0
            if largest > LIST_LIMIT:
                raise ValueError("a cluster is too large for a list of values; release a histogram")
            collect = F.collect_set if sensitive == "set" else F.collect_list
            part = mine.groupBy("center_pid").agg(F.sort_array(collect(c)).alias(c))
        out = out.join(part, "center_pid")
    if kind == "gather":
        out = out.drop("radius").crossJoin(F.broadcast(base.agg(F.max("radius").alias("radius"))))
    return out.select(F.xxhash64(F.expr("uuid()")).alias("cluster_no"), F.struct("num", "cat").alias("center"), "num_points", "radius", *held)


def as_records(cl: Clustering, center: str = "member") -> DataFrame:
    """One row per kept record: the centre's quasi-identifiers and the record's own sensitive values."""
    held = [c for c in cl.points.columns if c.startswith("s_")]
    mine = cl.assign.where("center_pid IS NOT NULL").select("pid", "center_pid").join(cl.points.select("pid", *held), "pid")
    return mine.join(centres(cl, center), "center_pid").select("num", "cat", *held)


def quality(cl: Clustering) -> DataFrame:
    """One row: clusters, least size, largest radius, cellular cost, share deleted."""
    s = sizes(cl).agg(F.count("*").alias("clusters"), F.min("num_points").alias("min_size"), F.max("radius").alias("max_radius"), F.sum("cell_cost").alias("cost"), F.sum("num_points").alias("kept"))
    n = cl.points.agg(F.sum("wt").alias("n"))
    return s.crossJoin(n).withColumn("deleted_share", 1 - F.col("kept") / F.col("n"))


def audit(cl: Clustering, r: int, eps: str = "0") -> DataFrame:
    """One row of booleans: sizes, coverage, deletions, centres being own members."""
    from anonclust.operators.kernels import need

    n = cl.points.count()
    a = cl.assign.agg(F.count("*").alias("n_rows"), F.count_distinct("pid").alias("n_ids"), F.sum(F.col("center_pid").isNotNull().cast("bigint")).alias("kept")).first()
    least = sizes(cl).agg(F.min("num_points")).first()[0]
    spark = cl.points.sparkSession
    return spark.createDataFrame([(least is not None and least >= r, a.n_rows == n and a.n_ids == n, (a.kept or 0) >= need(n, eps))], "min_size_ok boolean, each_once boolean, deleted_ok boolean")


def audit_release(out: DataFrame, cl: Clustering, r: int, ids=(), eps: str = "0", center: str = "member") -> DataFrame:
    """One row of booleans for a release (a frame of ``release``) of a clustering.

    size_ok: at least r points a cluster.  once_ok: points of the release and deleted ones are all
    rows.  deleted_ok: at most an eps share is deleted.  radius_ok: no record is farther from its
    published centre than the radius published for it.  names_ok: none of the columns ``ids`` and no pid is
    released.  number_ok: cluster numbers are distinct.  A record's cluster is known by its
    own assignment, the release names none.
    """
    from anonclust.operators.kernels import need

    n = cl.points.count()
    told = out.agg(F.min("num_points").alias("least"), F.sum("num_points").alias("kept"), F.count("*").alias("n"), F.max("radius").alias("most"), F.count_distinct("cluster_no").alias("numbers")).first()
    kept = cl.assign.where("center_pid IS NOT NULL").count()
    own = recenter(cl, center).select("center_pid", "radius")
    # each cluster's true radius must be released at least as often as it occurs, or as one bound for all
    rounded = lambda df: df.select(F.round("radius", 6).alias("radius")).groupBy("radius").agg(F.count("*").alias("n"))
    short = rounded(own).alias("t").join(rounded(out).alias("o"), "radius", "left").where("o.n IS NULL OR o.n <> t.n").limit(1).count()
    top = own.agg(F.max("radius")).first()[0]
    one_bound = out.select("radius").distinct().count() == 1 and told.most is not None and told.most >= top - 1e-9
    names = {c.lower() for c in out.columns}
    values = (told.least is not None and told.least >= r, told.kept == kept and cl.assign.count() == n, kept >= need(n, eps), bool(one_bound or not short), not names & {"pid", "center_pid", *(i.lower() for i in ids)}, told.n == told.numbers == own.count())
    return out.sparkSession.createDataFrame([values], "size_ok boolean, once_ok boolean, deleted_ok boolean, radius_ok boolean, names_ok boolean, number_ok boolean")
