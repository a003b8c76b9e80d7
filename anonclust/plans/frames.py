"""Small frame tools: lineage cuts, running sums without one hot window, components of a graph."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, Window, functions as F


def cut(df: DataFrame) -> DataFrame:
    """Ends the lineage in the shared checkpoint folder; a folder of our own only where one process is all there is."""
    context = df.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        folder = df.sparkSession.conf.get("spark.checkpoint.dir", None)
        if not folder:
            if not context.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
            folder = tempfile.mkdtemp(prefix="anonclust-")
        context.setCheckpointDir(folder)
    return df.checkpoint()


def running(df: DataFrame, key: str, order: str, weight: str, out: str) -> DataFrame:
    """Adds ``out``: the sum of ``weight`` over rows of equal ``key`` up to this one by ``order``.

    Rows are dealt by ranges of (key, order), so a key of any size spans as many tasks as it
    needs; a task sums inside its range, and one row a key and range says what lies before it.
    """
    dealt = cut(df.repartitionByRange(key, order).withColumn("__range", F.spark_partition_id()))
    inside = Window.partitionBy("__range", key).orderBy(order).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    earlier = Window.partitionBy(key).orderBy("__range").rowsBetween(Window.unboundedPreceding, -1)
    totals = dealt.groupBy(key, "__range").agg(F.sum(weight).alias("__n")).withColumn("__before", F.coalesce(F.sum("__n").over(earlier), F.lit(0))).drop("__n")
    return dealt.withColumn("__inside", F.sum(weight).over(inside)).join(totals, [key, "__range"]).withColumn(out, F.col("__inside") + F.col("__before")).drop("__inside", "__before", "__range")


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, root) of the nodes of ``edges`` (a, b); root is the smallest node reachable.

    Each round a node takes the least label of its neighbours, then the label of its label,
    so paths shrink by more than half a round.
    """
    both = cut(edges.select("a", "b").union(edges.select("b", "a")).distinct())
    labels = cut(both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("root")).withColumnRenamed("a", "node"))
    for _ in range(max_rounds):
        near = both.join(labels.withColumnRenamed("node", "b"), "b").groupBy("a").agg(F.min("root").alias("near"))
        lower = cut(labels.join(near.withColumnRenamed("a", "node"), "node").select("node", F.col("root").alias("old"), F.least("root", "near").alias("root")))
        ends = lower.select(F.col("node").alias("root"), F.col("root").alias("end"))
        jumped = cut(lower.join(ends, "root").select("node", "old", F.least("root", "end").alias("root")))
        labels = jumped.select("node", "root")
        if jumped.where("old <> root").isEmpty():
            return labels
    raise RuntimeError("components did not settle")
