"""Streaming side: assignment to a released clustering, window counts, delayed release."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import Column, DataFrame, functions as F
from pyspark.sql.streaming.state import GroupStateTimeout


def read_dir(spark, path: str, schema: str, fmt: str = "parquet", per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).format(fmt).option("maxFilesPerTrigger", per_trigger).load(path)


def assign(stream: DataFrame, centers: DataFrame, value: str, bound: int = 10_000) -> DataFrame:
    """Nearest released centre (column x) of each arrival; the centre list is checked to be small."""
    rows = [float(r.x) for r in centers.select("x").limit(bound + 1).collect()]
    if len(rows) > bound:
        raise ValueError("too many centres for a broadcast list")
    gaps = F.transform(F.array(*map(F.lit, sorted(rows))), lambda c: F.struct(F.abs(c - F.col(value)).alias("dist"), c.alias("center")))
    return stream.withColumn("__m", F.array_min(gaps)).select("*", F.col("__m.center").alias("center"), F.col("__m.dist").alias("dist")).drop("__m")


def window_counts(stream: DataFrame, time: str, size: str, slide: str | None = None, gap: str | None = None, lateness: str = "10 minutes", by=()) -> DataFrame:
    """Counts over tumbling, sliding or session windows with a watermark."""
    w = F.session_window(time, gap) if gap else F.window(time, size, slide) if slide else F.window(time, size)
    return stream.withWatermark(time, lateness).groupBy(w.alias("window"), *by).agg(F.count("*").alias("n"))


def delayed_release(stream: DataFrame, time: str, cell, r: int, size: str, lateness: str = "10 minutes") -> DataFrame:
    """Grid cells of a closed window with at least r arrivals; smaller ones are withheld."""
    counts = stream.withWatermark(time, lateness).groupBy(F.window(time, size).alias("window"), cell.alias("cell")).agg(F.count("*").alias("num_points"))
    return counts.where(F.col("num_points") >= r)


def dedup(stream: DataFrame, time: str, keys: list[str], lateness: str = "10 minutes") -> DataFrame:
    return stream.withWatermark(time, lateness).dropDuplicatesWithinWatermark(keys)


def buffered_release(stream: DataFrame, cell: Column, r: int, ttl_ms: int | None = None) -> DataFrame:
    """Arrivals counted by cell (a string) until r are there, then released together: (cell, num_points, how).

    What a cell keeps between batches is one number.  After a release counting starts
    again, so every row that leaves stands for at least r arrivals.  With ``ttl_ms`` a cell that
    waits longer is given up: how is 'withheld' (the query then runs until it is stopped).  A null
    cell is a cell of its own.
    """

    def step(key, frames, state):
        held = state.get[0] if state.exists else 0
        if state.hasTimedOut:
            state.remove()
            if held:
                yield pd.DataFrame({"cell": [key[0]], "num_points": [held], "how": ["withheld"]})
            return
        held += sum(len(f) for f in frames)
        if held >= r:
            yield pd.DataFrame({"cell": [key[0]], "num_points": [held], "how": ["released"]})
            held = 0
        state.update((held,))
        if ttl_ms:
            state.setTimeoutDuration(ttl_ms)

    keyed = stream.select(cell.cast("string").alias("cell"))
    return keyed.groupBy("cell").applyInPandasWithState(step, "cell string, num_points bigint, how string", "held bigint", "append", GroupStateTimeout.ProcessingTimeTimeout if ttl_ms else GroupStateTimeout.NoTimeout)


def cluster_batches(stream: DataFrame, solve: Callable[[DataFrame, int], DataFrame], path: str, checkpoint: str):
    """Clusters every micro-batch by itself and appends what ``solve`` returns; a writer to be started.

    A batch that is run again after a loss replaces its own folder, so nothing is written twice.
    """

    def one(batch: DataFrame, number: int) -> None:
        if not batch.isEmpty():
            solve(batch, number).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return stream.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint)


def pairs_within(left: DataFrame, right: DataFrame, key: str, time: str, gap: str, lateness: str = "10 minutes") -> DataFrame:
    """Stream-stream join: rows of equal key, the right one at most ``gap`` after the left one."""
    a = left.withWatermark(time, lateness).select(F.col(key).alias("__a"), F.col(time).alias("left_time"), F.struct("*").alias("left"))
    b = right.withWatermark(time, lateness).select(F.col(key).alias("__b"), F.col(time).alias("right_time"), F.struct("*").alias("right"))
    return a.join(b, F.expr(f"__a = __b AND right_time >= left_time AND right_time <= left_time + INTERVAL {gap}")).drop("__b").withColumnRenamed("__a", key)


def latest_before(rows: DataFrame, releases: DataFrame, key: str, time: str, release_time: str) -> DataFrame:
    """As-of join: each row with the latest release of its key that is not after it; null where there is none.

    Both sides are put in one order by key and time and a release is carried forward, so
    rows never meet all releases of their key.
    """
    kept = [c for c in releases.columns if c not in (key, release_time)]
    ours = rows.select(F.col(key), F.col(time).alias("__t"), F.lit(1).alias("__side"), F.struct("*").alias("__row"), F.lit(None).cast(releases.select(F.struct(release_time, *kept)).schema[0].dataType).alias("__release"))
    theirs = releases.select(F.col(key), F.col(release_time).alias("__t"), F.lit(0).alias("__side"), F.lit(None).cast(rows.select(F.struct("*")).schema[0].dataType).alias("__row"), F.struct(release_time, *kept).alias("__release"))
    from pyspark.sql import Window

    order = Window.partitionBy(key).orderBy("__t", "__side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    both = ours.unionByName(theirs).withColumn("__last", F.last("__release", ignorenulls=True).over(order)).where("__side = 1")
    return both.select(*[F.col("__row")[c].alias(c) for c in rows.columns], *[F.col("__last")[c].alias(c) for c in [release_time, *kept]])
