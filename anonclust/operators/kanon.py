"""Suppression and generalisation baselines."""

from __future__ import annotations

import itertools

import numpy as np
from pyspark.sql import Column, DataFrame, functions as F

from anonclust.operators.kernels import TooLargeForExact, _partitions


def suppress(df: DataFrame, groups: str, qis: list[str]) -> DataFrame:
    """Within a group every column of more than one value is starred (null); adds ``stars``.

    Groups are joined back by id, so a group's rows never meet in one task.
    """
    one = df.groupBy(groups).agg(*[(F.min(F.struct(F.col(q).alias("v"))) == F.max(F.struct(F.col(q).alias("v")))).alias(f"__same_{q}") for q in qis])
    out = df.join(one, groups)
    stars = sum((F.when(F.col(f"__same_{q}"), 0).otherwise(1) for q in qis), F.lit(0))
    out = out.withColumn("stars", stars)
    return out.withColumns({q: F.when(F.col(f"__same_{q}"), F.col(q)) for q in qis}).drop(*[f"__same_{q}" for q in qis])


def verify(df: DataFrame, qis: list[str], k: int) -> bool:
    """Whether every combination of quasi-identifier values has at least k rows."""
    return df.groupBy(*qis).agg(F.count("*").alias("n")).where(F.col("n") < k).isEmpty()


def generalize(df: DataFrame, hierarchies: dict[str, list[Column]], k: int, eps_rows: int = 0) -> tuple[DataFrame, dict[str, int]]:
    """Full-domain generalisation: the lowest levels (least sum, then order of columns) with at most ``eps_rows`` rows in groups under k.

    hierarchies: column -> expressions from the value itself to the most general.
    Rows of groups under k are left out.
    """
    names = list(hierarchies)
    levels = sorted(itertools.product(*[range(len(hierarchies[c])) for c in names]), key=lambda x: (sum(x), x))
    wide = df.select("*", *[e.alias(f"__{c}_{i}") for c in names for i, e in enumerate(hierarchies[c])])
    for level in levels:
        cols = [F.col(f"__{c}_{i}").alias(c) for c, i in zip(names, level)]
        small = wide.groupBy(*cols).agg(F.count("*").alias("n")).where(F.col("n") < k).agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
        if small <= eps_rows:
            out = wide.select(*[F.col(f"`{c}`") for c in df.columns if c not in names], *cols)
            groups = out.groupBy(*names).agg(F.count("*").alias("group_size")).where(F.col("group_size") >= k)
            cond = [out[c].eqNullSafe(groups[c]) for c in names]
            return out.join(groups, cond, "left_semi"), dict(zip(names, level))
    raise ValueError("no level reaches k")


def stars_of(rows: np.ndarray, blocks: list[list[int]]) -> int:
    """Starred cells of a partition of a small value table."""
    return sum(len(b) * sum(len(set(rows[b, c])) > 1 for c in range(rows.shape[1])) for b in blocks)


def exact_stars(rows: np.ndarray, k: int, limit: int = 10) -> tuple[int, list[list[int]]]:
    """Fewest stars over all partitions into blocks of at least k."""
    if len(rows) > limit:
        raise TooLargeForExact(len(rows))
    return min(((stars_of(rows, p), p) for p in _partitions(len(rows), k)), key=lambda x: (x[0], len(x[1])))


def greedy_blocks(rows: np.ndarray, k: int) -> list[list[int]]:
    """Groups of k to 2k - 1: the k rows nearest (by differing cells) to the first free row, rest to the last group."""
    rows = np.stack([np.unique(c, return_inverse=True)[1].reshape(-1) for c in rows.T], axis=1) if rows.size else rows
    free, out = np.arange(len(rows)), []
    while len(free) >= 2 * k:
        gap = (rows[free] != rows[free[0]]).sum(axis=1)
        chosen = np.argsort(gap, kind="stable")[:k]
        out.append(free[chosen].tolist())
        free = np.delete(free, chosen)
    if len(free):
        out.append(free.tolist())
    return out


def greedy_suppress(df: DataFrame, pid: str, qis: list[str], k: int, target: int = 200) -> DataFrame:
    """greedy_blocks inside regions, then suppression.

    Regions are even shares of about ``target`` rows (at least 2 k) in the order of the values, ties
    by id, so a value of any number of rows spans as many regions as it needs.
    """
    import pandas as pd

    from anonclust.plans.frames import running

    n = df.count()
    parts = max(1, n // max(target, 2 * k))
    text = [F.col(q).cast("string").alias(q) for q in qis]
    keyed = df.select(pid, *text).withColumn("__all", F.lit(0)).withColumn("__one", F.lit(1).cast("bigint")).withColumn("__at", F.struct(*qis, pid))
    placed = running(keyed, "__all", "__at", "__one", "__rank").select(pid, *qis, F.floor((F.col("__rank") - 1) * parts / F.lit(max(n, 1))).alias("__r"))

    def one(frame):
        frame = frame.sort_values([*qis, pid], kind="stable").reset_index(drop=True)
        label = np.zeros(len(frame), np.int64)
        for b in greedy_blocks(frame[qis].astype(str).to_numpy(), k):
            label[b] = int(frame[pid].iloc[b].min())
        return pd.DataFrame({pid: frame[pid], "block": label})

    groups = placed.groupBy("__r").applyInPandas(one, f"{pid} bigint, block bigint")
    return suppress(df.join(groups.hint("merge"), pid), "block", qis)


def partition(df: DataFrame, dims: list[str], k: int, max_depth: int = 60) -> DataFrame:
    """Median-split multidimensional partition: adds ``block`` (path of splits), each of at least k rows.

    Level by level every open block splits at the median of its widest column
    (relative to the whole table) that leaves k rows on both sides.  A level is two
    aggregations with map-side combining and joins of one row a block; rows never
    gather.  Columns must be numeric and not null; fewer than k rows stay one block.
    """
    from anonclust.plans.frames import cut as _cut

    whole = df.agg(*[(F.max(c).cast("double") - F.min(c).cast("double")).alias(c) for c in dims]).first()
    rows = _cut(df.withColumn("block", F.lit("")).withColumn("__open", F.lit(True)))
    for _ in range(max_depth):
        live = rows.where("__open")
        spans = [((F.max(c) - F.min(c)).cast("double") / F.lit(float(whole[c] or 1.0))).alias(f"__w{i}") for i, c in enumerate(dims)]
        stats = live.groupBy("block").agg(*spans, *[F.percentile_approx(F.col(c).cast("double"), 0.5, 10_000).alias(f"__m{i}") for i, c in enumerate(dims)])
        sides = live.join(stats, "block").groupBy("block").agg(
            F.count("*").alias("__n"),
            *[F.sum((F.col(c) <= F.col(f"__m{i}")).cast("bigint")).alias(f"__l{i}") for i, c in enumerate(dims)],
            *[F.max(f"__{x}{i}").alias(f"__{x}{i}") for i in range(len(dims)) for x in "wm"],
        )
        able = [F.when((F.col(f"__l{i}") >= k) & (F.col("__n") - F.col(f"__l{i}") >= k), F.struct(F.col(f"__w{i}").alias("w"), F.lit(-i).alias("i"), F.col(f"__m{i}").alias("m"))) for i in range(len(dims))]
        cuts = sides.select("block", F.array_max(F.array_compact(F.array(*able))).alias("__cut")).where("__cut IS NOT NULL")
        value = F.coalesce(*[F.when(F.col("__cut.i") == -i, F.col(c).cast("double")) for i, c in enumerate(dims)])
        step = F.when(F.col("__cut").isNull(), "").when(value <= F.col("__cut.m"), "0").otherwise("1")
        rows = _cut(rows.join(cuts, "block", "left").withColumn("block", F.concat("block", step)).withColumn("__open", F.col("__cut").isNotNull()).select(*df.columns, "block", "__open"))
        if rows.where("__open").isEmpty():
            break
    return rows.drop("__open")
