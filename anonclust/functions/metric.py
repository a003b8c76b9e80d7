"""Roles of columns and the metric over quasi-identifiers."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame, functions as F, types as T

#: decimals to which distances are rounded, so that equal distances compare equal
DIGITS = 9
#: coordinates up to which a distance is spelled out one by one
WIDE = 8


def rounded(x: Column, digits: int = DIGITS) -> Column:
    """``F.round`` of a double, by whole numbers where that is the same: F.round goes through decimal text, dear for every pair.

    x is best a column of an earlier select, as it is read several times.  Under 1e13 steps a product is off by 0.002 steps at most, so only values nearer to a half step
    than 0.01, and larger or negative ones, need the decimal form.
    """
    y = x * F.lit(10.0**digits)
    low = F.floor(y)
    part = y - low
    sure = (y >= 0) & (y < 1e13) & (F.abs(part - 0.5) > 0.01)
    return F.when(sure, (low + F.when(part > 0.5, 1).otherwise(0)) / F.lit(10.0**digits)).otherwise(F.round(x, digits))


class NullQuasiIdentifier(ValueError):
    """A quasi-identifier is null and the policy is 'error'."""


@dataclass(frozen=True)
class RoleSpec:
    """Identifying columns are dropped, quasi-identifiers become coordinates, sensitive ones are released."""

    ids: tuple[str, ...] = ()
    qis: tuple[str, ...] = ()
    sensitive: tuple[str, ...] = ()


@dataclass(frozen=True)
class Attribute:
    """One quasi-identifier: kind is num, cat, time, vec or None (told by its type)."""

    col: str
    kind: str | None = None
    scale: float | str = 1.0
    weight: float = 1.0
    unit: str = "day"


@dataclass(frozen=True)
class Metric:
    """L1, L2 or Linf over scaled coordinates; categories differ by their weight."""

    norm: str = "L2"
    dims: int = 0
    cat_weights: tuple[float, ...] = field(default=())

    def column(self, a: str, b: str) -> Column:
        """Distance of points aliased a and b, as a built-in expression; one over arrays where there are many coordinates."""
        return F.round(self.exact(a, b), DIGITS) if self.dims or self.cat_weights else F.lit(0.0)

    def within(self, a: str, b: str, rho: float) -> Column:
        """Whether ``column`` is at most rho, by the same slack as everywhere.

        Only distances that rounding may move over the edge are rounded.
        """
        exact = self.exact(a, b)
        return (exact <= float(rho)) | ((exact <= rho + max(2e-9, rho * 1e-14)) & (F.round(exact, DIGITS) <= rho + 1e-9))

    def exact(self, a: str, b: str) -> Column:
        """The distance before it is rounded."""
        if self.dims > WIDE:
            one = F.zip_with(f"{a}.num", f"{b}.num", lambda x, y: F.abs(x - y) if self.norm != "L2" else (x - y) * (x - y))
            fold = (lambda s, x: F.greatest(s, x)) if self.norm == "Linf" else (lambda s, x: s + x)
            total = F.aggregate(one, F.lit(0.0), fold)
            for k, w in enumerate(self.cat_weights):
                gap = F.when(F.col(f"{a}.cat")[k].eqNullSafe(F.col(f"{b}.cat")[k]), 0.0).otherwise(float(w) if self.norm != "L2" else float(w) * float(w))
                total = F.greatest(total, gap) if self.norm == "Linf" else total + gap
            return F.sqrt(total) if self.norm == "L2" else total
        gaps = [F.abs(F.col(f"{a}.num")[k] - F.col(f"{b}.num")[k]) for k in range(self.dims)]
        gaps += [F.when(F.col(f"{a}.cat")[k].eqNullSafe(F.col(f"{b}.cat")[k]), 0.0).otherwise(w) for k, w in enumerate(self.cat_weights)]
        if not gaps:
            return F.lit(0.0)
        if self.norm == "Linf":
            return F.greatest(*gaps) if len(gaps) > 1 else gaps[0]
        total = sum((g if self.norm == "L1" else g * g for g in gaps[1:]), gaps[0] if self.norm == "L1" else gaps[0] * gaps[0])
        return total if self.norm == "L1" else F.sqrt(total)

    def matrix(self, num: np.ndarray, cat: np.ndarray) -> np.ndarray:
        """All distances of a bounded instance, attribute by attribute."""
        n = len(num)
        out = np.zeros((n, n))

        def add(gap):
            if self.norm == "Linf":
                np.maximum(out, gap, out=out)
            else:
                out[...] += gap if self.norm == "L1" else gap * gap

        for k in range(num.shape[1]):
            add(np.abs(num[:, k, None] - num[None, :, k]))
        for k, w in enumerate(self.cat_weights):
            add(np.where(cat[:, k, None] == cat[None, :, k], 0.0, w))
        return np.round(np.sqrt(out) if self.norm == "L2" else out, DIGITS)


    def row(self, num: np.ndarray, cat: np.ndarray, at: int) -> np.ndarray:
        """Distances of one point to all."""
        gaps = [np.abs(num[:, k] - num[at, k]) for k in range(num.shape[1])]
        gaps += [np.where(cat[:, k] == cat[at, k], 0.0, w) for k, w in enumerate(self.cat_weights)]
        if not gaps:
            return np.zeros(len(num))
        if self.norm == "Linf":
            return np.round(np.max(gaps, axis=0), DIGITS)
        total = sum(gaps) if self.norm == "L1" else np.sqrt(sum(g * g for g in gaps))
        return np.round(total, DIGITS)


def split_roles(df: DataFrame, roles: RoleSpec) -> DataFrame:
    """The table without identifying columns."""
    return df.drop(*roles.ids)


def deidentify(df: DataFrame, ids) -> DataFrame:
    """Baseline: only the identifiers are removed."""
    return df.drop(*ids)


def _kind(df: DataFrame, a: Attribute) -> str:
    if a.kind:
        return a.kind
    t = df.schema[a.col].dataType
    if isinstance(t, T.ArrayType):
        return "vec"
    if isinstance(t, (T.TimestampType, T.DateType, T.TimestampNTZType)):
        return "time"
    return "num" if isinstance(t, T.NumericType) else "cat"


def remap(df: DataFrame, col: str, lookup: DataFrame, cols: list[str], bound: int = 100_000) -> DataFrame:
    """Replaces a column by coordinates of a lookup table; broadcast only if it has at most ``bound`` rows."""
    side = lookup.select(col, *cols)
    if side.limit(bound + 1).count() <= bound:
        side = F.broadcast(side)
    return df.join(side, col, "left").drop(col)


def build(df: DataFrame, attributes: list[Attribute], norm: str = "L2", pid: str | Column | None = None, sensitive=(), null_qi: str = "error", open_cost: Column | None = None, vec_dims: int = 0) -> tuple[DataFrame, Metric]:
    """POINTS(pid, num, cat, wt, open_cost, sens...) and the metric.

    null_qi: 'error' raises, 'drop' leaves such rows out, 'category' makes null a
    category of its own (categorical attributes only; other nulls are dropped).
    """
    kinds = [(a, _kind(df, a)) for a in attributes]
    checked = [a.col for a, k in kinds if null_qi != "category" or k != "cat"]
    if null_qi == "error":
        bad = df.where(" OR ".join(f"`{c}` IS NULL" for c in checked)).limit(1) if checked else None
        if bad is not None and not bad.isEmpty():
            raise NullQuasiIdentifier(", ".join(checked))
    elif checked:
        df = df.dropna(subset=checked)
    scales = {a.col: _scale(df, a, k) for a, k in kinds}
    num, cat, weights, dims = [], [], [], 0
    for a, k in kinds:
        c = F.col(a.col)
        if k == "time":
            micros = {"day": 86_400_000_000, "hour": 3_600_000_000, "second": 1_000_000}[a.unit]
            c = F.unix_micros(c.cast("timestamp")) / F.lit(float(micros))
        if k in ("num", "time"):
            num.append(F.array((c.cast("double") / F.lit(float(scales[a.col]))) * F.lit(float(a.weight))))
            dims += 1
        elif k == "vec":
            num.append(F.transform(c, lambda x: x.cast("double") / F.lit(float(scales[a.col])) * F.lit(float(a.weight))))
            dims += vec_dims
        else:
            cat.append(c.cast("string"))
            weights.append(a.weight)
    key = F.col(pid) if isinstance(pid, str) else pid if pid is not None else F.monotonically_increasing_id()
    points = df.select(
        key.cast("bigint").alias("pid"),
        (F.concat(*num) if num else F.array().cast("array<double>")).alias("num"),
        (F.array(*cat) if cat else F.array().cast("array<string>")).alias("cat"),
        F.lit(1).cast("bigint").alias("wt"),
        (open_cost if open_cost is not None else F.lit(0.0)).cast("double").alias("open_cost"),
        *[F.col(c).cast("string").alias(f"s_{c}") for c in sensitive],
    )
    return points, Metric(norm, dims, tuple(weights))


def _scale(df: DataFrame, a: Attribute, kind: str) -> float:
    if not isinstance(a.scale, str):
        return float(a.scale)
    c = F.col(a.col).cast("double")
    how = {"range": F.max(c) - F.min(c), "stddev": F.stddev(c), "iqr": F.percentile_approx(c, 0.75) - F.percentile_approx(c, 0.25)}[a.scale]
    return float(df.agg(how.alias("s")).first().s or 1.0) or 1.0


def edit_pairs(df: DataFrame, id: str, text: str, bound: int = 2000) -> DataFrame:
    """PAIRS(a, b, dist) of edit distances (code points) between all rows of a table of at most ``bound`` rows.

    The size is checked before one side is broadcast.  Null texts count as empty.
    """
    t = df.select(F.col(id).cast("bigint").alias("id"), F.coalesce(text, F.lit("")).alias("x"))
    n = t.limit(bound + 1).count()
    if n > bound:
        raise ValueError(f"more than {bound} texts")
    wide = t.repartition(min(max(n, 1), 32), "id").alias("l")
    return wide.join(F.broadcast(t.alias("r")), F.lit(True)).select(F.col("l.id").alias("a"), F.col("r.id").alias("b"), F.levenshtein("l.x", "r.x").cast("double").alias("dist"))


def function_pairs(df: DataFrame, id: str, column: str, distance, bound: int = 2000) -> DataFrame:
    """PAIRS(a, b, dist) of a metric given as a function of two Arrow-side arrays of values, for at most ``bound`` rows.

    distance: (pandas Series, pandas Series) -> Series of floats, called on batches.  The size is
    checked before one side is broadcast.
    """
    t = df.select(F.col(id).cast("bigint").alias("id"), F.col(column).alias("x"))
    n = t.limit(bound + 1).count()
    if n > bound:
        raise ValueError(f"more than {bound} rows")
    wide = t.repartition(min(max(n, 1), 32), "id").alias("l").join(F.broadcast(t.alias("r")), F.lit(True))

    def run(batches):
        for b in batches:
            yield b[["a", "b"]].assign(dist=distance(b["x"], b["y"]).astype(float))

    return wide.select(F.col("l.id").alias("a"), F.col("r.id").alias("b"), F.col("l.x").alias("x"), F.col("r.x").alias("y")).mapInPandas(run, "a bigint, b bigint, dist double")


def broken_axioms(pairs: DataFrame) -> DataFrame:
    """One row: how many PAIRS break a zero diagonal, the sign, the symmetry or the triangle inequality.

    Triangles are joined through their middle record, so the pairs must be those of a small table.
    """
    flat = pairs.agg(F.sum(((F.col("a") == F.col("b")) & (F.abs("dist") > 1e-9)).cast("bigint")).alias("diagonal"), F.sum((F.col("dist") < 0).cast("bigint")).alias("sign"))
    back = pairs.select(F.col("b").alias("a"), F.col("a").alias("b"), F.col("dist").alias("other"))
    skew = pairs.join(back, ["a", "b"], "left").agg(F.sum((F.col("other").isNull() | (F.abs(F.col("dist") - F.col("other")) > 1e-7)).cast("bigint")).alias("asymmetric"))
    first, second = pairs.select("a", F.col("b").alias("m"), F.col("dist").alias("d1")), pairs.select(F.col("a").alias("m"), "b", F.col("dist").alias("d2"))
    way = first.join(second, "m").groupBy("a", "b").agg(F.min(F.col("d1") + F.col("d2")).alias("way"))
    bent = pairs.join(way, ["a", "b"]).agg(F.sum((F.col("dist") > F.col("way") + 1e-7).cast("bigint")).alias("triangle"))
    return flat.crossJoin(skew).crossJoin(bent).select("diagonal", "sign", "asymmetric", "triangle")
