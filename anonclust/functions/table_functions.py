"""Table functions for SQL: neighbour cells of a grid, graphs of formulas, guesses of a search."""

from __future__ import annotations

import itertools
import math

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="x bigint, y bigint")
class NeighbourCells:
    """The nine grid cells around a point, of a side; null coordinates have none."""

    def eval(self, x: float, y: float, side: float):
        if x is None or y is None or not side or side <= 0:
            return
        x, y, side = float(x), float(y), float(side)
        for dx, dy in itertools.product((-1, 0, 1), repeat=2):
            yield math.floor(x / side) + dx, math.floor(y / side) + dy


@udtf(returnType="a string, b string")
class FormulaEdges:
    """Edges of the graph of a formula: clauses parted by ';', literals by blanks; bad text gives an error."""

    def eval(self, formula: str, r: int):
        from anonclust.operators.hardness import from_cnf

        clauses = [[int(x) for x in c.split()] for c in (formula or "").split(";") if c.strip()]
        yield from from_cnf(clauses, r)[1]


@udtf(returnType="step int, guess double")
class GuessLadder:
    """Guesses from a lower bound to four times it, each larger than the last by a share."""

    def eval(self, lower: float, share: float):
        if lower is None or share is None or lower < 0 or share <= 0:
            return
        lower, share = float(lower), float(share)
        step, guess = 0, lower
        yield step, guess
        while guess < 4 * lower:
            step, guess = step + 1, min(4 * lower, guess * (1 + share))
            yield step, guess


def register(spark: SparkSession) -> None:
    """Makes neighbour_cells, formula_edges and guess_ladder callable from SQL in this session."""
    for name, f in (("neighbour_cells", NeighbourCells), ("formula_edges", FormulaEdges), ("guess_ladder", GuessLadder)):
        spark.udtf.register(name, f)
