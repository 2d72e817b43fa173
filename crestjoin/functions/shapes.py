"""Score shapes: six ways in which the scores of a sorted input can fall, as whole numbers of up to 10**9.

All map a uniform price onto the shape, keep the order, and have the same SQL text in both engines.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators.places import placed

U = "((l_extendedprice - 900) / 104100)"


def _share(t: float) -> str:
    """A share t of all scores lies in the upper half of the range, the rest below a tenth."""
    return f"CASE WHEN {U} >= {1 - t} THEN 0.5 + 0.5 * ({U} - {1 - t}) / {t} ELSE 0.1 * {U} / {1 - t} END"


#: By name, the shape of one row's price as SQL; 'exponential' goes by rank and isn't here.
SHAPES = {
    "uniform": U,
    "sublinear": f"1 - sqrt(greatest(0, 1 - {U}))",
    "share_1": _share(0.01),
    "share_01": _share(0.001),
    "share_005": _share(0.0005),
}
DECAY = 5


def whole(expression: str) -> str:
    return f"CAST(round(1e9 * ({expression})) AS BIGINT)"


def shaped(lines: DataFrame, shape: str, ids: list[str]) -> tuple[DataFrame, Column]:
    """(rows, score) of a slice of ``lineitem``.  The exponential shape needs each row's rank, by a range-partitioned sort."""
    if shape != "exponential":
        return lines, F.expr(whole(SHAPES[shape]))
    ranked, n = placed(lines, [F.col("l_extendedprice").desc()], [F.col(c) for c in ids])
    return ranked.withColumnRenamed("place", "_place").withColumn("_n", F.lit(n)), F.expr(f"CAST(round(1e9 * exp(-_place / {DECAY}e0)) AS BIGINT) + _n - _place")


def shaped_sql(source: str, shape: str, ids: list[str]) -> tuple[str, str]:
    if shape != "exponential":
        return source, whole(SHAPES[shape])
    placed = f"(SELECT *, row_number() OVER (ORDER BY l_extendedprice DESC, {', '.join(ids)}) - 1 AS _place, count(*) OVER () AS _n FROM {source} s)"
    return placed, f"CAST(round(1e9 * exp(-_place / {DECAY}e0)) AS BIGINT) + _n - _place"
