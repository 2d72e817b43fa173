"""Range, interval and as-of joins by binning, which Spark would otherwise plan as nested loops."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def micros(ts: str) -> Column:
    return F.unix_micros(F.col(ts).cast("timestamp"))


def binned_join(left: DataFrame, right: DataFrame, left_at: Column, right_at: Column, width: int, residual: Column) -> DataFrame:
    """Pairs with 0 <= right_at - left_at <= width: each left row looks into its own bin and the next; the equality on
    bins lets Spark hash and AQE split hot bins."""
    first = F.floor(left_at / width)
    a = left.withColumn("_bin", F.explode(F.array(first, first + 1)))
    b = right.withColumn("_bin", F.floor(right_at / width))
    return a.join(b, "_bin").filter(residual).drop("_bin")


def as_of(left: DataFrame, right: DataFrame, by: list[str], left_at: str, right_at: str, carry: list[str]) -> DataFrame:
    """Each left row with the latest right row of its group at or before it: one union and one running last value over
    groups, no join.  ``carry`` are right columns; missing partners give nulls."""
    from pyspark.sql import Window

    marked = left.select("*", F.col(left_at).alias("_at"), F.lit(1).alias("_side"), F.lit(None).cast(right.select(F.struct(*carry).alias("c")).schema["c"].dataType).alias("_row"))
    other = right.select(*by, F.col(right_at).alias("_at"), F.lit(0).alias("_side"), F.struct(*carry).alias("_row"))
    both = marked.unionByName(other, allowMissingColumns=True)
    last = F.last("_row", ignorenulls=True).over(Window.partitionBy(*by).orderBy("_at", "_side").rowsBetween(Window.unboundedPreceding, 0))
    return both.withColumn("_last", last).filter("_side = 1").select(*left.columns, "_last.*")
