"""Operators around dependency discovery that Spark has no single call for: as-of and range joins, top-k per group, long and wide shapes."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, by: Sequence[str], left_time: str, right_time: str, values: Sequence[str]) -> DataFrame:
    """Every left row with the ``values`` of the newest right row of its key at or before its time (null if none). Both sides go through
    one shuffle by key and one sorted pass; right rows of equal time: the largest values win."""
    found = F.struct(F.col(right_time).alias("_t"), *values)
    events = right.select(*by, F.col(right_time).alias("_at"), F.lit(0).alias("_side"), found.alias("_found"), F.lit(None).cast(left.schema).alias("_row"))
    asked = left.select(*by, F.col(left_time).alias("_at"), F.lit(1).alias("_side"), F.lit(None).cast(events.schema["_found"].dataType).alias("_found"), F.struct(*left.columns).alias("_row"))
    past = Window.partitionBy(*by).orderBy("_at", "_side", "_found").rowsBetween(Window.unboundedPreceding, 0)
    seen = events.unionByName(asked).withColumn("_last", F.last("_found", ignorenulls=True).over(past))
    return seen.where("_side = 1").select("_row.*", *(F.col(f"_last.{v}").alias(v) for v in values))


def range_join(points: DataFrame, ranges: DataFrame, point: str, low: str, high: str, width: float) -> DataFrame:
    """Pairs with low <= point < high. Ranges enter every bin of ``width`` that they touch, a point its own, so the join is on equal bins."""
    bins = F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))
    binned = ranges.where(F.col(low) < F.col(high)).withColumn("_bin", F.explode(bins))
    met = points.withColumn("_bin", F.floor(F.col(point) / width)).join(binned, "_bin")
    return met.where((F.col(point) >= F.col(low)) & (F.col(point) < F.col(high))).drop("_bin")


def top_k(df: DataFrame, by: Sequence[str], order: Sequence[Column], k: int) -> DataFrame:
    """The first k rows of each group. Spark cuts each task's rows to k a group before the shuffle (WindowGroupLimit)."""
    return df.withColumn("_rank", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("_rank") <= k).drop("_rank")


def pivoted(df: DataFrame, rows: Sequence[str], column: str, values: Sequence[object], agg: Column) -> DataFrame:
    """Wide shape over a stated list of values (no job to find them)."""
    return df.groupBy(*rows).pivot(column, list(values)).agg(agg)


def unpivoted(df: DataFrame, keep: Sequence[str], names: Sequence[str]) -> DataFrame:
    """Long shape: keep..., name, value."""
    return df.unpivot(list(keep), list(names), "name", "value")
