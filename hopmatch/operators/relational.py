"""Operators around the methods that Spark lacks or that need a particular shape."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """To each row of ``left`` the ``value`` of the latest row of ``right`` with its key, not after ``at``: one sort of both
    sides together, no pairs."""
    columns = [c for c in left.columns]
    both = left.withColumns({"_side": F.lit(1), "_value": F.lit(None).cast(right.schema[value].dataType)}).unionByName(
        right.select(key, at, F.col(value).alias("_value"), F.lit(0).alias("_side")), allowMissingColumns=True
    )
    order = Window.partitionBy(key).orderBy(at, "_side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last("_value", ignorenulls=True).over(order)).filter("_side = 1").select(*columns, value)


def interval_join(left: DataFrame, right: DataFrame, point: str, start: str, end: str, width: int) -> DataFrame:
    """Rows of ``left`` whose ``point`` lies in [start, end) of a row of ``right``: both go to bins of ``width``, an interval
    to each bin it meets, and are joined by bin."""
    bins = F.explode(F.sequence(F.floor(F.col(start) / width), F.floor((F.col(end) - 1) / width)))
    inside: Column = (F.col(point) >= F.col(start)) & (F.col(point) < F.col(end))
    return left.withColumn("_bin", F.floor(F.col(point) / width)).join(right.withColumn("_bin", bins), "_bin").filter(inside).drop("_bin")
