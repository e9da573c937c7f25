"""Joins that Spark has no operator for: by ranges of numbers, by the last value before a time, and by intervals of time."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def range_join(points: DataFrame, spans: DataFrame, point: str, low: str, high: str, width: int) -> DataFrame:
    """Rows of ``points`` with the spans that hold them, both ends included: an equality of slots of ``width`` and two bounds.

    A span is repeated for each slot that it touches, so that ``width`` should be about the length of a span.
    """
    at = F.floor(F.col(point) / width)
    slots = spans.withColumn("__slot", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    inside = (F.col(point) >= F.col(low)) & (F.col(point) <= F.col(high))
    return points.withColumn("__slot", at).join(slots, "__slot").filter(inside).drop("__slot")


def asof_join(left: DataFrame, right: DataFrame, by: list[str], at: str, value: str, to: str) -> DataFrame:
    """``left`` with ``to``: the ``value`` of the last row of ``right`` of the same ``by`` at or before ``at``, or null.

    The two are united and a running last value carried over; ``left`` comes after ``right`` at equal times. Rows of
    ``right`` that share a time are taken by their greatest value.
    """
    own = left.select("*", F.lit(None).cast(right.schema[value].dataType).alias("__value"), F.lit(1).alias("__side"))
    other = right.groupBy(*by, at).agg(F.max(value).alias("__value")).withColumn("__side", F.lit(0))
    rows = own.unionByName(other, allowMissingColumns=True)
    last = F.last("__value", ignorenulls=True).over(Window.partitionBy(*by).orderBy(at, "__side").rowsBetween(Window.unboundedPreceding, 0))
    return rows.withColumn(to, last).filter("__side = 1").drop("__value", "__side")


def interval_join(left: DataFrame, right: DataFrame, by: list[str], at: str, other: str, seconds: int) -> DataFrame:
    """Pairs of rows of the same ``by`` whose times ``at`` and ``other`` lie at most ``seconds`` apart, the second not before the first."""
    slot = lambda c: F.floor(F.unix_timestamp(c) / seconds)
    near = right.withColumn("__slot", F.explode(F.array(slot(F.col(other)) - 1, slot(F.col(other)))))
    apart: Column = F.unix_micros(F.col(other)) - F.unix_micros(F.col(at))
    return left.withColumn("__slot", slot(F.col(at))).join(near, [*by, "__slot"]).filter((apart >= 0) & (apart <= seconds * 1_000_000)).drop("__slot")
