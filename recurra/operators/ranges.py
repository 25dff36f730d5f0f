"""Interval join: points and the intervals that hold them, by buckets instead of a cross join."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def interval_join(points: DataFrame, intervals: DataFrame, at: str, low: str, high: str, width: int) -> DataFrame:
    """All columns of both sides where ``low <= at <= high`` (whole numbers).

    Points fall into one bucket of ``width``, intervals into each that they touch, so the join is on the bucket's number; ``width`` near the
    usual length of an interval keeps the copies few. Rows with a null, and intervals that end before they begin, meet nothing. Column
    names of the two sides must differ.
    """
    bucket = "bucket"
    while bucket in points.columns or bucket in intervals.columns:
        bucket += "_"
    number = lambda c: F.floor(F.col(c) / F.lit(width)).cast("long")
    left = points.where(F.col(at).isNotNull()).withColumn(bucket, number(at))
    right = intervals.where(F.col(low) <= F.col(high)).withColumn(bucket, F.explode(F.sequence(number(low), number(high))))
    return left.join(right, bucket).where(F.col(at).between(F.col(low), F.col(high))).drop(bucket)
