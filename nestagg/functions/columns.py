"""Dictionary and array functions on columns, and joins over ranges of time."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def map_add(a: Column, b: Column) -> Column:
    """Dictionary addition in a cell: keys of both, absent values are zero."""
    return F.map_zip_with(a, b, lambda _, x, y: F.coalesce(x, F.lit(0)) + F.coalesce(y, F.lit(0)))


def map_scale(a: Column, by) -> Column:
    return F.transform_values(a, lambda _, v: v * by)


def array_dot(a: Column, b: Column) -> Column:
    """Inner product of two dense rows, in doubles."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)


def interval_join(left: DataFrame, right: DataFrame, *, on: str, left_time: str, right_time: str, seconds: int, left_id: str, right_id: str) -> DataFrame:
    """(a, b) pairs of equal ``on`` with right time in (left time, left time + seconds].

    Time is cut into buckets of that length; a left row meets its own bucket and the next, so the join is an
    equi-join on (key, bucket) with a residual range, whose skew the engine can split.
    """
    sec = lambda c: F.unix_timestamp(F.col(c).cast("timestamp"))
    a = left.select(F.col(left_id).alias("a"), F.col(on).alias("ka"), F.col(left_time).alias("ta"), F.floor(sec(left_time) / seconds).alias("ba"))
    a = a.withColumn("ba", F.explode(F.array("ba", F.col("ba") + 1)))
    b = right.select(F.col(right_id).alias("b"), F.col(on).alias("kb"), F.col(right_time).alias("tb"), F.floor(sec(right_time) / seconds).alias("bb"))
    within = (F.col("tb") > F.col("ta")) & (F.col("tb") <= F.col("ta") + F.expr(f"interval {int(seconds)} seconds"))
    return a.join(b, (F.col("ka") == F.col("kb")) & (F.col("ba") == F.col("bb")) & within).select("a", "b")
