"""Joins that are no plain equality: ranges, intervals, the last row before."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from cellgraph.runtime.staging import small_enough


def range_slots(points: DataFrame, column: str, cuts: list[float]) -> DataFrame:
    """(id, slot): how many cuts are not above the value.  The cuts are a short literal list, so nothing is joined."""
    return points.select("id", F.size(F.filter(F.lit(sorted(cuts)).cast("array<double>"), lambda c: c <= F.col(column))).cast("long").alias("slot"))


def interval_pairs(events: DataFrame, key: str, time: str, seconds: int) -> DataFrame:
    """(a, b): rows b after a by at most ``seconds``, b later in key order.

    Time is cut into buckets of that length; a row meets its own bucket and the next, by an equality that Spark
    can shuffle, and the exact test follows.
    """
    us = F.expr(f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ '1970-01-01 00:00:00', {time})")
    rows = events.select(F.col(key).alias("k"), us.alias("t")).withColumn("bucket", F.floor(F.col("t") / (seconds * 1_000_000)))
    left = rows.select(F.col("k").alias("a"), F.col("t").alias("ta"), F.explode(F.array(F.col("bucket"), F.col("bucket") + 1)).alias("bucket"))
    right = rows.select(F.col("k").alias("b"), F.col("t").alias("tb"), "bucket")
    return left.join(right, "bucket").where((F.col("a") < F.col("b")) & (F.col("tb") >= F.col("ta")) & (F.col("tb") - F.col("ta") <= seconds * 1_000_000)).select("a", "b")


def asof_last(points: DataFrame, history: DataFrame, by: str, time: str, key: str) -> DataFrame:
    """(key, by, last_id): for each point the last row of ``history`` with the same ``by`` before it; one window over the union, no join."""
    a = points.select(F.col(key), F.col(by), F.col(time), F.lit(None).cast("long").alias("_h"), F.lit(True).alias("_p"))
    b = history.select(F.col(key), F.col(by), F.col(time), F.col(key).alias("_h"), F.lit(False).alias("_p"))
    before = Window.partitionBy(by).orderBy(time, key).rowsBetween(Window.unboundedPreceding, -1)
    return a.unionByName(b).withColumn("last_id", F.last("_h", ignorenulls=True).over(before)).where("_p").select(key, by, "last_id")


def within_bands(rows: DataFrame, value: str, bands: DataFrame, most: int = 10_000) -> DataFrame:
    """Rows with the bands (lo, hi, ...) that hold their value; bands may overlap.  A nested loop against a side of a checked size."""
    if not small_enough(bands, most):
        raise ValueError(f"more than {most} bands; range_slots() takes sorted cuts")
    return rows.join(F.broadcast(bands), (F.col(value) >= F.col("lo")) & (F.col(value) < F.col("hi")))
