"""Dense numbers for keys, and running sums, without a window over everything."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from cellgraph.runtime.staging import stage


def recode_ids(df: DataFrame, key: str, out: str = "new_id") -> DataFrame:
    """Distinct keys with numbers from 0 in key order: ranges are counted, then numbered each from its start."""
    ranges = stage(df.select(key).where(F.col(key).isNotNull()).distinct().repartitionByRange(key).withColumn("_part", F.spark_partition_id()), "recode")
    starts = ranges.groupBy("_part").count().withColumn("_from", F.coalesce(F.sum("count").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    place = F.row_number().over(Window.partitionBy("_part").orderBy(key)) - 1
    return ranges.withColumn("_at", place).join(F.broadcast(starts.drop("count")), "_part").select(key, (F.col("_from") + F.col("_at")).cast("long").alias(out))


def prefix_sums(df: DataFrame, order: str, value: str, out: str) -> DataFrame:
    """``df`` with the sum of ``value`` over the rows before it in ``order`` (distinct); two passes by ranges."""
    ranges = stage(df.repartitionByRange(order).withColumn("_part", F.spark_partition_id()), "prefix")
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    starts = ranges.groupBy("_part").agg(F.sum(value).alias("_s")).withColumn("_from", F.coalesce(F.sum("_s").over(before), F.lit(0)))
    own = F.coalesce(F.sum(value).over(Window.partitionBy("_part").orderBy(order).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return ranges.withColumn("_own", own).join(F.broadcast(starts.drop("_s")), "_part").withColumn(out, F.col("_from") + F.col("_own")).drop("_part", "_own", "_from")
