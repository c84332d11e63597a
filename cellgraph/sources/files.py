"""Edge lists and adjacency lines as files."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", src: str = "src", dst: str = "dst", weight: str | None = None, schema: str | None = None, **options) -> DataFrame:
    """Edges (src, dst[, weight]) from parquet, csv, tsv, json or orc."""
    if fmt == "tsv":
        fmt, options = "csv", {"sep": "\t"} | options
    reader = spark.read.format(fmt).options(**options)
    df = (reader.schema(schema) if schema else reader).load(path)
    return df.select(F.col(src).cast("long").alias("src"), F.col(dst).cast("long").alias("dst"), *([F.col(weight).alias("weight")] if weight else []))


def _default_parse(lines: DataFrame) -> DataFrame:
    cut = lines.select(F.split("value", "\t").alias("p"))
    return cut.select(F.col("p")[0].cast("long").alias("src"), F.explode(F.split(F.col("p")[1], " ")).alias("d")).where("d <> ''").select("src", F.col("d").cast("long").alias("dst"))


def read_adjacency(spark: SparkSession, path: str, parse: Callable[[DataFrame], DataFrame] = _default_parse) -> DataFrame:
    """Edges from lines 'id<TAB>neighbour neighbour ...'; ``parse`` replaces the rule, from a frame of lines to edges."""
    return parse(spark.read.text(path))


def write_adjacency(edges: DataFrame, path: str) -> None:
    near = edges.groupBy("src").agg(F.array_sort(F.collect_list("dst")).alias("near"))
    near.select(F.concat_ws("\t", F.col("src").cast("string"), F.array_join(F.transform("near", lambda d: d.cast("string")), " ")).alias("value")).write.mode("overwrite").text(path)
