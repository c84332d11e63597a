"""Functions for SQL: host of a URL, the portable sampler, adjacency lines, links of a page, a profile of a block."""

from __future__ import annotations

import re

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf


@pandas_udf(T.StringType())
def host_of(url: pd.Series) -> pd.Series:
    return url.str.extract(r"^https?://([^/?#]+)", expand=False).fillna("")


@pandas_udf(T.BooleanType())
def sampled(key: pd.Series, share: pd.Series, round_no: pd.Series) -> pd.Series:
    """The same choice as ``portable_sample``."""
    a = key % 1_000_003
    return ((31 * a * a + 7919 * a + 104_729 * round_no + 7) % 1_000_003) < (share * 1_000_003).astype("int64")


@pandas_udf(T.DoubleType())
def spread(values: pd.Series) -> float:
    """Largest minus smallest of a group."""
    return float(values.max() - values.min()) if len(values) else 0.0


@udtf(returnType=T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType())]))
class ParseAdjacency:
    def eval(self, line: str):
        src, _, near = (line or "").partition("\t")
        for d in near.split():
            yield int(src), int(d)


@udtf(returnType=T.StructType([T.StructField("place", T.IntegerType()), T.StructField("word", T.StringType())]))
class ExpandLinks:
    def eval(self, html: str):
        for i, word in enumerate(re.findall(r'<li><a href="/[^"]*">([^<]*)</a></li>', html or "")):
            yield i, word


def register(spark: SparkSession) -> None:
    spark.udf.register("host_of", host_of)
    spark.udf.register("sampled", sampled)
    spark.udf.register("spread", spread)
    spark.udtf.register("parse_adjacency", ParseAdjacency)
    spark.udtf.register("expand_links", ExpandLinks)
