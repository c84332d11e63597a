"""Arrow batches of a bounded size between the JVM and Python workers."""

from __future__ import annotations

from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructField, StructType

#: Rows of a batch.  Texts may be long: the default of 10,000 rows can be a gigabyte in both processes.
BATCH_ROWS = 512


def bounded_batches(spark: SparkSession) -> None:
    """At most BATCH_ROWS rows in a batch of this session (a runtime setting; a smaller one is left alone)."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    now = int(spark.conf.get(key))
    if now <= 0 or now > BATCH_ROWS:
        spark.conf.set(key, BATCH_ROWS)


def with_made(docs: DataFrame, column: str, fields: list[StructField], setup: Callable[[], Callable[[list], list]], keep: list[str] | None = None) -> DataFrame:
    """``docs`` (or its columns ``keep``) with new columns made in Python from one of its columns; columns of their names are replaced, others kept whatever they are called.

    ``setup()`` is called once in a worker and gives a function from a list of values to one Arrow array for each field.
    The columns travel as one struct beside the values.
    """
    import pyarrow as pa

    bounded_batches(docs.sparkSession)
    names = {f.name.lower() for f in fields}
    kept = [c for c in keep or docs.columns if c.lower() not in names]
    whole = StructType([f for f in docs.schema if f.name in kept])
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in kept]).alias("doc"), F.col(f"`{column}`").alias("value"))
    schema = StructType([StructField("doc", whole), *fields])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        make = setup()
        for batch in batches:
            for i in range(0, batch.num_rows, BATCH_ROWS // 2):
                part = batch.slice(i, BATCH_ROWS // 2)
                yield pa.RecordBatch.from_arrays([part.column(0), *make(part.column(1).to_pylist())], [f.name for f in schema])

    made = rows.mapInArrow(run, schema)
    return made.select(*[F.col("doc").getField(c).alias(c) for c in kept], *[F.col(f.name) for f in fields])
