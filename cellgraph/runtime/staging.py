"""Tables written once to the folder that driver and executors share, and read back.

The folder is the one the session names in ``spark.checkpoint.dir``.  Only a local session that names none
(tests) gets a folder of its own; on a cluster a machine-local folder would lose the files with its machine.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The shared folder of this session; set for local sessions that have none."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if named:
        if not spark.sparkContext.getCheckpointDir():
            spark.sparkContext.setCheckpointDir(named)
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="cellgraph-"))
    return spark.sparkContext.getCheckpointDir().rstrip("/")


def new_path(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/staged/{label}-{uuid.uuid4().hex}"


def stage(df: DataFrame, label: str, path: str | None = None, narrow: bool = False) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and return a scan of it (lineage ends here).

    ``narrow`` is for tables of short rows that come out of a shuffle: a sixteenth of the session's shuffle
    partitions write them (8 at least), as many small files cost more than they hold.
    """
    path = path or new_path(df.sparkSession, label)
    if narrow:
        df = df.coalesce(max(8, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")) // 16))
    df.write.mode("overwrite").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def drop_path(spark: SparkSession, path: str) -> None:
    """Delete a staged folder through the file system that holds it."""
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


class Scratch:
    """Staged tables of a loop: of each label the last ``keep`` stay, older folders are deleted as new ones are written."""

    def __init__(self, spark: SparkSession, keep: int = 2):
        self.spark, self.keep, self.paths = spark, keep, {}

    def stage(self, df: DataFrame, label: str) -> DataFrame:
        path = new_path(self.spark, label)
        out = stage(df, label, path)
        mine = self.paths.setdefault(label, [])
        mine.append(path)
        while len(mine) > self.keep:
            drop_path(self.spark, mine.pop(0))
        return out

    def drop(self, *labels: str) -> None:
        """Delete all folders of these labels."""
        for label in labels:
            for path in self.paths.pop(label, []):
                drop_path(self.spark, path)


def small_enough(df: DataFrame, rows: int) -> bool:
    """True if ``df`` has at most ``rows`` rows; reads no more than rows + 1 of them."""
    return df.limit(rows + 1).count() <= rows


def in_files(df: DataFrame, source: DataFrame, each: int = 64 << 20) -> DataFrame:
    """``df`` in at most so many partitions as ``source`` has stretches of ``each`` bytes (four times the cores at least).

    A scan of many small files or splits would else write as many small files; larger ones are not touched, as
    coalescing only joins partitions.
    """
    most = 2**31 - 1  # a source without statistics counts as endless
    size = int(str(source._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return df.coalesce(min(most, max(4 * df.sparkSession.sparkContext.defaultParallelism, -(-size // each))))
