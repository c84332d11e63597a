"""Structured Streaming over the event table: windows, joins, deduplication, incremental components, online placement."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cellgraph.runtime.staging import new_path, stage
from cellgraph.sources.tables import table


EPOCH = "TIMESTAMP_NTZ '1970-01-01 00:00:00'"


def stream_events(spark: SparkSession, sf_dir: str, late_every: int = 0) -> DataFrame:
    """The event files as a stream; with ``late_every`` each so many-th event bears a time two hours earlier."""
    given = table(spark, sf_dir, "events")
    schema = given.schema
    events = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").option("recursiveFileLookup", "false").parquet(sf_dir)
    if late_every:
        events = events.withColumn("ts", F.when(F.col("event_id") % late_every == 0, F.expr("ts - INTERVAL 2 HOURS")).otherwise(F.col("ts")))
    if dict(given.dtypes)["ts"] == "timestamp_ntz":  # event time must be an instant: the given times are taken as UTC
        events = events.withColumn("ts", F.timestamp_micros(F.expr(f"timestampdiff(MICROSECOND, {EPOCH}, ts)")))
    return events


def as_given(instant: str) -> Column:
    """An instant as the time without zone that was given."""
    return F.expr(f"timestampadd(MICROSECOND, unix_micros({instant}), {EPOCH})")


def run_available(stream: DataFrame, mode: str = "append", label: str = "stream", each: Callable[[DataFrame, int], None] | None = None) -> DataFrame:
    """Run the stream over what is there and return the sink's rows.

    Append goes to a Parquet sink; complete and update replace a table after every batch.  Sink and checkpoint
    are in the shared folder.
    """
    spark = stream.sparkSession
    path, check = new_path(spark, label), new_path(spark, f"{label}-checkpoint")
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", check).trigger(availableNow=True)
    if each is not None:
        writer = writer.foreachBatch(each)
    elif mode == "append":
        writer = writer.format("parquet").option("path", path)
    else:
        writer = writer.foreachBatch(lambda batch, _: batch.write.mode("overwrite").parquet(path))
    q = writer.start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(path) if each is None else None


def run_in_memory(stream: DataFrame, mode: str = "append") -> DataFrame:
    """As ``run_available`` with the memory sink, which holds the result on the driver: for small results and for looking at them."""
    spark = stream.sparkSession
    name = new_path(spark, "memory").rsplit("-", 1)[1]
    q = stream.writeStream.outputMode(mode).format("memory").queryName(f"stream_{name}").option("checkpointLocation", new_path(spark, "memory-checkpoint")).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(f"stream_{name}")


def tumbling_counts(events: DataFrame, width: str = "1 day") -> DataFrame:
    """(start, user_id, n) by windows of event time."""
    return events.withWatermark("ts", "1 hour").groupBy(F.window("ts", width).alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "user_id", "n")


def sliding_counts(events: DataFrame, width: str = "1 day", slide: str = "6 hours") -> DataFrame:
    return events.withWatermark("ts", "1 hour").groupBy(F.window("ts", width, slide).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def session_counts(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return events.withWatermark("ts", "1 hour").groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "user_id", "n")


class IncrementalComponents:
    """Labels kept in a table; each batch of arcs is folded in by components of the labels that it links."""

    def __init__(self, spark: SparkSession):
        self.spark, self.labels = spark, None

    def fold(self, arcs: DataFrame, _: int = 0) -> None:
        from cellgraph.model import Graph
        from cellgraph.operators.components import components

        arcs = stage(arcs.select("src", "dst"), "batch")
        seen = arcs.select(F.col("src").alias("id")).unionAll(arcs.select(F.col("dst").alias("id"))).distinct()
        old = self.labels if self.labels is not None else seen.select("id", F.col("id").alias("label")).limit(0)
        fresh = seen.join(old, "id", "left_anti").select("id", F.col("id").alias("label"))
        labels = stage(old.unionAll(fresh), "labels")
        ends = lambda c: labels.select(F.col("id").alias(c), F.col("label").alias(f"{c}_label"))
        links = arcs.join(ends("src"), "src").join(ends("dst"), "dst").select(F.col("src_label").alias("src"), F.col("dst_label").alias("dst")).where("src <> dst").distinct()
        links = stage(links, "label-arcs")
        if not links.isEmpty():
            touched = links.select(F.col("src").alias("id")).unionAll(links.select(F.col("dst").alias("id"))).distinct()
            new = components(Graph(touched, links, directed=True)).values.select(F.col("id").alias("label"), "component")
            labels = stage(labels.join(new, "label", "left").select("id", F.coalesce("component", "label").alias("label")), "labels")
        self.labels = labels


class OnlineGreedy:
    """Streaming-greedy placement by batches: neighbours placed before count, loads are those after the last batch."""

    def __init__(self, spark: SparkSession, k: int, capacity: float):
        self.spark, self.k, self.capacity, self.placed = spark, k, capacity, None

    def place(self, arcs: DataFrame, _: int = 0) -> None:
        arcs = stage(arcs.select("src", "dst"), "batch")
        both = arcs.unionAll(arcs.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
        seen = both.select(F.col("src").alias("id")).distinct()
        old = self.placed if self.placed is not None else seen.select("id", F.lit(0).alias("worker")).limit(0)
        fresh = seen.join(old, "id", "left_anti")
        loads = dict(old.groupBy("worker").count().collect())  # k rows
        weights = F.array(*[F.lit(max(0.0, 1 - loads.get(w, 0) / self.capacity)) for w in range(self.k)])
        near = both.join(old.withColumnRenamed("id", "dst"), "dst").groupBy(F.col("src").alias("id"), "worker").agg(F.count("*").alias("n"))
        best = near.groupBy("id").agg(F.max_by("worker", F.struct(F.col("n") * F.get(weights, F.col("worker")), -F.col("worker"))).alias("worker"))
        new = fresh.join(best, "id", "left").select("id", F.coalesce("worker", F.pmod(F.xxhash64("id"), F.lit(self.k)).cast("int")).cast("int").alias("worker"))
        self.placed = stage(old.select("id", F.col("worker").cast("int").alias("worker")).unionAll(new), "placed")


class MutationLog:
    """A graph that follows a log of arcs added and deleted, and its components after every batch.

    Of several entries for one arc in a batch the last one (by ``at``) counts.  Arcs added are folded into the labels;
    a batch that deletes labels the vertices of the components that it touched anew, and no others.
    """

    def __init__(self, spark: SparkSession):
        self.spark, self.arcs, self.labels = spark, None, IncrementalComponents(spark)

    def apply(self, log: DataFrame, _: int = 0) -> None:
        """``log``: at, op ('add' or 'delete'), src, dst."""
        from cellgraph.model import Graph
        from cellgraph.operators.components import components

        last = stage(log.groupBy("src", "dst").agg(F.max_by("op", "at").alias("op")), "log")
        added, gone = last.where("op = 'add'").select("src", "dst"), last.where("op = 'delete'").select("src", "dst")
        old = self.arcs if self.arcs is not None else added.limit(0)
        lost = stage(old.join(gone, ["src", "dst"], "left_semi"), "lost-arcs")
        self.arcs = stage(old.join(last.select("src", "dst"), ["src", "dst"], "left_anti").unionAll(added), "live-arcs")
        if not lost.isEmpty():
            labels = self.labels.labels
            torn = labels.join(lost.select(F.col("src").alias("id")), "id", "left_semi").select("label").distinct()
            members = stage(labels.join(torn, "label", "left_semi").select("id"), "torn")
            inside = old.join(gone, ["src", "dst"], "left_anti").join(members.withColumnRenamed("id", "src"), "src", "left_semi").select("src", "dst")
            anew = components(Graph(members, inside, directed=True)).values.select("id", F.col("component").alias("label"))
            self.labels.labels = stage(labels.join(members, "id", "left_anti").select("id", "label").unionAll(anew), "labels")
        if not added.isEmpty():
            self.labels.fold(added)
