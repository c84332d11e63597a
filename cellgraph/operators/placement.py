"""Blocks to workers, localised arcs, the block store on disk, and measures of both."""

from __future__ import annotations

import heapq
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from cellgraph.model import Blocks, Graph
from cellgraph.operators.components import route
from cellgraph.runtime.staging import stage

#: Blocks that the driver places one by one, largest first; of the others it places the counts of each size.
DRIVER_BLOCKS = 1_000_000
BROADCAST_ROWS = 100_000


def assign_workers(sizes: DataFrame, k: int) -> DataFrame:
    """(block, size, worker): largest block first, each to the worker with the least load (the lowest number of equals).

    At most DRIVER_BLOCKS blocks reach the driver.  Of the smaller ones beyond them it gets how many there are of each
    size, finds which workers such a run goes to in turn, and the blocks look their turn up by rank in their size, so
    the placement is the same as if all had been placed one by one.
    """
    spark = sizes.sparkSession
    head = sizes.select("block", "size").orderBy(F.desc("size"), "block").limit(DRIVER_BLOCKS).collect()
    heap = [(0, w) for w in range(k)]
    placed = []
    for block, size in head:
        load, w = heapq.heappop(heap)
        placed.append((block, size, w))
        heapq.heappush(heap, (load + size, w))
    out = spark.createDataFrame(placed, "block bigint, size bigint, worker int")
    if len(head) == DRIVER_BLOCKS:
        least = head[-1]
        rest = sizes.where((F.col("size") < least["size"]) | ((F.col("size") == least["size"]) & (F.col("block") > least["block"])))
        ranges = stage(rest.select("block", "size").repartitionByRange("size", "block").withColumn("_part", F.spark_partition_id()), "rest")
        loads = [load for load, _ in sorted(heap, key=lambda x: x[1])]
        counts = ranges.groupBy("size").count().orderBy(F.desc("size")).collect()  # d sizes need d * d / 2 vertices
        turns = spark.createDataFrame([(size, _turns(loads, size, count)) for size, count in counts], "size bigint, _turns array<struct<from: bigint, workers: array<int>>>")
        before = Window.partitionBy("size").orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
        starts = ranges.groupBy("_part", "size").count().withColumn("_from", F.coalesce(F.sum("count").over(before), F.lit(0))).drop("count")
        own = F.row_number().over(Window.partitionBy("_part", "size").orderBy("block")) - 1
        few = len(counts) <= BROADCAST_ROWS
        near = lambda df: F.broadcast(df) if few else df
        at = ranges.withColumn("_own", own).join(near(starts), ["_part", "size"]).join(near(turns), "size").withColumn("_n", F.col("_from") + F.col("_own"))
        turn = at.select("block", "size", "_n", F.element_at(F.filter("_turns", lambda t: t["from"] <= F.col("_n")), -1).alias("_t"))
        worker = F.get("_t.workers", ((F.col("_n") - F.col("_t.from")) % F.size("_t.workers")).cast("int"))
        out = out.unionByName(turn.select("block", "size", worker.alias("worker")))
    return out


def _turns(loads: list[int], size: int, count: int) -> list[tuple[int, list[int]]]:
    """The least-loaded rule for ``count`` blocks of one size: from which rank on which workers take them in turn; ``loads`` grow.

    Workers within one size of the least load take one block each, in order of load, and again so until the next
    worker's load is reached; there are at most as many such stretches as workers.
    """
    if not size:
        return [(0, [loads.index(min(loads))])]
    out, done = [], 0
    while done < count:
        low = min(loads)
        turn = sorted((w for w, load in enumerate(loads) if load < low + size), key=lambda w: (loads[w], w))
        above = [load for load in loads if load >= low + size]
        taken = min([count - done, *([(min(above) - low) // size * len(turn)] if above else [])])
        for n, w in enumerate(turn):
            loads[w] += size * (taken // len(turn) + (n < taken % len(turn)))
        out.append((done, turn[:taken]))
        done += taken
    return out


def makespan(placed: DataFrame, k: int) -> DataFrame:
    """One row: largest load, its lower bound (the mean load or the largest block) and their ratio."""
    loads = placed.groupBy("worker").agg(F.sum("size").alias("load"), F.max("size").alias("largest"))
    m = loads.agg(F.max("load").alias("makespan"), F.greatest(F.ceil(F.sum("load") / k), F.max("largest")).cast("long").alias("bound"))
    return m.withColumn("ratio", F.round(F.col("makespan") / F.col("bound"), 6))


def worker_balance(blocks: Blocks, placed: DataFrame) -> DataFrame:
    """(worker, blocks, vertices)."""
    return placed.groupBy("worker").agg(F.count("*").alias("blocks"), F.sum("size").alias("vertices"))


def localize(graph: Graph, blocks: Blocks, placed: DataFrame) -> DataFrame:
    """Arcs with block and worker of both ends; the assignment joins by shuffle, the placement by broadcast only if Spark finds it small."""
    routed = route(graph, blocks.assign)
    a = placed.select(F.col("block").alias("src_block"), F.col("worker").alias("src_worker"))
    b = placed.select(F.col("block").alias("dst_block"), F.col("worker").alias("dst_worker"))
    return routed.join(a, "src_block").join(b, "dst_block").select(*graph.edges.columns, "src_block", "dst_block", "src_worker", "dst_worker")


def placed_graph(graph: Graph, blocks: Blocks, placed: DataFrame) -> Graph:
    """The graph with the workers of both ends on its arcs: vertex mode over a placement, whose runs count what crosses workers."""
    arcs = localize(graph, blocks, placed).drop("src_block", "dst_block")
    return replace(graph, edges=stage(arcs, "placed-arcs"))


def neighbour_triplets(localized: DataFrame) -> DataFrame:
    """(id, neighbours): the localised adjacency of each vertex, (id, block, worker) of each neighbour."""
    return localized.groupBy(F.col("src").alias("id")).agg(F.array_sort(F.collect_list(F.struct(F.col("dst").alias("id"), F.col("dst_block").alias("block"), F.col("dst_worker").alias("worker")))).alias("neighbours"))


def save_store(localized: DataFrame, path: str) -> None:
    """One folder a worker, rows by block: a job that touches some workers reads their folders only."""
    localized.repartition("src_worker").sortWithinPartitions("src_worker", "src_block", "src").write.mode("overwrite").partitionBy("src_worker").parquet(path)


def load_store(spark: SparkSession, path: str, columns: list[str]) -> DataFrame:
    return spark.read.parquet(path).select(*columns)


def cut_profile(localized: DataFrame) -> DataFrame:
    """One row: arcs, arcs between blocks, arcs between workers, block arcs, largest block degree."""
    across = F.col("src_block") != F.col("dst_block")
    base = localized.agg(F.count("*").alias("arcs"), F.count_if(across).alias("cut_blocks"), F.count_if(F.col("src_worker") != F.col("dst_worker")).alias("cut_workers"))
    pairs = localized.where(across).groupBy("src_block", "dst_block").count()
    degree = pairs.groupBy("src_block").agg(F.count("*").alias("d")).agg(F.coalesce(F.sum("d"), F.lit(0)).alias("block_arcs"), F.coalesce(F.max("d"), F.lit(0)).alias("max_block_degree"))
    return base.join(degree, how="cross")  # one row each


def block_profile(blocks: Blocks) -> DataFrame:
    """(bucket, blocks, vertices, giant): sizes by powers of two; giant if one block holds over 5 % of the vertices."""
    sizes = blocks.sizes()
    total = sizes.agg(F.sum("size").alias("n"))
    return sizes.join(F.broadcast(total), how="cross").groupBy(F.floor(F.log2("size")).alias("bucket")).agg(F.count("*").alias("blocks"), F.sum("size").alias("vertices"), F.bool_or(F.col("size") > 0.05 * F.col("n")).alias("giant"))


def graph_stats(graph: Graph) -> DataFrame:
    """One row: vertices, arcs, average and largest out-degree, sinks."""
    d = graph.with_out_degree()
    return d.agg(
        F.count("*").alias("vertices"), F.sum("out_degree").alias("arcs"), F.round(F.avg("out_degree"), 6).alias("avg_degree"), F.max("out_degree").alias("max_degree"), F.count_if(F.col("out_degree") == 0).alias("sinks"),
    )


def message_bound(run, arcs: int) -> bool:
    """No step sends more messages than there are arcs."""
    return all(r["msgs_raw"] <= arcs for r in run.trace)


def compare_runs(a, b) -> dict[str, float]:
    """How many times the steps, messages and seconds of ``b`` run ``a`` needs."""
    over = lambda x, y: x / max(y, 1e-9)
    return {"steps": over(a.steps, b.steps), "messages": over(a.messages["msgs_raw"], b.messages["msgs_raw"]), "seconds": over(a.seconds["compute"], b.seconds["compute"])}


def partition_scorecard(graph: Graph, blocks: Blocks, k: int) -> DataFrame:
    """One row: blocks, largest block, makespan and its ratio, cuts."""
    placed = assign_workers(blocks.sizes(), k)
    sizes = blocks.sizes().agg(F.count("*").alias("blocks"), F.max("size").alias("largest"))
    return sizes.join(makespan(placed, k), how="cross").join(cut_profile(localize(graph, blocks, placed)), how="cross")  # one row each
