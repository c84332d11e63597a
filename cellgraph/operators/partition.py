"""Partitioners: Voronoi cells, coordinate slots, hosts, hashing; and what follows from an assignment."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from cellgraph.model import Blocks, Graph
from cellgraph.operators.components import Partitioner, min_label, route
from cellgraph.runtime.staging import Scratch, small_enough, stage
from cellgraph.runtime.supersteps import DealtArcs, RunResult, VertexProgram, run_supersteps

#: Arcs inside one block that a task splits into connected parts in memory; larger blocks take supersteps.
SPLIT_ARCS = 2_000_000
BROADCAST_ROWS = 100_000


def portable_sample(vertex: Column, p: float, round_no: int, seed: int = 7) -> Column:
    """A choice by arithmetic on the id alone: the same in every engine and in every retry."""
    a = vertex % 1_000_003
    return ((31 * a * a + 7919 * a + 104_729 * round_no + seed) % 1_000_003) < int(p * 1_000_003)


def hashed_sample(vertex: Column, p: float, round_no: int, seed: int = 7) -> Column:
    return F.pmod(F.xxhash64(vertex, F.lit(seed + 1_000_003 * round_no)), F.lit(1_000_003)) < int(p * 1_000_003)


@dataclass(frozen=True)
class CellParams:
    """Sampling share, hop bound, largest cell, growth of the share, stop ratio, largest share."""

    p_samp: float = 0.001
    delta_max: int = 50
    b_max: int | None = None
    f: float = 2.0
    gamma: float = 0.9
    p_max: float = 0.1
    seed: int = 7

    @property
    def largest(self) -> float:
        return float("inf") if self.b_max is None else self.b_max

    @classmethod
    def default(cls, p: float = 0.001) -> CellParams:
        return cls(p_samp=p, b_max=int(100 / p))

    @classmethod
    def small_diameter(cls, p: float = 0.001) -> CellParams:
        return cls(p_samp=p, delta_max=10, b_max=int(100 / p))

    @classmethod
    def spatial(cls, p: float = 0.001) -> CellParams:
        return cls(p_samp=p, delta_max=50)

    @classmethod
    def web(cls, p: float = 0.001) -> CellParams:
        return cls(p_samp=p, delta_max=30, b_max=500_000, f=1.6, gamma=1.0, p_max=0.2)


def nearest_source() -> VertexProgram:
    """The first cell to arrive takes a vertex; of several in one step, the least."""
    return VertexProgram(
        start=lambda v: v,
        emit=lambda s: s.select("dst", F.col("block").alias("said"), (F.col("hop") + 1).alias("h")),
        combine={"heard": F.min("said"), "at": F.min("h")},
        update={"block": F.coalesce("block", "heard"), "hop": F.when(F.col("block").isNull(), F.col("at")).otherwise(F.col("hop"))},
        changed=F.col("block").isNull() & F.col("heard").isNotNull(),
    )


def voronoi(graph: Graph, sources: DataFrame, max_steps: int | None = None, arcs: DealtArcs | None = None) -> RunResult:
    """(id, block, hop): each vertex in the cell of the source that reaches it first; null where none does (within ``max_steps`` hops, the bound of a cell)."""
    chosen = sources.select(F.col("id").alias("_s")).distinct()
    start = graph.vertices.select("id").join(chosen, F.col("id") == F.col("_s"), "left").select("id", F.col("_s").alias("block"), F.when(F.col("_s").isNotNull(), 0).cast("int").alias("hop"), F.col("_s").isNotNull().alias("active"))
    return run_supersteps(replace(graph.undirected(), vertices=start), nearest_source(), max_steps=max_steps, arcs=arcs)


def leftover_components(graph: Graph, unassigned: DataFrame, arcs: DealtArcs | None = None) -> RunResult:
    """Min-label on the subgraph of the unassigned vertices; each component is a block named by its least id.

    Arcs that leave the subgraph carry labels that nobody receives, so the arcs need not be filtered.
    """
    run = run_supersteps(replace(graph, vertices=unassigned.select("id")), min_label(), arcs=arcs)
    run.values = run.values.select("id", F.col("label").alias("block"))
    return run


def cell_partition(graph: Graph, params: CellParams = CellParams(), sampler=portable_sample, checkpoint_to: str | None = None) -> Blocks:
    """Rounds of bounded multi-source search with more and more sources; the rest becomes blocks by components.

    A round un-assigns the cells above ``b_max``; rounds end when the share of vertices left does not fall below
    ``gamma``, when the sampling share passes ``p_max`` or when nothing is left.  The arcs are dealt once for all
    rounds: vertices that have a cell are no vertices of later searches, so what is sent to them gets lost.

    With ``checkpoint_to`` the cells of each round are kept there, and a job that finds some goes on behind them.
    """
    began = time.time()
    spark = graph.vertices.sparkSession
    g = graph.undirected()
    g = replace(g, vertices=stage(g.vertices.select("id"), "cell-vertices"), edges=stage(g.edges.select("src", "dst"), "cell-arcs"))
    arcs, scratch = DealtArcs(g.edges), Scratch(spark)
    done, rounds, before, p = _resumed(spark, checkpoint_to, params)
    left = g.vertices if done is None else scratch.stage(g.vertices.join(done, "id", "left_anti"), "cell-left")
    loaded = time.time()
    try:
        while True:
            n = left.count()
            if n == 0 or (before is not None and n > params.gamma * before) or p > params.p_max:
                break
            picked = left.where(sampler(F.col("id"), p, len(rounds) + 1, params.seed))
            run = voronoi(replace(g, vertices=left), picked, params.delta_max, arcs)
            found = run.values.where("block IS NOT NULL")
            if params.b_max is not None:
                good = found.groupBy("block").count().where(F.col("count") <= params.b_max).select("block")
                found = found.join(good, "block", "left_semi")
            found = stage(found.select("id", "block"), "cell-round")
            took = found.count()
            rounds.append({"round": len(rounds) + 1, "p": p, "active": n, "assigned": took, "steps": run.steps, **run.messages})
            if checkpoint_to:
                found.write.mode("overwrite").parquet(f"{checkpoint_to}/round={len(rounds):04d}")
                spark.createDataFrame([tuple(rounds[-1].values())], ROUND).coalesce(1).write.mode("overwrite").parquet(f"{checkpoint_to}/report={len(rounds):04d}")
            done = found if done is None else done.unionAll(found)
            left = scratch.stage(left.join(found, "id", "left_anti"), "cell-left")
            before, p = n, p * params.f
        searched = time.time()
        if n:
            rest = leftover_components(g, left, arcs)
            rounds.append({"round": 0, "p": 0.0, "active": n, "assigned": n, "steps": rest.steps, **rest.messages})
            done = rest.values if done is None else done.unionAll(rest.values)
    finally:
        arcs.free()
    ended = time.time()
    if done is None:
        done = left.select("id", F.col("id").alias("block"))
    cells = stage(done, "cells")
    return Blocks(cells, tuple(rounds), True, (("load", loaded - began), ("search", searched - loaded), ("leftovers", ended - searched), ("dump", time.time() - ended)))


ROUND = "round int, p double, active bigint, assigned bigint, steps int, msgs_raw bigint, msgs_combined bigint"


def _resumed(spark, path: str | None, params: CellParams) -> tuple[DataFrame | None, list[dict], int | None, float]:
    """Cells, report, vertices before the last round and the next share, from the rounds kept at ``path``."""
    done, rounds, before, p = None, [], None, params.p_samp
    while path:
        folder = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{path}/report={len(rounds) + 1:04d}/_SUCCESS")
        if not folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(folder):
            break
        rounds.append(spark.read.schema(ROUND).parquet(f"{path}/report={len(rounds) + 1:04d}").first().asDict())
        found = spark.read.schema("id bigint, block bigint").parquet(f"{path}/round={len(rounds):04d}")
        done, before, p = (found if done is None else done.unionAll(found)), rounds[-1]["active"], p * params.f
    return done, rounds, before, p


def retune(params: CellParams, report: tuple[dict, ...]) -> CellParams:
    """Other parameters after a giant leftover block, by what the rounds of the report ran into.

    Searches that used all their hops get twice as many.  Rounds that found vertices and gave them back as too large
    cells get larger cells.  If the last round still took a tenth of what was left, the share was stopped too early:
    more rounds of slower growth, and a later stop.
    """
    searched = [r for r in report if r["round"]]
    if not searched:
        return replace(params, p_max=min(1.0, max(params.p_max, params.p_samp) * 2))
    more = {}
    if any(r["steps"] >= params.delta_max for r in searched):
        more["delta_max"] = params.delta_max * 2
    if params.b_max is not None and any(r["assigned"] < 0.5 * r["active"] for r in searched):
        more["b_max"] = params.b_max * 2
    last = searched[-1]
    if last["assigned"] >= 0.1 * last["active"] or not more:
        more |= {"f": 1 + (params.f - 1) / 2, "p_max": min(1.0, params.p_max * 2), "gamma": min(1.0, params.gamma + 0.05)}
    return replace(params, **more)


def partition_until_even(graph: Graph, params: CellParams, tries: int = 3, **kw) -> tuple[Blocks, CellParams]:
    """Cells, retuned and made anew as long as a giant leftover block remains, ``tries`` times at most; the last blocks and parameters."""
    blocks = cell_partition(graph, params, **kw)
    for _ in range(tries):
        if not giant_leftover(blocks):
            break
        params = retune(params, blocks.rounds)
        blocks = cell_partition(graph, params, **kw)
    return blocks, params


def giant_leftover(blocks: Blocks, share: float = 0.05) -> bool:
    """A leftover block holds more than ``share`` of all vertices (leftovers bear round 0 in the report)."""
    if not any(r["round"] == 0 for r in blocks.rounds):
        return False
    n, most = blocks.sizes().agg(F.sum("size"), F.max("size")).first()
    return most > share * n


def plane_slots(points: DataFrame, nx: int, ny: int, sample: Column | None = None, exact: bool = False) -> tuple[list[float], list[list[float]]]:
    """Cuts of x, and of y inside each slot of x, at quantiles of the sample.

    The quantiles come from mergeable sketches with a rank error of 1 in 10,000; ``exact`` keeps every distinct
    value in one buffer and is for small samples and for comparison with SQL.
    """
    at = (lambda c, q: F.percentile(c, F.array(*[F.lit(s) for s in q]))) if exact else (lambda c, q: F.percentile_approx(c, q, 10_000))
    chosen = points if sample is None else points.where(sample)
    shares = lambda k: [i / k for i in range(1, k)]
    xs = chosen.agg(at("x", shares(nx)).alias("c")).first()[0] if nx > 1 else []
    cut = chosen.withColumn("sx", slot_of(F.col("x"), xs or []))
    rows = dict(cut.groupBy("sx").agg(at("y", shares(ny)).alias("c")).collect()) if ny > 1 else {}
    return list(xs or []), [list(rows.get(i) or []) for i in range(nx)]


def slot_of(value: Column, cuts: list[float]) -> Column:
    return F.size(F.filter(F.lit(cuts).cast("array<double>"), lambda c: c <= value)).cast("int")


def assign_slots(points: DataFrame, xs: list[float], ys: list[list[float]]) -> DataFrame:
    """(id, super_block); the cuts, nx + nx * ny numbers, are literals of the plan."""
    ny = 1 + max(map(len, ys), default=0)
    table = F.lit([list(map(float, y)) for y in ys]).cast("array<array<double>>")
    sx = slot_of(F.col("x"), xs)
    return points.select("id", (sx * ny + F.size(F.filter(F.get(table, sx), lambda c: c <= F.col("y")))).cast("long").alias("super_block"))


def _parts_in_memory(key: tuple, arcs):
    """(id, part) of one block's vertices that have arcs: least labels, with jumps along labels, until nothing changes."""
    import numpy as np
    import pandas as pd

    ids, place = np.unique(np.concatenate([arcs["src"].to_numpy(), arcs["dst"].to_numpy()]), return_inverse=True)
    s, d = place[: len(arcs)], place[len(arcs) :]
    label = np.arange(len(ids))
    while True:
        least = np.minimum(label[s], label[d])
        new = label.copy()
        np.minimum.at(new, label[s], least)
        np.minimum.at(new, label[d], least)
        while (new[new] != new).any():
            new = new[new]
        new = new[label]
        if (new == label).all():
            return pd.DataFrame({"id": ids, "part": ids[label]})
        label = new


def split_disconnected(graph: Graph, assign: DataFrame, most: int = SPLIT_ARCS) -> Blocks:
    """Each block cut into its connected parts, named by their least vertex.

    A block of at most ``most`` inner arcs is one group that a task cuts in memory; the arcs of larger ones go
    through supersteps, so no task holds more.
    """
    began = time.time()
    inside = stage(route(graph.undirected(), assign).where("src_block = dst_block AND src <= dst").select("src_block", "src", "dst"), "inside")
    large = stage(inside.groupBy("src_block").count().where(F.col("count") > most).select("src_block"), "large-blocks")
    routed = time.time()
    rounds = ({"round": 1, "steps": 1, "msgs_raw": 0, "msgs_combined": 0},)
    if large.isEmpty():
        small, rest = inside, None
    else:
        near = F.broadcast(large) if small_enough(large, BROADCAST_ROWS) else large
        small, rest = inside.join(near, "src_block", "left_anti"), inside.join(near, "src_block", "left_semi")
    parts = small.groupBy("src_block").applyInPandas(_parts_in_memory, "id bigint, part bigint")
    if rest is not None:
        members = assign.join(near.withColumnRenamed("src_block", "block"), "block", "left_semi").select("id")
        both = rest.select("src", "dst").unionAll(rest.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
        run = run_supersteps(Graph(members, stage(both, "inside-large")), min_label())
        parts = parts.unionAll(run.values.select("id", F.col("label").alias("part")))
        rounds = ({"round": 1, "steps": run.steps, **run.messages},)
    blocks = stage(assign.select("id").join(parts, "id", "left").select("id", F.coalesce("part", "id").alias("block")), "parts")
    return Blocks(blocks, rounds, True, (("load", routed - began), ("split", time.time() - routed)))


def plane_partition(graph: Graph, p_samp: float = 0.01, nx: int = 20, ny: int = 20, exact: bool = False) -> Blocks:
    """Super-blocks by coordinates, then the connected parts of each as blocks."""
    began = time.time()
    sample = None if p_samp >= 1 else portable_sample(F.col("id"), p_samp, 1)
    xs, ys = plane_slots(graph.vertices, nx, ny, sample, exact)
    supers = stage(assign_slots(graph.vertices, xs, ys).select("id", F.col("super_block").alias("block")), "slots")
    slotted = time.time()
    parts = split_disconnected(graph, supers)
    return replace(parts, seconds=(("slots", slotted - began), *parts.seconds))


def host_partition(vertices: DataFrame, url_col: str = "url", graph: Graph | None = None) -> Blocks:
    """Block = least page id of the host; with ``graph`` hosts that are not connected are cut into their parts."""
    from cellgraph.sources.standins import HOST

    hosts = vertices.select("id", F.regexp_extract(url_col, HOST, 1).alias("host"))
    first = hosts.groupBy("host").agg(F.min("id").alias("block"))
    assign = hosts.join(first, "host").select("id", "block")
    return Blocks(assign) if graph is None else split_disconnected(graph, assign)


def hash_placement(ids: DataFrame, k: int, portable: bool = False) -> DataFrame:
    """(id, worker)."""
    place = F.pmod(F.col("id"), F.lit(k)) if portable else F.pmod(F.xxhash64("id"), F.lit(k))
    return ids.select("id", place.cast("int").alias("worker"))


def check_connected(graph: Graph, blocks: Blocks) -> DataFrame:
    """Blocks that are not connected, with the number of their parts; empty if all are."""
    parts = split_disconnected(graph, blocks.assign).assign.withColumnRenamed("block", "part")
    return blocks.assign.join(parts, "id").groupBy("block").agg(F.count_distinct("part").alias("parts")).where("parts > 1")


def require_connected(graph: Graph, blocks: Blocks) -> Blocks:
    """The blocks themselves, or an error: block and hybrid modes stand on connected blocks.  Partitioners that make no others say so."""
    if not blocks.connected and not check_connected(graph, blocks).isEmpty():
        raise ValueError("blocks are not connected; split_disconnected() cuts them")
    return replace(blocks, connected=True)


def partition_with(graph: Graph, partitioner: Partitioner) -> Blocks:
    """Blocks by a partitioner of the user's: every vertex in exactly one block, or an error; unconnected blocks are cut."""
    blocks = partitioner(graph)
    assign = stage(blocks.assign.select("id", "block"), "user-blocks")
    n, rows, ids = graph.vertices.count(), *assign.agg(F.count("block"), F.count_distinct("id")).first()
    if not n == rows == ids or not assign.join(graph.vertices, "id", "left_anti").isEmpty():
        raise ValueError("a partitioner gives every vertex exactly one block")
    return split_disconnected(graph, assign) if not blocks.connected else replace(blocks, assign=assign)


def block_prefix_ids(blocks: Blocks, supers: DataFrame) -> DataFrame:
    """Global block numbers from local ones: (super_block, block, number), by running counts of blocks."""
    own = blocks.assign.join(supers, "id").groupBy("super_block", "block").agg(F.count("*").alias("size"))
    counts = own.groupBy("super_block").agg(F.count("*").alias("n"))
    starts = counts.withColumn("from", F.coalesce(F.sum("n").over(Window.orderBy("super_block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    local = F.row_number().over(Window.partitionBy("super_block").orderBy("block")) - 1
    return own.withColumn("local", local).join(starts, "super_block").select("super_block", "block", "size", (F.col("from") + F.col("local")).cast("long").alias("number"))

