"""Rank: three treatments of sinks, block-structured start, accumulative form; loss and order distortion."""

from __future__ import annotations

from dataclasses import replace
from itertools import count

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from cellgraph.model import Blocks, Graph
from cellgraph.operators.components import route
from cellgraph.operators.partition import require_connected
from cellgraph.operators.recode import recode_ids
from cellgraph.runtime.hybrid import block_store, bounded_blocks, drain_inside, run_hybrid
from cellgraph.runtime.staging import Scratch, stage
from cellgraph.runtime.supersteps import RunResult, VertexProgram, run_supersteps

DAMPING, EPSILON = 0.85, 0.01
MATERIALISED_ARCS = 10_000_000


def rank_program(sinks: str, steps: int | None, tol: float) -> VertexProgram:
    """(out_degree, pr, change): shares go along arcs; the mass of sinks is an aggregate that the next step spreads.

    Ends after ``steps``, or one step after all changes were below tol / n, as the aggregate is known a step late.
    """
    spread = F.col("_agg_sink") / F.col("_n") if sinks == "aggregate" else F.lit(0.0)
    new = (1 - DAMPING) / F.col("_n") + DAMPING * (F.coalesce("got", F.lit(0.0)) + spread)
    return VertexProgram(
        start=lambda v: v.select("id", "out_degree", "pr", F.lit(None).cast("double").alias("change"), F.lit(True).alias("active")),
        emit=lambda s: s.select("dst", (F.col("pr") / F.col("out_degree")).alias("share")),
        combine={"got": F.sum("share")},
        update={"pr": new, "change": F.abs(new - F.col("pr")) * F.col("_n")},
        changed=F.lit(True),
        aggregates={"sink": F.coalesce(F.sum(F.when(F.col("out_degree") == 0, F.col("pr"))), F.lit(0.0)), "total": F.coalesce(F.sum("pr"), F.lit(0.0)), "change": F.max("change"), "quiet": F.coalesce(F.bool_and(F.col("change") < tol), F.lit(False))},
        finished=lambda now, before: now["step"] >= steps if steps is not None else bool(before["quiet"]) or not now["active"],
        all_receive=True,
    )


def pagerank(graph: Graph, sinks: str = "aggregate", steps: int | None = None, tol: float = EPSILON, start: DataFrame | None = None, **kw) -> RunResult:
    """(id, pr).  ``sinks``: 'drop' loses their mass, 'aggregate' spreads it by one sum a step, 'materialize' links them to all.

    Without ``steps`` it runs until every change is below tol / n, and one step more, as the aggregate is known a
    step late.  ``start`` (id, pr) replaces 1 / n.  Further arguments are those of ``run_supersteps``.
    """
    n = graph.vertices.count()
    if sinks == "materialize":
        graph = materialise_sinks(graph, n)
    first = graph.with_out_degree().select("id", "out_degree")
    first = first.withColumn("pr", F.lit(1.0 / max(n, 1))) if start is None else first.join(start.select("id", "pr"), "id")
    if steps == 0 or not n:
        return RunResult(first.select("id", "pr"), 0, [])
    run = run_supersteps(Graph(stage(first, "rank-start"), graph.edges.select("src", "dst"), graph.directed), rank_program(sinks, steps, tol), **kw)
    run.values = run.values.select("id", "pr")
    return run


def materialise_sinks(graph: Graph, n: int | None = None) -> Graph:
    """Each sink with an arc to every vertex: all pairs, so only for small graphs; larger ones are refused."""
    n = graph.vertices.count() if n is None else n
    sinks = graph.vertices.join(graph.edges.select(F.col("src").alias("id")), "id", "left_anti").select(F.col("id").alias("src"))
    if sinks.count() * n > MATERIALISED_ARCS:
        raise ValueError("too many arcs; use sinks='aggregate'")
    more = sinks.join(F.broadcast(graph.vertices.select(F.col("id").alias("dst"))), how="cross")  # at most MATERIALISED_ARCS rows
    return Graph(graph.vertices, graph.edges.select("src", "dst").unionAll(more), graph.directed)


def sink_share(graph: Graph) -> DataFrame:
    """vertices, sinks, share."""
    return graph.with_out_degree().agg(F.count("*").alias("vertices"), F.count_if(F.col("out_degree") == 0).alias("sinks")).withColumn("share", F.round(F.col("sinks") / F.col("vertices"), 6))


def local_rank(graph: Graph, blocks: Blocks, steps: int | None = None, tol: float = EPSILON) -> DataFrame:
    """(id, block, lpr): rank inside each block on its own arcs; sinks of a block give to the whole block; sums to 1 a block.

    Without ``steps`` it runs until every change is below tol / (vertices of its block).
    """
    inside, scratch = stage(route(graph, blocks.assign).where("src_block = dst_block").select("src", "dst"), "inside"), Scratch(graph.vertices.sparkSession)
    sizes = blocks.sizes()
    out = inside.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("degree"))
    state = stage(blocks.assign.join(sizes, "block").join(out, "id", "left").select("id", "block", "size", F.coalesce("degree", F.lit(0)).alias("degree"), (1 / F.col("size")).alias("lpr")), "local")
    for _ in count() if steps is None else range(steps):
        inbox = state.where("degree > 0").select(F.col("id").alias("src"), (F.col("lpr") / F.col("degree")).alias("share")).join(inside, "src").groupBy("dst").agg(F.sum("share").alias("got"))
        sink = state.where("degree = 0").groupBy("block").agg(F.sum("lpr").alias("lost"))
        new = (1 - DAMPING) / F.col("size") + DAMPING * (F.coalesce("got", F.lit(0.0)) + F.coalesce("lost", F.lit(0.0)) / F.col("size"))
        state = scratch.stage(state.join(inbox, F.col("id") == F.col("dst"), "left").join(sink, "block", "left").select("id", "block", "size", "degree", new.alias("lpr"), F.abs(new - F.col("lpr")).alias("change")), "local")
        if steps is None and (state.agg(F.max(F.col("change") * F.col("size"))).first()[0] or 0.0) < tol:
            break
    return state.select("id", "block", "lpr")


def rank_arcs(graph: Graph, local: DataFrame) -> DataFrame:
    """Block arcs with the local mass sent across, by global out-degree; a block's arc to itself stays."""
    sent = local.join(graph.with_out_degree().select("id", "out_degree"), "id").where("out_degree > 0")
    sent = sent.select(F.col("id").alias("src"), F.col("block").alias("src_block"), (F.col("lpr") / F.col("out_degree")).alias("mass"))
    ends = local.select(F.col("id").alias("dst"), F.col("block").alias("dst_block"))
    return graph.edges.select("src", "dst").join(sent, "src").join(ends, "dst").groupBy("src_block", "dst_block").agg(F.sum("mass").alias("weight"))


def block_rank(graph: Graph, local: DataFrame, steps: int | None = None, tol: float = EPSILON) -> DataFrame:
    """(block, br): block mode on the weighted block graph; mass goes out in proportion to the weights, what is missing to 1 is sink mass.

    Without ``steps`` it runs until every change is below tol / (number of blocks).
    """
    arcs, scratch = stage(rank_arcs(graph, local), "rank-arcs"), Scratch(graph.vertices.sparkSession)
    kept = arcs.groupBy(F.col("src_block").alias("block")).agg(F.sum("weight").alias("kept"))
    state = stage(local.select("block").distinct().join(kept, "block", "left").withColumn("kept", F.coalesce("kept", F.lit(0.0))), "block-rank")
    n = state.count()
    state = state.withColumn("br", F.lit(1.0 / max(n, 1)))
    for _ in count() if steps is None else range(steps):
        lost = state.agg(F.coalesce(F.sum(F.col("br") * (1 - F.col("kept"))), F.lit(0.0))).first()[0]
        inbox = state.select(F.col("block").alias("src_block"), "br").join(arcs, "src_block").groupBy(F.col("dst_block").alias("block")).agg(F.sum(F.col("br") * F.col("weight")).alias("got"))
        new = F.lit((1 - DAMPING) / n + DAMPING * lost / n) + DAMPING * F.coalesce("got", F.lit(0.0))
        state = scratch.stage(state.join(inbox, "block", "left").select("block", "kept", new.alias("br"), F.abs(new - F.col("br")).alias("change")), "block-rank")
        if steps is None and (state.agg(F.max("change")).first()[0] or 0.0) < tol / max(n, 1):
            break
    return state.select("block", "br")


def block_start(local: DataFrame, blocks_rank: DataFrame) -> DataFrame:
    """(id, pr): local rank times block rank."""
    return local.join(blocks_rank, "block").select("id", (F.col("lpr") * F.col("br")).alias("pr"))


def block_pagerank(graph: Graph, blocks: Blocks, **kw) -> RunResult:
    """All three stages, each to its stop rule: local ranks, block ranks, then the standard rank from their product."""
    tol = kw.get("tol", EPSILON)
    local = stage(local_rank(graph, blocks, tol=tol), "lpr")
    return pagerank(graph, start=stage(block_start(local, block_rank(graph, local, tol=tol)), "start"), **kw)


def with_shares(graph: Graph) -> Graph:
    """The graph with w = 1 / out-degree of the source on its arcs."""
    degree = graph.edges.groupBy("src").agg((1.0 / F.count("*")).alias("w"))
    return Graph(graph.vertices, graph.edges.select("src", "dst").join(degree, "src"), True, "w")


def delta_program(least: float) -> VertexProgram:
    """(pr, pending): who has at least ``least`` pending adds it to its value and passes it on."""
    speaks = F.col("pending") >= least
    pending = F.when(speaks, 0.0).otherwise(F.col("pending")) + F.coalesce("got", F.lit(0.0))
    return VertexProgram(
        start=lambda v: v.select("id", F.lit(0.0).alias("pr"), ((1 - DAMPING) / F.col("n")).alias("pending"), F.lit(True).alias("active")),
        emit=lambda s: s.select("dst", (DAMPING * F.col("pending") * F.col("w")).alias("m")),
        combine={"got": F.sum("m")},
        update={"pr": F.col("pr") + F.when(speaks, F.col("pending")).otherwise(0.0), "pending": pending},
        changed=pending >= least,
        all_receive=True,
    )


def delta_pagerank(graph: Graph, mode: str = "vertex", blocks: Blocks | None = None, tol: float = EPSILON, **kw) -> RunResult:
    """Accumulative rank (the mass of sinks is dropped): pending mass is folded into the value and passed on.

    A vertex passes its pending mass on once that is at least tol / n; less stays pending and counts in the end.
    Hybrid mode drains each block before it sends.
    """
    n = max(graph.vertices.count(), 1)
    weighted = replace(with_shares(graph), vertices=graph.vertices.select("id", F.lit(n).alias("n")))
    if mode == "hybrid":
        blocks = bounded_blocks(weighted, require_connected(graph, blocks))
        return delta_inside(weighted, blocks, tol / n, n, **kw)
    run = run_supersteps(weighted, delta_program(tol / n), **kw)
    run.values = run.values.select("id", (F.col("pr") + F.col("pending")).alias("pr"))
    return run


def delta_inside(weighted: Graph, blocks: Blocks, least: float, n: int, **kw) -> RunResult:
    """Accumulative rank on the rows of any blocks; ``weighted`` has 1 / out-degree on its arcs."""
    seeds = blocks.assign.select(F.col("id").alias("dst"), F.col("block").alias("dst_block"), F.lit((1 - DAMPING) / n).alias("a"), F.lit(0).alias("b"))
    run = run_hybrid(block_store(weighted, blocks.assign, "w"), drain_inside(DAMPING, least), seeds, **kw)
    run.values = run.values.select("id", F.col("a").alias("pr"))
    return run


def rank_loss(ranks: DataFrame) -> DataFrame:
    """One row: 1 minus the sum of ranks."""
    return ranks.agg(F.round(1 - F.coalesce(F.sum("pr"), F.lit(0.0)), 6).alias("loss"))


def rank_positions(ranks: DataFrame, column: str = "pr", digits: int = 9) -> DataFrame:
    """(id, position): from 0 by falling rank, ties by id; numbered in two passes over ranges."""
    order = F.struct(-F.round(column, digits), F.col("id")).alias("_o")
    keyed = ranks.select(order, "id")
    return recode_ids(keyed, "_o", "position").select(F.col("_o.id").alias("id"), "position")


def kendall_distance(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: how many pairs of vertices stand in opposite order in two position lists (id, position).

    Exact, without pairs of rows: with the vertices in a's order, inversions of b's positions are counted bit by
    bit.  For a bit, vertices that agree on the higher bits and hold 0 there are preceded by so many that hold 1:
    a running count inside the group of equal higher bits.  Groups are cut into chunks of a's order whose totals
    are summed first, so no window holds a whole group.
    """
    both = stage(a.select("id", F.col("position").alias("p")).join(b.select("id", F.col("position").alias("q")), "id").select("p", "q"), "kendall")
    n = both.count()
    chunk = max(1024, int(n**0.5))
    total = None
    for bit in range(max(n - 1, 0).bit_length()):
        g = F.shiftright("q", bit + 1)
        one = F.shiftright("q", bit).bitwiseAND(F.lit(1).cast("bigint"))
        rows = both.select(g.alias("g"), F.expr(f"p div {chunk}").alias("c"), "p", one.alias("one"))
        sums = rows.groupBy("g", "c").agg(F.sum("one").alias("ones"))
        before = sums.withColumn("before", F.coalesce(F.sum("ones").over(Window.partitionBy("g").orderBy("c").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("ones")
        own = F.sum("one").over(Window.partitionBy("g", "c").orderBy("p").rowsBetween(Window.unboundedPreceding, Window.currentRow))
        part = rows.withColumn("own", own).where("one = 0").join(before, ["g", "c"]).agg(F.coalesce(F.sum(F.col("own") + F.col("before")), F.lit(0)).alias("pairs"))
        total = part if total is None else total.unionAll(part)
    if total is None:
        return both.agg(F.lit(0).cast("long").alias("pairs"))
    return total.agg(F.coalesce(F.sum("pairs"), F.lit(0)).cast("long").alias("pairs"))


def normalised_kendall(pairs: Column, n: Column) -> Column:
    return pairs / (n * (n - 1) / 2)
