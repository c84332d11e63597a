"""Connected components: min-label propagation in vertex mode and on the block graph."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cellgraph.model import Blocks, Graph
from cellgraph.plans.modes import choose_mode
from cellgraph.runtime.offers import Offers
from cellgraph.runtime.staging import stage
from cellgraph.runtime.supersteps import RunResult, VertexProgram, run_supersteps


def min_label() -> VertexProgram:
    """A label is the least id heard of; who lowers its label tells its neighbours.  The first step looks at neighbours, the last one is silent."""
    best = F.least("label", F.coalesce("heard", "label"))
    return VertexProgram(
        start=lambda v: v.select("id", F.col("id").alias("label"), F.lit(True).alias("active")),
        emit=lambda s: s.select("dst", F.col("label").alias("said")),
        combine={"heard": F.min("said")},
        update={"label": best},
        changed=F.col("heard") < F.col("label"),
        offers=Offers("label"),
    )


def components(graph: Graph, mode: str = "vertex", blocks: Blocks | None = None, canonical: bool = True, **kw) -> RunResult:
    """(id, component), the component being named by its least vertex id.

    In block mode the block graph is labelled and labels fan out; ``canonical=False`` leaves block ids as names;
    blocks that are not connected are refused.  ``mode='auto'`` takes the cheaper mode by cost.
    """
    graph = graph.undirected()
    if mode == "auto":
        mode = choose_mode(graph, True)[0] if blocks is not None else "vertex"
    if mode == "vertex":
        run = run_supersteps(graph, min_label(), **kw)
        run.values = run.values.select("id", F.col("label").alias("component"))
        return run
    from cellgraph.operators.partition import require_connected

    run = run_blocks(graph, require_connected(graph, blocks), block_min_label(), **kw)
    labelled = blocks.assign.join(run.values.withColumnRenamed("id", "block"), "block")
    if canonical:
        least = labelled.groupBy("label").agg(F.min("id").alias("component"))
        labelled = labelled.join(least, "label")
    else:
        labelled = labelled.withColumn("component", F.col("label"))
    run.values = labelled.select("id", "component")
    return run


@dataclass(frozen=True)
class BlockProgram:
    """A program on blocks: ``init`` names aggregates over a block's members (columns of the vertices) that make its first
    value, ``arc_init`` aggregates over the arcs between two blocks that the program may use, ``steps`` is the
    program that then runs on the block graph; its ``start`` gets (id, size, the values of ``init``).
    """

    steps: VertexProgram
    init: dict[str, Column] | None = None
    arc_init: dict[str, Column] | None = None


def block_min_label() -> BlockProgram:
    return BlockProgram(min_label())


def run_blocks(graph: Graph, blocks: Blocks, program: BlockProgram, **kw) -> RunResult:
    """Block mode: block values are made from the members, then only blocks send messages, along the block graph's arcs."""
    members = graph.vertices.join(blocks.assign, "id")
    init = {"size": F.count("*"), **(program.init or {})}
    vertices = members.groupBy("block").agg(*[c.alias(k) for k, c in init.items()]).withColumnRenamed("block", "id")
    arcs = contract(graph, blocks.assign, more=program.arc_init)
    keep = [F.col("src_block").alias("src"), F.col("dst_block").alias("dst"), "weight", *(program.arc_init or {})]
    return run_supersteps(Graph(stage(vertices, "block-values"), stage(arcs.select(*keep), "block-graph"), True), program.steps, **kw)


def route(graph: Graph, assign: DataFrame) -> DataFrame:
    """Arcs with src_block and dst_block: the neighbour's block travels with the arc, so no step looks it up."""
    a = assign.select(F.col("id").alias("src"), F.col("block").alias("src_block"))
    b = assign.select(F.col("id").alias("dst"), F.col("block").alias("dst_block"))
    return graph.edges.join(a, "src").join(b, "dst")


def contract(graph: Graph, assign: DataFrame, weight: Column | None = None, loops: bool = False, more: dict[str, Column] | None = None) -> DataFrame:
    """(src_block, dst_block, weight, arcs, ...): the block graph's arcs; weight counts arcs unless an aggregate is given."""
    routed = route(graph, assign)
    routed = routed if loops else routed.where("src_block <> dst_block")
    return routed.groupBy("src_block", "dst_block").agg((weight if weight is not None else F.count("*")).alias("weight"), F.count("*").alias("arcs"), *[c.alias(k) for k, c in (more or {}).items()])


#: What turns a graph into blocks.
Partitioner = Callable[[Graph], Blocks]
