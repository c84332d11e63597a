"""Shortest paths, hops and reachability, in vertex and in hybrid mode."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cellgraph.model import Blocks, Graph
from cellgraph.operators.partition import require_connected
from cellgraph.plans.modes import choose_mode
from cellgraph.runtime.hybrid import block_store, bounded_blocks, run_hybrid, shortest_inside, two_way_inside
from cellgraph.runtime.offers import Offers
from cellgraph.runtime.staging import stage
from cellgraph.runtime.supersteps import RunResult, VertexProgram, run_supersteps


def relaxation(source: int, weight: Column) -> VertexProgram:
    """(dist, prev): strictly better offers are taken and passed on; of equal ones in a step the least prev."""
    at = F.col("id") == source
    better = F.col("offer").isNotNull() & (F.col("dist").isNull() | (F.col("offer.d") < F.col("dist")))
    return VertexProgram(
        start=lambda v: v.select("id", F.when(at, 0.0).alias("dist"), F.lit(None).cast("bigint").alias("prev"), at.alias("active")),
        emit=lambda s: s.where("dist IS NOT NULL").select("dst", F.struct((F.col("dist") + weight).alias("d"), F.col("src").alias("p")).alias("o")),
        combine={"offer": F.min("o")},
        update={"dist": F.when(better, F.col("offer.d")).otherwise(F.col("dist")), "prev": F.when(better, F.col("offer.p")).otherwise(F.col("prev"))},
        changed=better,
        offers=Offers("dist", weight, "prev"),
    )


def shortest_paths(graph: Graph, source: int, mode: str = "vertex", blocks: Blocks | None = None, store: DataFrame | None = None, **kw) -> RunResult:
    """(id, dist, prev); null where the source does not reach.  A missing source is an error, and so are unconnected blocks.

    ``mode`` is vertex, hybrid or auto (by cost).  ``store`` is a block store of these blocks, if there is one.
    """
    if graph.vertices.where(F.col("id") == source).isEmpty():
        raise ValueError(f"no vertex {source}")
    if mode == "auto":
        mode = "vertex" if blocks is None else "hybrid" if choose_mode(graph, True)[0] == "block" else "vertex"
    if mode == "vertex":
        return run_supersteps(graph, relaxation(source, F.col(graph.weight).cast("double") if graph.weight else F.lit(1.0)), **kw)
    if store is None:
        blocks = bounded_blocks(graph, require_connected(graph, blocks))
        store = block_store(graph, blocks.assign, graph.weight)
    seed = blocks.assign.where(F.col("id") == source).select(F.col("id").alias("dst"), F.col("block").alias("dst_block"), F.lit(0.0).alias("a"), F.lit(-1).alias("b"))
    run = run_hybrid(store, shortest_inside(), seed, **kw)
    reached = F.col("a") < float("inf")
    run.values = run.values.select("id", F.when(reached, F.col("a")).alias("dist"), F.when(reached & (F.col("b") >= 0), F.col("b")).alias("prev"))
    return run


def normalise_prev(graph: Graph, values: DataFrame) -> DataFrame:
    """(id, dist, prev) with the least predecessor that achieves dist, whatever step it arrived in."""
    w = F.col(graph.weight).cast("double") if graph.weight else F.lit(1.0)
    ends = values.where("dist IS NOT NULL").select("id", "dist")
    arcs = graph.edges.join(ends.select(F.col("id").alias("src"), F.col("dist").alias("_from")), "src").join(ends.select(F.col("id").alias("dst"), F.col("dist").alias("_to")), "dst")
    best = arcs.where(F.col("_from") + w == F.col("_to")).groupBy(F.col("dst").alias("id")).agg(F.min("src").alias("prev"))
    return values.select("id", "dist").join(best, "id", "left")


def path_to(values: DataFrame, targets: list[int], max_hops: int = 100_000) -> DataFrame:
    """(target, position, id): the vertices of the paths from the source, following prev in one recursive query."""
    spark = values.sparkSession
    values.createOrReplaceTempView("_path_values")
    wanted = ", ".join(f"(CAST({int(t)} AS BIGINT))" for t in targets)
    return spark.sql(
        f"""WITH RECURSIVE back(target, id, prev, n) MAX RECURSION LEVEL {max_hops} AS (
          SELECT t.target, v.id, v.prev, 0 FROM (VALUES {wanted}) AS t(target) JOIN _path_values v ON v.id = t.target AND v.dist IS NOT NULL
          UNION ALL SELECT b.target, v.id, v.prev, b.n + 1 FROM back b JOIN _path_values v ON v.id = b.prev)
        SELECT target, max(n) OVER (PARTITION BY target) - n AS position, id FROM back"""
    )


def bfs(graph: Graph, source: int, mode: str = "vertex", blocks: Blocks | None = None, **kw) -> RunResult:
    """(id, hop) of what the source reaches: the case of reachability whose target does not exist."""
    plain = replace(graph, weight=None, edges=graph.edges.select("src", "dst"))
    run = shortest_paths(plain, source, mode, blocks, **kw)
    run.values = run.values.where("dist IS NOT NULL").select("id", F.col("dist").cast("long").alias("hop"))
    return run


def two_way_tags(s: int, t: int) -> VertexProgram:
    tag = F.when(F.col("id") == s, 2).when(F.col("id") == t, 1).otherwise(0)
    union = F.col("tag").bitwiseOR(F.coalesce("got", F.lit(0)))
    return VertexProgram(
        start=lambda v: v.select("id", tag.alias("tag"), (tag > 0).alias("active")),
        emit=lambda x: x.where(F.col("tag").bitwiseAND(F.col("way")) > 0).select("dst", "way"),
        combine={"got": F.bit_or("way")},
        update={"tag": union},
        changed=(F.col("tag") == 0) & (F.col("got") > 0),
        aggregates={"met": F.coalesce(F.max("tag"), F.lit(0))},
        finished=lambda now, before: now["met"] == 3 or not now["active"],
    )


def reachable(graph: Graph, s: int, t: int, mode: str = "vertex", blocks: Blocks | None = None, **kw) -> tuple[bool, RunResult | None]:
    """Whether a path leads from s to t: search from both sides, which ends where they meet.  s = t is true; a missing s is an error."""
    if graph.vertices.where(F.col("id") == s).isEmpty():
        raise ValueError(f"no vertex {s}")
    if s == t:
        return True, None
    if mode == "vertex":
        ways = graph.edges.select("src", "dst", F.lit(2).alias("way")).unionAll(graph.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.lit(1).alias("way")))
        run = run_supersteps(replace(graph, edges=stage(ways, "ways")), two_way_tags(s, t), **kw)
        return run.trace[-1]["met"] == 3, run
    blocks = bounded_blocks(graph, require_connected(graph, blocks))
    store = block_store(graph, blocks.assign, two_way=True)
    seed = blocks.assign.where(F.col("id").isin(s, t)).select(F.col("id").alias("dst"), F.col("block").alias("dst_block"), F.lit(0.0).alias("a"), F.when(F.col("id") == s, 2).otherwise(1).alias("b"))
    run = run_hybrid(store, two_way_inside(), seed, **kw)
    run.values = run.values.select("id", F.col("b").cast("int").alias("tag"))
    return not run.values.where("tag = 3").isEmpty(), run


def eccentricity(graph: Graph, source: int, mode: str = "vertex", blocks: Blocks | None = None) -> int:
    """Largest hop count from the source, a lower bound of the diameter."""
    return bfs(graph, source, mode, blocks).values.agg(F.max("hop")).first()[0]


def diameter_estimate(graph: Graph, source: int, mode: str = "vertex", blocks: Blocks | None = None) -> int:
    """Two sweeps: the eccentricity of a vertex farthest from the source."""
    far = bfs(graph, source, mode, blocks).values.agg(F.max_by("id", F.struct("hop", -F.col("id")))).first()[0]
    return eccentricity(graph, far, mode, blocks)
