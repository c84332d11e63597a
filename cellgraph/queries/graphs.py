"""Queries of the graph methods, their baselines and measures."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import functions as F

from cellgraph.model import Blocks
from cellgraph.operators import baselines, components, paths, placement, rank
from cellgraph.operators.partition import host_partition, partition_with
from cellgraph.queries.common import (
    COMPONENTS,
    DISTANCES,
    GREEDY,
    HOPS,
    ROAD_SOURCE,
    CC_STEPS,
    STEP_TABLE,
    block_rank_sql,
    cc_steps_sql,
    cells,
    cells_sql,
    graph,
    ldg_sql,
    least,
    local_rank_sql,
    planes,
    rank_sql,
    road_source,
    sql,
    stand_in_cells,
)
from cellgraph.queries.registry import query
from cellgraph.runtime.hybrid import shortest_inside
from cellgraph.runtime.staging import new_path, stage
from cellgraph.runtime.supersteps import run_supersteps

STATS = "SELECT count(*) AS vertices, sum(d)::BIGINT AS arcs, round(avg(d), 6) AS avg_degree, max(d) AS max_degree, count(*) FILTER (d = 0) AS sinks FROM (SELECT v.id, count(a.src) AS d FROM v LEFT JOIN a ON a.src = v.id GROUP BY v.id)"
for _name, _graph in (("stats_entity", "entity_graph"), ("stats_copurchase", "copurchase_graph"), ("stats_handoff", "handoff_graph"), ("stats_road", "road_orders"), ("stats_web", "web_host"), ("stats_web_url", "web_url"), ("stats_chains", "conversation_chains"), ("stats_dup_docs", "dup_docs")):
    query(_name, sql(_graph, STATS))(lambda spark, sf, g=_graph: placement.graph_stats(graph(spark, sf, g)))


@query("degree_histogram", sql("entity_graph", "SELECT d AS degree, count(*) AS vertices FROM (SELECT v.id, count(a.src) AS d FROM v LEFT JOIN a ON a.src = v.id GROUP BY v.id) GROUP BY d"))
def degree_histogram(spark, sf):
    return graph(spark, sf, "entity_graph").with_out_degree().groupBy(F.col("out_degree").alias("degree")).agg(F.count("*").alias("vertices"))


@query("sink_share", sql("web_anchor", "SELECT count(*) AS vertices, count(*) FILTER (d = 0) AS sinks, round(count(*) FILTER (d = 0) / count(*), 6) AS share FROM (SELECT v.id, count(a.src) AS d FROM v LEFT JOIN a ON a.src = v.id GROUP BY v.id)"))
def sink_share(spark, sf):
    return rank.sink_share(graph(spark, sf, "web_anchor"))


@query("undirected_view", sql("handoff_graph", "SELECT src, dst, min(weight) AS weight FROM (SELECT src, dst, weight FROM a UNION ALL SELECT dst, src, weight FROM a) GROUP BY src, dst"))
def undirected_view(spark, sf):
    return graph(spark, sf, "handoff_graph").undirected().edges


@query("induced_subgraph", sql("road_parts", "SELECT src, dst, weight FROM a WHERE src IN (SELECT id FROM v WHERE x < 20) AND dst IN (SELECT id FROM v WHERE x < 20)"))
def induced_subgraph(spark, sf):
    return graph(spark, sf, "road_parts").induced(F.col("x") < 20).edges


@query("contract_counts", sql("web_host", "SELECT x.block AS src_block, y.block AS dst_block, count(*) AS weight, count(*) AS arcs FROM a JOIN hb x ON x.id = a.src JOIN hb y ON y.id = a.dst WHERE x.block <> y.block GROUP BY 1, 2"))
def contract_counts(spark, sf):
    g = graph(spark, sf, "web_host")
    return components.contract(g, host_partition(g.vertices).assign)


@query("contract_rank_weights", sql("web_host", local_rank_sql(10) + block_rank_sql(0, "l10") + " SELECT sb AS src_block, db AS dst_block, round(w, 8) AS weight FROM bw"))
def contract_rank_weights(spark, sf):
    g = graph(spark, sf, "web_host")
    local = rank.local_rank(g, host_partition(g.vertices), steps=10)
    return rank.rank_arcs(g, local).select("src_block", "dst_block", F.round("weight", 8).alias("weight"))


def _cc(name: str, mode: str, **kw):
    def run(spark, sf):
        g = graph(spark, sf, name)
        return components.components(g, mode, cells(spark, sf, name) if mode == "block" else None, **kw).values

    return run


CC = lambda name: sql(name, COMPONENTS.format(arcs="a") + " SELECT id, label AS component FROM cc")
for _name, _graph, _mode in (
    ("cc_entity_vertex", "entity_graph", "vertex"), ("cc_entity_block", "entity_graph", "block"), ("cc_copurchase_vertex", "copurchase_graph", "vertex"), ("cc_copurchase_block", "copurchase_graph", "block"),
    ("cc_road_vertex", "road_parts", "vertex"), ("cc_road_block", "road_orders", "block"), ("cc_chains", "conversation_chains", "vertex"), ("cc_dup_docs", "dup_docs", "vertex"),
):
    query(_name, CC(_graph))(_cc(_graph, _mode))
for _name, _graph in (("cc_entity_plain_profile", "entity_graph"), ("cc_chains_plain_profile", "conversation_chains")):
    query(_name, CC(_graph))(_cc(_graph, "vertex", combiner=False, pruned=False))


@query("cc_road_plane", CC("road_orders"))
def cc_road_plane(spark, sf):
    return components.components(graph(spark, sf, "road_orders"), "block", planes(spark, sf, "road_orders")).values


@query("cc_entity_gas", CC("entity_graph"))
def cc_entity_gas(spark, sf):
    return baselines.run_gas(graph(spark, sf, "entity_graph"), baselines.gas_components()).values.withColumnRenamed("value", "component")


@query("cc_entity_partition_centric", CC("entity_graph"))
def cc_entity_partition_centric(spark, sf):
    g = graph(spark, sf, "entity_graph")
    seeds = lambda assign: assign.select(F.col("id").alias("dst"), F.col("block").alias("dst_block"), F.col("id").cast("double").alias("a"), F.lit(0).alias("b"))
    run = baselines.run_partition_centric(g, baselines.least_label_inside(), seeds, 8)
    return run.values.select("id", F.col("a").cast("long").alias("component"))


def _runs(spark, sf, name):
    g = graph(spark, sf, name)
    return components.components(g), components.components(g, "block", cells(spark, sf, name))


BLOCK_STEPS = ", bv AS MATERIALIZED (SELECT DISTINCT block AS id FROM cl), ba AS MATERIALIZED (SELECT DISTINCT x.block AS src, y.block AS dst FROM a JOIN cl x ON x.id = a.src JOIN cl y ON y.id = a.dst WHERE x.block <> y.block)" + cc_steps_sql("bv", "ba", "sb")
BOTH = lambda name: sql(name, CC_STEPS + cells_sql(**stand_in_cells(name)) + BLOCK_STEPS)


@query("cc_step_trace", BOTH("entity_graph") + f" SELECT *, 'vertex' AS mode FROM ({STEP_TABLE.format(table='st')}) UNION ALL SELECT *, 'block' AS mode FROM ({STEP_TABLE.format(table='sb')})")
def cc_step_trace(spark, sf):
    """Messages and active vertices of every step, in both modes."""
    v, b = _runs(spark, sf, "entity_graph")
    return v.step_table(spark).withColumn("mode", F.lit("vertex")).unionByName(b.step_table(spark).withColumn("mode", F.lit("block"))).drop("seconds")


RATIO = """ SELECT '{g}' AS graph, vs::INTEGER AS vertex_steps, bs::INTEGER AS block_steps, vm::BIGINT AS vertex_messages, bm::BIGINT AS block_messages, round(vm / greatest(bm, 1e-9), 6) AS ratio, bm < vm AS block_sends_less
 FROM (SELECT max(step) AS vs, sum(raw) AS vm FROM st) CROSS JOIN (SELECT max(step) AS bs, sum(raw) AS bm FROM sb)"""


@query("cc_message_ratio", " UNION ALL ".join(f"SELECT * FROM ({BOTH(g)}{RATIO.format(g=g)})" for g in ("entity_graph", "copurchase_graph")))
def cc_message_ratio(spark, sf):
    """Steps and messages of vertex mode against block mode on a skewed and a dense graph."""
    rows = []
    for name in ("entity_graph", "copurchase_graph"):
        v, b = _runs(spark, sf, name)
        rows.append((name, v.steps, b.steps, v.messages["msgs_raw"], b.messages["msgs_raw"], round(placement.compare_runs(v, b)["messages"], 6), b.messages["msgs_raw"] < v.messages["msgs_raw"]))
    return spark.createDataFrame(rows, "graph string, vertex_steps int, block_steps int, vertex_messages bigint, block_messages bigint, ratio double, block_sends_less boolean")


SSSP = lambda name: sql(name, DISTANCES.format(source=ROAD_SOURCE) + " SELECT v.id, sp.dist::DOUBLE AS dist FROM v LEFT JOIN sp USING (id)")


@query("sssp_road_vertex", SSSP("road_parts"))
def sssp_road_vertex(spark, sf):
    return paths.shortest_paths(graph(spark, sf, "road_parts"), road_source(spark, sf, "road_parts")).values.select("id", "dist")


@query("sssp_road_hybrid_cells", SSSP("road_orders"))
def sssp_road_hybrid_cells(spark, sf):
    return paths.shortest_paths(graph(spark, sf, "road_orders"), road_source(spark, sf, "road_orders"), "hybrid", cells(spark, sf, "road_orders")).values.select("id", "dist")


@query("sssp_road_hybrid_plane", SSSP("road_orders"))
def sssp_road_hybrid_plane(spark, sf):
    return paths.shortest_paths(graph(spark, sf, "road_orders"), road_source(spark, sf, "road_orders"), "hybrid", planes(spark, sf, "road_orders")).values.select("id", "dist")


@query("sssp_road_partition_centric", SSSP("road_parts"))
def sssp_road_partition_centric(spark, sf):
    s = road_source(spark, sf, "road_parts")
    seeds = lambda assign: assign.where(F.col("id") == s).select(F.col("id").alias("dst"), F.col("block").alias("dst_block"), F.lit(0.0).alias("a"), F.lit(-1).alias("b"))
    run = baselines.run_partition_centric(graph(spark, sf, "road_parts"), shortest_inside(), seeds, 2, "weight")
    return run.values.select("id", F.when(F.col("a") < float("inf"), F.col("a")).alias("dist"))


def _road_paths(spark, sf):
    g = graph(spark, sf, "road_parts")
    run = paths.shortest_paths(g, road_source(spark, sf, "road_parts"), "hybrid", cells(spark, sf, "road_parts"))
    return stage(paths.normalise_prev(g, stage(run.values, "paths")), "paths")


PREV = sql("road_parts", DISTANCES.format(source=ROAD_SOURCE) + ", pv AS (SELECT v.id, sp.dist, (SELECT min(a.src) FROM a JOIN sp p ON p.id = a.src WHERE a.dst = v.id AND p.dist + a.weight = sp.dist) AS prev FROM v LEFT JOIN sp USING (id))")


@query("sssp_prev_normalised", PREV + " SELECT id, dist::DOUBLE AS dist, prev FROM pv")
def sssp_prev_normalised(spark, sf):
    return _road_paths(spark, sf)


@query("sssp_path_to", PREV + """, bk(target, id, prev, n) AS (SELECT id, id, prev, 0 FROM pv WHERE id IN (99, 150, 180) AND dist IS NOT NULL UNION ALL SELECT b.target, p.id, p.prev, b.n + 1 FROM bk b JOIN pv p ON p.id = b.prev)
 SELECT target, (max(n) OVER (PARTITION BY target) - n)::INTEGER AS position, id FROM bk""")
def sssp_path_to(spark, sf):
    return paths.path_to(_road_paths(spark, sf), [99, 150, 180])


@query("sssp_handoff_weighted", sql("handoff_graph", DISTANCES.format(source="(SELECT min(id) FROM v)") + " SELECT v.id, sp.dist::DOUBLE AS dist FROM v LEFT JOIN sp USING (id)"))
def sssp_handoff_weighted(spark, sf):
    g = graph(spark, sf, "handoff_graph")
    return paths.shortest_paths(g, least(g)).values.select("id", "dist")


BFS = lambda name, source: sql(name, HOPS.format(source=source) + " SELECT id, hop FROM bf")


@query("bfs_handoff", BFS("handoff_graph", "(SELECT min(id) FROM v)"))
def bfs_handoff(spark, sf):
    g = graph(spark, sf, "handoff_graph")
    return paths.bfs(g, least(g)).values


@query("bfs_web", BFS("web_host", "(SELECT min(id) FROM v)"))
def bfs_web(spark, sf):
    g = graph(spark, sf, "web_host")
    return paths.bfs(g, least(g)).values


@query("bfs_road_vertex", BFS("road_parts", ROAD_SOURCE))
def bfs_road_vertex(spark, sf):
    return paths.bfs(graph(spark, sf, "road_parts"), road_source(spark, sf, "road_parts")).values


@query("bfs_road_hybrid", BFS("road_orders", ROAD_SOURCE))
def bfs_road_hybrid(spark, sf):
    return paths.bfs(graph(spark, sf, "road_orders"), road_source(spark, sf, "road_orders"), "hybrid", cells(spark, sf, "road_orders")).values


def _pair(spark, s, t, found):
    return spark.createDataFrame([(s, t, bool(found))], "s bigint, t bigint, reachable boolean")


@query("reach_pair_true", sql("handoff_graph", HOPS.format(source="(SELECT min(id) FROM v)") + " SELECT min(v.id) AS s, max(v.id) AS t, (SELECT max(id) FROM v) IN (SELECT id FROM bf) AS reachable FROM v"))
def reach_pair_true(spark, sf):
    g = graph(spark, sf, "handoff_graph")
    s, t = g.vertices.agg(F.min("id"), F.max("id")).first()
    return _pair(spark, s, t, paths.reachable(g, s, t)[0])


@query("reach_pair_false", sql("road_parts", HOPS.format(source=ROAD_SOURCE) + f" SELECT {ROAD_SOURCE} AS s, 0::BIGINT AS t, 0 IN (SELECT id FROM bf) AS reachable"))
def reach_pair_false(spark, sf):
    g, s = graph(spark, sf, "road_parts"), road_source(spark, sf, "road_parts")
    return _pair(spark, s, 0, paths.reachable(g, s, 0, "hybrid", cells(spark, sf, "road_parts"))[0])


@query("reach_hybrid", sql("web_host", HOPS.format(source="(SELECT min(id) FROM v)") + " SELECT min(v.id) AS s, max(v.id) AS t, (SELECT max(id) FROM v) IN (SELECT id FROM bf) AS reachable FROM v"))
def reach_hybrid(spark, sf):
    g = graph(spark, sf, "web_host")
    s, t = g.vertices.agg(F.min("id"), F.max("id")).first()
    return _pair(spark, s, t, paths.reachable(g, s, t, "hybrid", host_partition(g.vertices))[0])


@query("eccentricity_road", sql("road_parts", HOPS.format(source=ROAD_SOURCE) + f" SELECT {ROAD_SOURCE} AS source, max(hop) AS eccentricity FROM bf"))
def eccentricity_road(spark, sf):
    s = road_source(spark, sf, "road_parts")
    hops = paths.bfs(graph(spark, sf, "road_parts"), s, "hybrid", cells(spark, sf, "road_parts")).values
    return hops.agg(F.lit(s).cast("long").alias("source"), F.max("hop").alias("eccentricity"))


def _rounded(values, column="pr"):
    return values.select("id", F.round(column, 8).alias(column))


@query("rank_lossy", sql("web_anchor", rank_sql(10, "drop") + " SELECT id, round(pr, 8) AS pr FROM r10"))
def rank_lossy(spark, sf):
    return _rounded(rank.pagerank(graph(spark, sf, "web_anchor"), "drop", 10).values)


@query("rank_standard", sql("web_anchor", rank_sql(10, "aggregate") + " SELECT id, round(pr, 8) AS pr FROM r10"))
def rank_standard(spark, sf):
    return _rounded(rank.pagerank(graph(spark, sf, "web_anchor"), "aggregate", 10).values)


@query("rank_materialised_sinks", sql("web_anchor", rank_sql(10, "aggregate") + " SELECT id, round(pr, 8) AS pr FROM r10"))
def rank_materialised_sinks(spark, sf):
    return _rounded(rank.pagerank(graph(spark, sf, "web_anchor"), "materialize", 10).values)


def converged_sql(sinks: str) -> str:
    """Table rk (step, id, d, pr, top, quiet): rank to one step behind the one that met the stop rule."""
    lost = "x.lost / n" if sinks == "aggregate" else "0"
    return f""", nv AS (SELECT count(*)::DOUBLE AS n FROM v), od AS MATERIALIZED (SELECT v.id, count(a.src) AS d FROM v LEFT JOIN a ON a.src = v.id GROUP BY v.id),
 rk(step, id, d, pr, top, quiet) AS (SELECT 0, id, d, 1 / n, NULL::DOUBLE, false FROM od, nv UNION ALL
 SELECT r.step + 1, r.id, r.d, r.now, max(abs(r.now - r.pr) * r.n) OVER (), r.was
 FROM (SELECT k.step, k.id, k.d, k.pr, n, coalesce(k.top < 0.01, false) AS was, 0.15 / n + 0.85 * (coalesce(s.got, 0) + {lost}) AS now FROM rk k CROSS JOIN nv CROSS JOIN (SELECT coalesce(sum(pr) FILTER (d = 0), 0) AS lost FROM rk) x
   LEFT JOIN (SELECT a.dst, sum(p.pr / p.d) AS got FROM rk p JOIN a ON a.src = p.id GROUP BY a.dst) s ON s.dst = k.id WHERE NOT k.quiet) r)"""


@query("rank_converged", sql("web_host", converged_sql("aggregate") + " SELECT id, round(pr, 8) AS pr, step AS steps FROM rk WHERE step = (SELECT max(step) FROM rk)"))
def rank_converged(spark, sf):
    """Ranks at the stop rule, with the number of steps."""
    run = rank.pagerank(graph(spark, sf, "web_host"))
    return _rounded(run.values).withColumn("steps", F.lit(run.steps))


@query("rank_converged_cells_start", sql("web_host", converged_sql("aggregate") + " SELECT id, round(pr, 2) AS pr FROM rk WHERE step = (SELECT max(step) FROM rk)"))
def rank_converged_cells_start(spark, sf):
    """Ranks at the stop rule from the block-structured start on cells: the same fixpoint, to the digits that the rule settles."""
    run = rank.block_pagerank(graph(spark, sf, "web_host"), cells(spark, sf, "web_host"))
    return run.values.select("id", F.round("pr", 2).alias("pr"))


@query("rank_loss_by_step", sql("web_url", rank_sql(10, "drop") + " " + " UNION ALL ".join(f"SELECT {i} AS step, round(1 - sum(pr), 6) AS loss FROM r{i}" for i in range(1, 11))))
def rank_loss_by_step(spark, sf):
    run = rank.pagerank(graph(spark, sf, "web_url"), "drop", 10)
    return spark.createDataFrame([(r["step"], float(r["total"])) for r in run.trace], "step int, total double").select("step", F.round(1 - F.col("total"), 6).alias("loss"))


@query("rank_loss_converged", " UNION ALL ".join("SELECT * FROM (" + sql(g, converged_sql("drop") + f" SELECT '{g}' AS graph, step AS steps, round(1 - sum(pr), 6) + 0.0 AS loss, round(count(*) FILTER (d = 0) / count(*), 6) AS sink_share FROM rk WHERE step = (SELECT max(step) FROM rk) GROUP BY step") + ")" for g in ("web_anchor", "web_url", "web_host")))
def rank_loss_converged(spark, sf):
    """Loss of the lossy variant at the stop rule, its steps, and the share of sinks, on three web graphs."""
    rows = []
    for name in ("web_anchor", "web_url", "web_host"):
        g = graph(spark, sf, name)
        run = rank.pagerank(g, "drop")
        rows.append((name, run.steps, round(float(1 - run.trace[-1]["total"]), 6) + 0.0, float(rank.sink_share(g).first()["share"])))
    return spark.createDataFrame(rows, "graph string, steps int, loss double, sink_share double")


PLACED = {
    "hash": ", bl AS (SELECT id, id % 64 AS block FROM v)",
    "host": ", bl AS (SELECT id, block FROM hb)",
    "cells": cells_sql(**stand_in_cells("web_host")) + ", bl AS (SELECT id, block FROM cl)",
    "ldg": ldg_sql(4) + ", bl AS (SELECT id, block FROM lp)",
}
PLACE = ", sizes AS (SELECT block, count(*) AS size FROM bl GROUP BY block)" + GREEDY.format(k=4) + " SELECT count(*) AS messages, count(*) FILTER (x.worker <> y.worker) AS across FROM a JOIN bl p ON p.id = a.src JOIN placed x ON x.block = p.block JOIN bl q ON q.id = a.dst JOIN placed y ON y.block = q.block"


@query("rank_placements", " UNION ALL ".join(f"SELECT '{m}' AS placement, * FROM ({sql('web_host', t + PLACE)})" for m, t in PLACED.items()))
def rank_placements(spark, sf):
    """Messages of a rank step that cross workers when vertices lie by hash, by host, by cell and by streaming greedy."""
    g = graph(spark, sf, "web_host")
    rows = [(k, *placement.cut_profile(placement.localize(g, b, placement.assign_workers(b.sizes(), 4))).select("arcs", "cut_workers").first()) for k, b in _placements(spark, sf, g).items()]
    return spark.createDataFrame(rows, "placement string, messages bigint, across bigint")


@query("sssp_steps_by_mode")
def sssp_steps_by_mode(spark, sf):
    """Steps and messages of shortest paths on the small road graph in vertex mode, on cells and on slots."""
    g, s = graph(spark, sf, "road_parts"), road_source(spark, sf, "road_parts")
    runs = {
        "vertex": paths.shortest_paths(g, s),
        "cells": paths.shortest_paths(g, s, "hybrid", cells(spark, sf, "road_parts")),
        "plane": paths.shortest_paths(g, s, "hybrid", planes(spark, sf, "road_parts")),
    }
    return spark.createDataFrame([(k, r.steps, r.messages["msgs_raw"]) for k, r in runs.items()], "mode string, steps int, messages bigint")


@query("rank_sum_invariant", "SELECT 1.0::DOUBLE AS total")
def rank_sum_invariant(spark, sf):
    return rank.pagerank(graph(spark, sf, "web_url"), "aggregate", 5).values.agg(F.round(F.sum("pr"), 9).alias("total"))


POSITION = "row_number() OVER (ORDER BY -round(pr, 9), id)"
KENDALL = f""" , pa AS (SELECT id, {POSITION} AS p FROM ra10), pb AS (SELECT id, {POSITION} AS p FROM r10), pp AS (SELECT pa.p AS p, pb.p AS q FROM pa JOIN pb USING (id))
 SELECT count(*) AS pairs FROM pp x JOIN pp y ON x.p < y.p AND x.q > y.q"""


def _kendall_sql(name):
    import re

    lossy = re.sub(r"\br(\d+)\b", r"ra\1", rank_sql(10, "drop")).split(", ra0 AS", 1)[1]
    return sql(name, rank_sql(10, "aggregate") + ", ra0 AS" + lossy + KENDALL)


def _kendall(name):
    def run(spark, sf):
        g = graph(spark, sf, name)
        a = rank.rank_positions(rank.pagerank(g, "drop", 10).values)
        b = rank.rank_positions(rank.pagerank(g, "aggregate", 10).values)
        return rank.kendall_distance(a, b)

    return run


query("kendall_web", _kendall_sql("web_anchor"))(_kendall("web_anchor"))
query("kendall_web_url", _kendall_sql("web_url"))(_kendall("web_url"))
query("kendall_handoff", _kendall_sql("handoff_graph"))(_kendall("handoff_graph"))


@query("local_rank_hosts", sql("web_host", local_rank_sql(10) + " SELECT id, block, round(pr, 8) AS lpr FROM l10"))
def local_rank_hosts(spark, sf):
    g = graph(spark, sf, "web_host")
    return rank.local_rank(g, host_partition(g.vertices), steps=10).select("id", "block", F.round("lpr", 8).alias("lpr"))


@query("block_rank_hosts", sql("web_host", local_rank_sql(10) + block_rank_sql(10, "l10") + " SELECT block, round(br, 8) AS br FROM b10"))
def block_rank_hosts(spark, sf):
    g = graph(spark, sf, "web_host")
    local = stage(rank.local_rank(g, host_partition(g.vertices), steps=10), "lpr")
    return rank.block_rank(g, local, steps=10).select("block", F.round("br", 8).alias("br"))


@query("rank_block_start", sql("web_host", local_rank_sql(10) + block_rank_sql(10, "l10") + " SELECT l.id, round(l.pr * b.br, 8) AS pr FROM l10 l JOIN b10 b USING (block)"))
def rank_block_start(spark, sf):
    g = graph(spark, sf, "web_host")
    local = stage(rank.local_rank(g, host_partition(g.vertices), steps=10), "lpr")
    return _rounded(rank.block_start(local, rank.block_rank(g, local, steps=10)))


@query("rank_start_comparison")
def rank_start_comparison(spark, sf):
    """Steps to the stop rule from the uniform and from the block-structured start."""
    g = graph(spark, sf, "web_host")
    a, b = rank.pagerank(g), rank.block_pagerank(g, host_partition(g.vertices))
    return spark.createDataFrame([("uniform", a.steps), ("block", b.steps)], "start string, steps int")


DELTA = """, nv AS (SELECT count(*)::DOUBLE AS n, 0.001::DOUBLE / count(*) AS least FROM v), od AS (SELECT src AS id, count(*) AS d FROM a GROUP BY src),
 dr(step, id, pr, pending) AS (SELECT 0, id, 0.0::DOUBLE, (1 - 0.85::DOUBLE) / n FROM v, nv UNION ALL
 SELECT k.step + 1, k.id, k.pr + CASE WHEN k.pending >= least THEN k.pending ELSE 0 END, CASE WHEN k.pending >= least THEN 0 ELSE k.pending END + coalesce(s.got, 0)
 FROM dr k CROSS JOIN nv LEFT JOIN (SELECT a.dst, sum(0.85::DOUBLE * p.pending / d) AS got FROM dr p JOIN od USING (id) JOIN a ON a.src = p.id CROSS JOIN nv WHERE p.pending >= least GROUP BY a.dst) s ON s.dst = k.id
 WHERE EXISTS (SELECT 1 FROM dr, nv WHERE pending >= least))
 SELECT id, round(pr + pending, 4) AS pr, step AS steps FROM dr WHERE step = (SELECT max(step) FROM dr)"""


@query("delta_rank_vertex", sql("web_host", DELTA))
def delta_rank_vertex(spark, sf):
    run = rank.delta_pagerank(graph(spark, sf, "web_host"), tol=0.001)
    return run.values.select("id", F.round("pr", 4).alias("pr")).withColumn("steps", F.lit(run.steps))


@query("delta_rank_hybrid")
def delta_rank_hybrid(spark, sf):
    g = graph(spark, sf, "web_host")
    run = rank.delta_pagerank(g, "hybrid", host_partition(g.vertices), tol=0.001)
    return run.values.select("id", F.round("pr", 4).alias("pr")).withColumn("steps", F.lit(run.steps))



@query("sssp_road_gas", SSSP("road_parts"))
def sssp_road_gas(spark, sf):
    """Shortest paths by gather, apply and scatter."""
    run = baselines.run_gas(graph(spark, sf, "road_parts"), baselines.gas_distances(road_source(spark, sf, "road_parts"), F.col("weight").cast("double")))
    return run.values.select("id", F.col("value").alias("dist"))


@query("sssp_handoff_plain_profile", sql("handoff_graph", DISTANCES.format(source="(SELECT min(id) FROM v)") + " SELECT v.id, sp.dist::DOUBLE AS dist FROM v LEFT JOIN sp USING (id)"))
def sssp_handoff_plain_profile(spark, sf):
    """Shortest paths without combiner, every vertex sending in every step."""
    g = graph(spark, sf, "handoff_graph")
    return paths.shortest_paths(g, least(g), combiner=False, pruned=False).values.select("id", "dist")


@query("bfs_handoff_plain_profile", BFS("handoff_graph", "(SELECT min(id) FROM v)"))
def bfs_handoff_plain_profile(spark, sf):
    g = graph(spark, sf, "handoff_graph")
    return paths.bfs(g, least(g), combiner=False, pruned=False).values


@query("bfs_handoff_gas", BFS("handoff_graph", "(SELECT min(id) FROM v)"))
def bfs_handoff_gas(spark, sf):
    g = graph(spark, sf, "handoff_graph")
    run = baselines.run_gas(g, baselines.gas_distances(least(g), F.lit(1.0)))
    return run.values.where("value IS NOT NULL").select("id", F.col("value").cast("long").alias("hop"))


@query("bfs_road_partition_centric", BFS("road_parts", ROAD_SOURCE))
def bfs_road_partition_centric(spark, sf):
    """Search inside whole hash partitions, vertex messages between them."""
    s = road_source(spark, sf, "road_parts")
    seeds = lambda assign: assign.where(F.col("id") == s).select(F.col("id").alias("dst"), F.col("block").alias("dst_block"), F.lit(0.0).alias("a"), F.lit(-1).alias("b"))
    run = baselines.run_partition_centric(graph(spark, sf, "road_parts"), shortest_inside(), seeds, 2)
    return run.values.where("a < double('inf')").select("id", F.col("a").cast("long").alias("hop"))


@query("rank_plain_profile", sql("web_host", rank_sql(10, "aggregate") + " SELECT id, round(pr, 8) AS pr FROM r10"))
def rank_plain_profile(spark, sf):
    """Rank without a combiner: every share travels to its target."""
    return _rounded(rank.pagerank(graph(spark, sf, "web_host"), "aggregate", 10, combiner=False).values)


@query("rank_gas", sql("web_host", rank_sql(10, "drop") + " SELECT id, round(pr, 8) AS pr FROM r10"))
def rank_gas(spark, sf):
    """Ten steps of rank by gather, apply and scatter, in which every vertex whose sources have moved gathers."""
    g = graph(spark, sf, "web_host")
    run = baselines.run_gas(rank.with_shares(g), baselines.gas_rank(g.vertices.count(), 0.0), max_steps=10)
    return run.values.select("id", F.round("value", 8).alias("pr"))


@query("delta_rank_partition_centric", sql("web_host", rank_sql(60, "drop") + " SELECT id, round(pr, 3) AS pr FROM r60"))
def delta_rank_partition_centric(spark, sf):
    """Accumulative rank inside whole hash partitions."""
    g = graph(spark, sf, "web_host")
    n = g.vertices.count()
    hashed = Blocks(g.vertices.select("id", (F.col("id") % 4).alias("block")))
    run = rank.delta_inside(replace(rank.with_shares(g), vertices=g.vertices.select("id")), hashed, 1e-4 / n, n)
    return run.values.select("id", F.round("pr", 3).alias("pr"))


ON_CELLS = cells_sql(**stand_in_cells("web_host"))


@query("local_rank_cells", sql("web_host", ON_CELLS + local_rank_sql(10, "cl") + " SELECT id, block, round(pr, 8) AS lpr FROM l10"))
def local_rank_cells(spark, sf):
    """Local ranks with cells as blocks."""
    return rank.local_rank(graph(spark, sf, "web_host"), cells(spark, sf, "web_host"), steps=10).select("id", "block", F.round("lpr", 8).alias("lpr"))


@query("block_rank_cells", sql("web_host", ON_CELLS + local_rank_sql(10, "cl") + block_rank_sql(10, "l10", "cl") + " SELECT block, round(br, 8) AS br FROM b10"))
def block_rank_cells(spark, sf):
    g = graph(spark, sf, "web_host")
    local = stage(rank.local_rank(g, cells(spark, sf, "web_host"), steps=10), "lpr")
    return rank.block_rank(g, local, steps=10).select("block", F.round("br", 8).alias("br"))


@query("rank_block_start_cells", sql("web_host", ON_CELLS + local_rank_sql(10, "cl") + block_rank_sql(10, "l10", "cl") + " SELECT l.id, round(l.pr * b.br, 8) AS pr FROM l10 l JOIN b10 b USING (block)"))
def rank_block_start_cells(spark, sf):
    g = graph(spark, sf, "web_host")
    local = stage(rank.local_rank(g, cells(spark, sf, "web_host"), steps=10), "lpr")
    return _rounded(rank.block_start(local, rank.block_rank(g, local, steps=10)))


def _placements(spark, sf, g):
    hashed = Blocks(g.vertices.select("id", (F.col("id") % 64).alias("block")))
    return {"hash": hashed, "host": host_partition(g.vertices), "cells": cells(spark, sf, "web_host"), "ldg": baselines.ldg_partition(g, 4)}


CROSSED = ", sizes AS (SELECT block, count(*) AS size FROM bl GROUP BY block)" + GREEDY.format(k=4) + ", wk AS (SELECT bl.id, placed.worker FROM bl JOIN placed USING (block)) SELECT 10 * count(*) AS messages, 10 * count(*) FILTER (x.worker <> y.worker) AS across, 10 * count(DISTINCT CASE WHEN x.worker <> y.worker THEN (x.worker, a.dst) END) AS across_combined FROM a JOIN wk x ON x.id = a.src JOIN wk y ON y.id = a.dst"


@query("rank_run_over_workers", " UNION ALL ".join(f"SELECT '{m}' AS placement, * FROM ({sql('web_host', t + CROSSED)})" for m, t in PLACED.items()))
def rank_run_over_workers(spark, sf):
    """Ten steps of rank over four placements: messages, those between workers, and those left when the sending worker combines."""
    g, rows = graph(spark, sf, "web_host"), []
    for name, blocks in _placements(spark, sf, g).items():
        on = placement.placed_graph(g, blocks, placement.assign_workers(blocks.sizes(), 4))
        run = run_supersteps(replace(on, vertices=g.with_out_degree().select("id", "out_degree", F.lit(1.0 / g.vertices.count()).alias("pr"))), rank.rank_program("aggregate", 10, rank.EPSILON))
        rows.append((name, run.messages["msgs_raw"], sum(r["across_raw"] for r in run.trace), sum(r["across_combined"] for r in run.trace)))
    return spark.createDataFrame(rows, "placement string, messages bigint, across bigint, across_combined bigint")


WORKERS = (4, 8, 12, 16)


def _swept(k: int) -> str:
    placed = ", sizes AS (SELECT block, count(*) AS size FROM cl GROUP BY block)" + GREEDY.format(k=k) + ", wk AS (SELECT cl.id, placed.worker FROM cl JOIN placed USING (block))"
    raw = "SELECT st.step, a.dst, x.worker AS sw, y.worker AS dw FROM st JOIN a ON a.src = st.id JOIN wk x ON x.id = a.src JOIN wk y ON y.id = a.dst WHERE st.changed"
    return sql("entity_graph", CC_STEPS + cells_sql(**stand_in_cells("entity_graph")) + placed + f" SELECT {k} AS workers, count(*) AS messages, count(*) FILTER (sw <> dw) AS across, count(DISTINCT CASE WHEN sw <> dw THEN (step, sw, dst) END) AS across_combined FROM ({raw})")


@query("cc_worker_sweep", " UNION ALL ".join(f"SELECT * FROM ({_swept(k)})" for k in WORKERS))
def cc_worker_sweep(spark, sf):
    """Components of the skewed graph in vertex mode over more and more workers: what crosses between them."""
    g, blocks, rows = graph(spark, sf, "entity_graph"), cells(spark, sf, "entity_graph"), []
    for k in WORKERS:
        run = components.components(placement.placed_graph(g, blocks, placement.assign_workers(blocks.sizes(), k)))
        rows.append((k, run.messages["msgs_raw"], sum(r["across_raw"] for r in run.trace), sum(r["across_combined"] for r in run.trace)))
    return spark.createDataFrame(rows, "workers int, messages bigint, across bigint, across_combined bigint")


def _kendall_converged_sql(name: str) -> str:
    last = lambda sinks: sql(name, converged_sql(sinks) + " SELECT id, row_number() OVER (ORDER BY -round(pr, 9), id) AS p FROM rk WHERE step = (SELECT max(step) FROM rk)")
    return f"WITH pp AS (SELECT x.p AS p, y.p AS q FROM ({last('drop')}) x JOIN ({last('aggregate')}) y USING (id)), nn AS (SELECT count(*)::DOUBLE AS n FROM pp), ct AS (SELECT count(*) AS pairs FROM pp x JOIN pp y ON x.p < y.p AND x.q > y.q) SELECT pairs, round(pairs / (n * (n - 1) / 2), 6) AS share FROM ct, nn"


def _kendall_converged(name: str):
    def run(spark, sf):
        g = graph(spark, sf, name)
        n = g.vertices.count()
        a, b = (rank.rank_positions(rank.pagerank(g, sinks).values) for sinks in ("drop", "aggregate"))
        return rank.kendall_distance(a, b).select("pairs", F.round(rank.normalised_kendall(F.col("pairs"), F.lit(float(n))), 6).alias("share"))

    return run


for _name in ("web_anchor", "web_url", "web_host", "handoff_graph"):
    query(f"kendall_converged_{_name.split('_graph')[0]}", _kendall_converged_sql(_name))(_kendall_converged(_name))


@query("diameter_road", sql("road_parts", HOPS.format(source=ROAD_SOURCE) + ", fa AS (SELECT max_by(id, (hop, -id)) AS far FROM bf)" + HOPS.format(source="(SELECT far FROM fa)").replace("bf", "b2") + " SELECT max(hop) AS diameter FROM b2"))
def diameter_road(spark, sf):
    """Hops between two ends found by two searches, a lower bound of the diameter."""
    return spark.createDataFrame([(paths.diameter_estimate(graph(spark, sf, "road_parts"), road_source(spark, sf, "road_parts"), "hybrid", cells(spark, sf, "road_parts")),)], "diameter bigint")


@query("resume_hybrid", SSSP("road_parts"))
def resume_hybrid(spark, sf):
    """Shortest paths in hybrid mode: a few steps, a checkpoint, and the rest from it."""
    g, s, blocks, path = graph(spark, sf, "road_parts"), road_source(spark, sf, "road_parts"), cells(spark, sf, "road_parts"), new_path(spark, "checkpoint")
    paths.shortest_paths(g, s, "hybrid", blocks, max_steps=3, checkpoint_to=path, checkpoint_every=3)
    return paths.shortest_paths(g, s, "hybrid", blocks, resume_from=path).values.select("id", "dist")


@query("user_partitioner", sql("road_parts", ", ps AS (SELECT id, floor(x / 8)::BIGINT * 1000 + floor(y / 8)::BIGINT AS block FROM v), ins AS (SELECT a.src, a.dst FROM a JOIN ps x ON x.id = a.src JOIN ps y ON y.id = a.dst WHERE x.block = y.block)" + COMPONENTS.format(arcs="ins") + " SELECT id, label AS block FROM cc"))
def user_partitioner(spark, sf):
    """Blocks by a partitioner of the user's (tiles of eight by eight), cut into connected parts."""
    tiles = lambda g: Blocks(g.vertices.select("id", (F.floor(F.col("x") / 8) * 1000 + F.floor(F.col("y") / 8)).alias("block")))
    return partition_with(graph(spark, sf, "road_parts"), tiles).assign
