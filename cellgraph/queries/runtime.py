"""Queries of the superstep runtime's own features; each returns what a run delivered."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import functions as F

from cellgraph.model import Graph
from cellgraph.operators import components, paths, rank
from cellgraph.operators.components import BlockProgram, min_label, run_blocks
from cellgraph.operators.partition import host_partition
from cellgraph.plans.modes import choose_mode
from cellgraph.queries.common import CC_STEPS, COMPONENTS, cells, graph, least, rank_sql, sql
from cellgraph.queries.registry import query
from cellgraph.runtime.staging import new_path
from cellgraph.runtime.supersteps import Mutation, VertexProgram, run_supersteps


def _first_mail(g: Graph, said, kind: str, best):
    """(dst, got): what the combined messages of one step bring to each target."""
    program = VertexProgram(
        start=lambda v: v.select("*", F.lit(None).cast(kind).alias("got"), F.lit(True).alias("active")),
        emit=lambda s: s.select("dst", said.alias("said")),
        combine={"came": best},
        update={"got": F.col("came")},
        changed=F.lit(False),
    )
    return run_supersteps(g, program, max_steps=1).values.where("got IS NOT NULL").select(F.col("id").alias("dst"), "got")


@query("combiner_min", sql("road_parts", "SELECT dst, min(src) AS best FROM a GROUP BY dst"))
def combiner_min(spark, sf):
    """The first step's messages of min-label, combined for each target."""
    g = graph(spark, sf, "road_parts")
    return _first_mail(replace(g, vertices=g.vertices.select("id")), F.col("src"), "bigint", F.min("said")).withColumnRenamed("got", "best")


@query("combiner_sum", sql("web_host", ", od AS (SELECT src, count(*) AS d FROM a GROUP BY src) SELECT dst, round(sum(1.0::DOUBLE / d), 8) AS got FROM a JOIN od USING (src) GROUP BY dst"))
def combiner_sum(spark, sf):
    """Shares of 1 by out-degree, summed for each target."""
    g = graph(spark, sf, "web_host")
    found = _first_mail(replace(g, vertices=g.with_out_degree().select("id", "out_degree")), 1 / F.col("out_degree"), "double", F.sum("said"))
    return found.select("dst", F.round("got", 8).alias("got"))


@query("combiner_bitor", sql("handoff_graph", "SELECT dst, bit_or(CASE WHEN src % 2 = 0 THEN 2 ELSE 1 END)::INTEGER AS tag FROM a GROUP BY dst"))
def combiner_bitor(spark, sf):
    g = graph(spark, sf, "handoff_graph")
    return _first_mail(replace(g, vertices=g.vertices.select("id")), F.when(F.col("src") % 2 == 0, 2).otherwise(1), "int", F.bit_or("said")).withColumnRenamed("got", "tag")


@query("aggregator_sum", sql("web_anchor", rank_sql(1, "drop") + " SELECT round(sum(pr), 8) AS sink_mass FROM r1 JOIN od USING (id) WHERE d = 0"))
def aggregator_sum(spark, sf):
    """The sum aggregate of a rank step: the mass of sinks that the next step would spread."""
    run = rank.pagerank(graph(spark, sf, "web_anchor"), "drop", 1)
    return spark.createDataFrame([(float(run.trace[-1]["sink"]),)], "m double").select(F.round("m", 8).alias("sink_mass"))


@query("aggregator_and", sql("web_host", rank_sql(2, "aggregate") + " SELECT bool_and(abs(x.pr - y.pr) < 0.01 / n) AS quiet FROM r1 x JOIN r2 y USING (id), nv"))
def aggregator_and(spark, sf):
    """The AND aggregate of a rank step: whether every change was below the bound of the stop rule."""
    run = rank.pagerank(graph(spark, sf, "web_host"), "aggregate", 2)
    return spark.createDataFrame([(bool(run.trace[-1]["quiet"]),)], "quiet boolean")


@query("globals_in_steps", sql("conversation_chains", CC_STEPS + ", ac AS (SELECT step, count(*) FILTER (changed)::BIGINT AS active FROM st GROUP BY step) SELECT st.step, (SELECT count(*) FROM v)::BIGINT AS n, p.active AS active_before FROM st JOIN ac p ON p.step = st.step - 1 GROUP BY st.step, p.active"))
def globals_in_steps(spark, sf):
    """Step number, vertices and active vertices, as the expressions of a program see them in each step."""
    base = min_label()
    seen = {"s": F.max("seen_step"), "n": F.max("seen_n"), "before": F.max("seen_active")}
    program = replace(
        base,
        start=lambda v: base.start(v).select("id", "label", *[F.lit(None).cast("bigint").alias(c) for c in ("seen_step", "seen_n", "seen_active")], "active"),
        update=base.update | {"seen_step": F.col("_step").cast("bigint"), "seen_n": F.col("_n"), "seen_active": F.col("_active")},
        aggregates=seen,
    )
    run = run_supersteps(graph(spark, sf, "conversation_chains"), program)
    return spark.createDataFrame([(r["s"], r["n"], r["before"]) for r in run.trace], "step bigint, n bigint, active_before bigint").withColumn("step", F.col("step").cast("int"))


def _linked(spark, sf):
    """Conversation chains, and links between the first turns of neighbouring conversations."""
    g = graph(spark, sf, "conversation_chains")
    more = g.vertices.where("id % 64 = 0 AND id > 0").select(F.col("id").alias("src"), (F.col("id") - 64).alias("dst")).join(g.vertices.select(F.col("id").alias("dst")), "dst", "left_semi").select("src", "dst")
    return g, more.unionAll(more.select(F.col("dst").alias("src"), F.col("src").alias("dst")))


@query("mutation_add", sql("conversation_chains", ", mo AS (SELECT id AS src, id - 64 AS dst FROM v WHERE id % 64 = 0 AND id - 64 IN (SELECT id FROM v)), al AS (SELECT * FROM a UNION SELECT src, dst FROM mo UNION SELECT dst, src FROM mo)" + COMPONENTS.format(arcs="al") + " SELECT id, label AS component FROM cc"))
def mutation_add(spark, sf):
    """Arcs added behind step 2: their ends are woken, so the labels end as if the arcs had always been there."""
    g, more = _linked(spark, sf)
    add = lambda now: Mutation(add_arcs=more) if now["step"] == 2 else None
    return run_supersteps(g, min_label(), mutate=add).values.withColumnRenamed("label", "component")


@query("mutation_add_vertices", sql("conversation_chains", ", vx AS (SELECT id FROM v UNION ALL SELECT -1 - id FROM v WHERE id % 64 = 0), al AS (SELECT * FROM a UNION ALL SELECT id, -1 - id FROM v WHERE id % 64 = 0 UNION ALL SELECT -1 - id, id FROM v WHERE id % 64 = 0), " + COMPONENTS.format(arcs="al").replace(" FROM v UNION", " FROM vx UNION", 1).lstrip(", ") + " SELECT id, label AS component, (SELECT count(*) FROM vx)::BIGINT AS n FROM cc"))
def mutation_add_vertices(spark, sf):
    """A new vertex with a smaller id linked to each first turn behind step 2; n counts them from then on."""
    g = graph(spark, sf, "conversation_chains")
    new = g.vertices.where("id % 64 = 0").select((-1 - F.col("id")).alias("id"))
    links = new.select(F.col("id").alias("src"), (-1 - F.col("id")).alias("dst"))
    add = lambda now: Mutation(add_vertices=new, add_arcs=links.unionAll(links.select(F.col("dst").alias("src"), F.col("src").alias("dst")))) if now["step"] == 2 else None
    run = run_supersteps(g, min_label(), mutate=add)
    return run.values.select("id", F.col("label").alias("component"), F.lit(run.trace[-1]["n"]).cast("bigint").alias("n"))


@query("mutation_delete", sql("conversation_chains", ", le AS (SELECT src, dst FROM a WHERE (src % 64 < 3) = (dst % 64 < 3)), h1 AS (SELECT v.id, least(v.id, coalesce(min(a.src), v.id)) AS l FROM v LEFT JOIN a ON a.dst = v.id GROUP BY v.id), cc(id, label) USING KEY (id) AS (SELECT id, l FROM h1 UNION SELECT e.dst, min(n.label) FROM cc n JOIN le e ON e.src = n.id JOIN recurring.cc r ON r.id = e.dst WHERE n.label < r.label GROUP BY e.dst) SELECT id, label AS component FROM cc"))
def mutation_delete(spark, sf):
    """Arcs between turns below and above 3 deleted behind step 1: labels that have passed stay, others no longer do."""
    g = graph(spark, sf, "conversation_chains")
    cut = lambda now: Mutation(delete_arcs=g.edges.where("(src % 64 < 3) <> (dst % 64 < 3)")) if now["step"] == 1 else None
    return run_supersteps(g, min_label(), mutate=cut).values.withColumnRenamed("label", "component")


@query("mutation_between_steps", sql("conversation_chains", ", h1 AS (SELECT v.id, least(v.id, coalesce(min(a.src), v.id)) AS l FROM v LEFT JOIN a ON a.dst = v.id GROUP BY v.id), vl AS (SELECT * FROM h1 WHERE id % 64 <> 2), le AS (SELECT src, dst FROM a WHERE src % 64 <> 2 AND dst % 64 <> 2), cc(id, label) USING KEY (id) AS (SELECT id, l FROM vl UNION SELECT e.dst, min(n.label) FROM cc n JOIN le e ON e.src = n.id JOIN recurring.cc r ON r.id = e.dst WHERE n.label < r.label GROUP BY e.dst) SELECT id, label AS component, (SELECT count(*) FROM vl)::BIGINT AS n FROM cc"))
def mutation_between_steps(spark, sf):
    """The third turns deleted behind step 1, and their arcs with them; n counts the rest."""
    g = graph(spark, sf, "conversation_chains")
    cut = lambda now: Mutation(delete_vertices=g.vertices.where("id % 64 = 2")) if now["step"] == 1 else None
    run = run_supersteps(g, min_label(), mutate=cut)
    return run.values.select("id", F.col("label").alias("component"), F.lit(run.trace[-1]["n"]).cast("bigint").alias("n"))


#: Levels of the search from s along arcs, from t against them, and the steps after which both have met (or ended).
MEET = """, ends AS (SELECT min(id) AS s FROM v), fw(id, hop) USING KEY (id) AS (SELECT s, 0 FROM ends UNION SELECT e.dst, min(n.hop) + 1 FROM fw n JOIN a e ON e.src = n.id LEFT JOIN recurring.fw r ON r.id = e.dst WHERE r.id IS NULL GROUP BY e.dst),
 tt AS (SELECT max_by(id, (hop, id)) AS t FROM fw), bw(id, hop) USING KEY (id) AS (SELECT t, 0 FROM tt UNION SELECT e.src, min(n.hop) + 1 FROM bw n JOIN a e ON e.dst = n.id LEFT JOIN recurring.bw r ON r.id = e.src WHERE r.id IS NULL GROUP BY e.src)"""


@query("terminate_early", sql("web_host", MEET + " SELECT true AS reachable, (SELECT min(greatest(fw.hop, bw.hop)) FROM fw JOIN bw USING (id))::INTEGER AS steps, (SELECT max(hop) + 1 FROM fw)::INTEGER AS full_steps"))
def terminate_early(spark, sf):
    """Two-way search ends where both sides meet, in fewer steps than the search from one side needs."""
    g = graph(spark, sf, "web_host")
    s = least(g)
    full = paths.bfs(g, s)
    t = full.values.agg(F.max_by("id", F.struct("hop", "id"))).first()[0]
    found, run = paths.reachable(g, s, t)
    return spark.createDataFrame([(bool(found), run.steps if run else 0, full.steps)], "reachable boolean, steps int, full_steps int")  # s = t needs no run


CHAINS = sql("conversation_chains", COMPONENTS.format(arcs="a") + " SELECT id, label AS component FROM cc")


@query("resume_from_checkpoint", CHAINS)
def resume_from_checkpoint(spark, sf):
    """Two steps, a checkpoint, and the rest from it."""
    g, path = graph(spark, sf, "conversation_chains"), new_path(spark, "checkpoint")
    run_supersteps(g, min_label(), max_steps=2, checkpoint_to=path, checkpoint_every=2)
    return run_supersteps(g, min_label(), resume_from=path).values.withColumnRenamed("label", "component")


@query("active_counts", sql("conversation_chains", CC_STEPS + " SELECT step, count(*) FILTER (changed) AS active, sum(raw)::BIGINT AS msgs_raw, count(*) FILTER (raw > 0) AS msgs_combined FROM st WHERE step > 0 GROUP BY step"))
def active_counts(spark, sf):
    run = components.components(graph(spark, sf, "conversation_chains"))
    return run.step_table(spark).select("step", "active", "msgs_raw", "msgs_combined")


@query("block_init_adjacency", sql("web_host", "SELECT hb.block, count(*) AS size, max(hb.id) AS last, coalesce(n.near, '') AS near FROM hb LEFT JOIN (SELECT x.block, string_agg(DISTINCT y.block::VARCHAR, ',' ORDER BY y.block::VARCHAR) AS near FROM a JOIN hb x ON x.id = a.src JOIN hb y ON y.id = a.dst WHERE x.block <> y.block GROUP BY x.block) n ON n.block = hb.block GROUP BY hb.block, n.near"))
def block_init_adjacency(spark, sf):
    """Block values made from the members before step 1, and the blocks that each hears of in a step of block mode."""
    g = graph(spark, sf, "web_host")
    listen = VertexProgram(
        start=lambda v: v.select("id", "size", "last", F.lit("").alias("near"), F.lit(True).alias("active")),
        emit=lambda s: s.select("dst", F.col("src").cast("string").alias("name")),
        combine={"names": F.array_join(F.array_sort(F.collect_set("name")), ",")},
        update={"near": F.coalesce("names", F.lit(""))},
        changed=F.lit(False),
    )
    program = BlockProgram(listen, init={"last": F.max("id")})
    # A block hears of those that link to it: turned round, of those that it links to.
    run = run_blocks(g.reversed(), host_partition(g.vertices), program, max_steps=1)
    return run.values.withColumnRenamed("id", "block")


@query("mode_choice")
def mode_choice(spark, sf):
    """Which mode the cost rule takes for a road graph and a social graph, with and without stored blocks."""
    rows = [(name, stored, *choose_mode(graph(spark, sf, name), stored)) for name in ("road_parts", "handoff_graph") for stored in (False, True)]
    return spark.createDataFrame(rows, "graph string, stored boolean, mode string, vertex_cost double, block_cost double")


@query("cc_road_auto", sql("road_parts", COMPONENTS.format(arcs="a") + " SELECT id, label AS component FROM cc"))
def cc_road_auto(spark, sf):
    """Components in the mode that the cost rule takes, here block mode on stored cells."""
    return components.components(graph(spark, sf, "road_parts"), "auto", cells(spark, sf, "road_parts")).values
