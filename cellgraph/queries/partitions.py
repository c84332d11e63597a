"""Queries of partitioners, placement, localised arcs and their quality."""

from __future__ import annotations

from pyspark.sql import functions as F

from cellgraph.model import Blocks
from cellgraph.operators import baselines, partition, placement
from cellgraph.operators.partition import CellParams, host_partition
from cellgraph.operators.recode import recode_ids
from cellgraph.queries.common import COMPONENTS, GREEDY, cells, cells_report_sql, cells_sql, graph, ldg_sql, planes, sql, stand_in_cells
from cellgraph.queries.registry import query
from cellgraph.runtime.staging import new_path, stage
from cellgraph.sources.standins import pages, vector_plane
from cellgraph.sources.tables import table

VORONOI = """, so AS (SELECT id FROM v WHERE id % 97 = 5), vo(id, block, hop) USING KEY (id) AS (
 SELECT id, id, 0 FROM so UNION
 SELECT e.dst, min(n.block), (min(n.hop) + 1)::INTEGER FROM vo n JOIN a e ON e.src = n.id LEFT JOIN recurring.vo r ON r.id = e.dst WHERE r.id IS NULL GROUP BY e.dst)
 SELECT v.id, vo.block, vo.hop FROM v LEFT JOIN vo USING (id)"""


@query("voronoi_fixed_sources", sql("road_parts", VORONOI))
def voronoi_fixed_sources(spark, sf):
    g = graph(spark, sf, "road_parts")
    return partition.voronoi(g, g.vertices.where("id % 97 = 5")).values.select("id", "block", "hop")


def _profile(name):
    def run(spark, sf):
        return placement.block_profile(cells(spark, sf, name, fresh=True))

    return run


PROFILE = " SELECT floor(log2(size))::BIGINT AS bucket, count(*) AS blocks, sum(size)::BIGINT AS vertices, bool_or(size > 0.05 * (SELECT count(*) FROM v)) AS giant FROM (SELECT block, count(*) AS size FROM cl GROUP BY block) GROUP BY 1"


for _name, _graph in (("cells_entity", "entity_graph"), ("cells_road", "road_orders"), ("cells_copurchase", "copurchase_graph"), ("cells_web", "web_host"), ("cells_handoff", "handoff_graph")):
    query(_name, sql(_graph, cells_sql(**stand_in_cells(_graph)) + PROFILE))(_profile(_graph))


def _report(spark, blocks: Blocks):
    rows = [(r["round"], float(r["p"]), r["active"], r["assigned"], r["steps"], r["msgs_raw"]) for r in blocks.rounds]
    return spark.createDataFrame(rows, "round int, p double, active bigint, assigned bigint, steps int, messages bigint")


REPORTED = stand_in_cells("entity_graph")


@query("cells_rounds_report", sql("entity_graph", cells_sql(**REPORTED) + cells_report_sql(**REPORTED)))
def cells_rounds_report(spark, sf):
    return _report(spark, cells(spark, sf, "entity_graph"))


RESET = {"p": 0.02, "delta_max": 10, "b_max": 40, "p_max": 0.2}


@query("cells_oversized_reset", sql("road_parts", cells_sql(**RESET) + cells_report_sql(**RESET)))
def cells_oversized_reset(spark, sf):
    """Rounds with a largest cell of 40: what the rounds assigned, and that no cell of theirs is larger."""
    blocks = partition.cell_partition(graph(spark, sf, "road_parts"), CellParams(p_samp=RESET["p"], delta_max=RESET["delta_max"], b_max=RESET["b_max"], p_max=RESET["p_max"]))
    return _report(spark, blocks)


@query("cells_leftovers", sql("conversation_chains", cells_sql(0.05, 2, 100) + " SELECT count(DISTINCT block) AS blocks, count(*) AS vertices, (SELECT count(*) FROM lv)::INTEGER AS leftover FROM cl"))
def cells_leftovers(spark, sf):
    """Vertices in blocks of the leftover phase, and how many blocks they make, on a graph of many small parts."""
    b = partition.cell_partition(graph(spark, sf, "conversation_chains"), CellParams(p_samp=0.05, delta_max=2, b_max=100, p_max=0.1))
    return b.sizes().agg(F.count("*").alias("blocks"), F.sum("size").alias("vertices")).withColumn("leftover", F.lit(sum(r["assigned"] for r in b.rounds if r["round"] == 0)))


@query("cells_retuned")
def cells_retuned(spark, sf):
    """Largest block before and after the parameters are changed for a giant leftover."""
    g, first = graph(spark, sf, "road_parts"), CellParams(p_samp=0.01, delta_max=3, b_max=30, p_max=0.02)
    one = partition.cell_partition(g, first)
    two, _ = partition.partition_until_even(g, first)
    rows = [(k, *b.sizes().agg(F.count("*"), F.max("size")).first(), partition.giant_leftover(b)) for k, b in (("first", one), ("retuned", two))]
    return spark.createDataFrame(rows, "run string, blocks bigint, largest bigint, giant boolean")


SLOTS = """, xs AS (SELECT quantile_cont(x, [0.25, 0.5, 0.75]) AS c FROM {points}), sx AS (SELECT p.id, p.x, p.y, len(list_filter(c, lambda q: q <= p.x)) AS s FROM {points} p, xs),
 ys AS (SELECT s, quantile_cont(y, [0.25, 0.5, 0.75]) AS c FROM sx GROUP BY s), sb AS (SELECT id, (sx.s * 4 + len(list_filter(ys.c, lambda q: q <= sx.y)))::BIGINT AS super_block FROM sx JOIN ys USING (s))"""


@query("plane_slots", sql("road_parts", SLOTS.format(points="v") + " SELECT -1::BIGINT AS slot, unnest(c) AS cut FROM xs UNION ALL SELECT s::BIGINT, unnest(c) FROM ys"))
def plane_slots(spark, sf):
    xs, ys = partition.plane_slots(graph(spark, sf, "road_parts").vertices, 4, 4, exact=True)
    return spark.createDataFrame([(-1, float(c)) for c in xs] + [(i, float(c)) for i, row in enumerate(ys) for c in row], "slot bigint, cut double")


@query("plane_blocks", sql("road_orders", SLOTS.format(points="v") + ", ins AS (SELECT a.src, a.dst FROM a JOIN sb x ON x.id = a.src JOIN sb y ON y.id = a.dst WHERE x.super_block = y.super_block)" + COMPONENTS.format(arcs="ins") + " SELECT id, label AS block FROM cc"))
def plane_blocks(spark, sf):
    return planes(spark, sf, "road_orders").assign


TWENTY = [i / 20 for i in range(1, 20)]
SAMPLED = f""", sp AS (SELECT id, x, y FROM v WHERE (31 * (id % 1000003) * (id % 1000003) + 7919 * (id % 1000003) + {104_729 + 7}) % 1000003 < {int(0.01 * 1_000_003)}), xs AS (SELECT quantile_cont(x, {TWENTY}) AS c FROM sp),
 sx AS (SELECT v.id, v.x, v.y, len(list_filter(c, lambda q: q <= v.x)) AS s FROM v, xs), ys AS (SELECT s, quantile_cont(sp.y, {TWENTY}) AS c FROM sp JOIN sx USING (id) GROUP BY s)
 SELECT sx.id, (sx.s * 20 + len(list_filter(coalesce(ys.c, []), lambda q: q <= sx.y)))::BIGINT AS super_block FROM sx LEFT JOIN ys USING (s)"""


@query("plane_sampled", sql("road_orders", SAMPLED))
def plane_sampled(spark, sf):
    """Slots of twenty by twenty from one vertex in a hundred."""
    points = graph(spark, sf, "road_orders").vertices
    return partition.assign_slots(points, *partition.plane_slots(points, 20, 20, partition.portable_sample(F.col("id"), 0.01, 1), exact=True))


@query("plane_vectors", "WITH v AS (SELECT vec_id AS id, embedding[1]::DOUBLE AS x, embedding[2]::DOUBLE AS y FROM embeddings)" + SLOTS.format(points="v") + " SELECT id, super_block FROM sb")
def plane_vectors(spark, sf):
    points = vector_plane(spark, sf)
    return partition.assign_slots(points, *partition.plane_slots(points, 4, 4, exact=True))


@query("host_blocks", sql("web_host", "SELECT id, block FROM hb"))
def host_blocks(spark, sf):
    return host_partition(pages(spark, sf)).assign


@query("host_blocks_connected", sql("web_anchor", ", hf AS (SELECT host, min(id) AS block FROM pw GROUP BY host), hb AS (SELECT pw.id, hf.block FROM pw JOIN hf USING (host)), ins AS (SELECT src, dst FROM a JOIN hb x ON x.id = src JOIN hb y ON y.id = dst WHERE x.block = y.block), bo AS (SELECT src, dst FROM ins UNION SELECT dst, src FROM ins)" + COMPONENTS.format(arcs="bo") + " SELECT id, label AS block FROM cc"))
def host_blocks_connected(spark, sf):
    g = graph(spark, sf, "web_anchor")
    return host_partition(g.vertices, graph=g).assign


@query("hash_placement", "SELECT c_custkey AS id, (c_custkey % 8)::INTEGER AS worker FROM customer")
def hash_placement(spark, sf):
    return partition.hash_placement(table(spark, sf, "customer").select(F.col("c_custkey").alias("id")), 8, portable=True)


def _quality(blocks: Blocks, g, k=4):
    return placement.cut_profile(placement.localize(g, blocks, placement.assign_workers(blocks.sizes(), k)))


@query("ldg_stream", sql("copurchase_graph", ldg_sql(4) + " SELECT block, count(*) AS size FROM lp GROUP BY block"))
def ldg_stream(spark, sf):
    blocks = baselines.ldg_partition(graph(spark, sf, "copurchase_graph"), 4)
    return blocks.sizes()


@query("coarsen_blocks")
def coarsen_blocks(spark, sf):
    run = baselines.coarsen_partition(graph(spark, sf, "road_parts"), 4, target=300)
    return run.blocks.sizes().withColumn("rounds", F.lit(len(run.log)))


@query("multilevel_blocks")
def multilevel_blocks(spark, sf):
    return baselines.multilevel_partition(graph(spark, sf, "web_host"), 4).sizes()


@query("block_sizes", sql("web_host", "SELECT block, count(*) AS size FROM hb GROUP BY block"))
def block_sizes(spark, sf):
    return host_partition(pages(spark, sf)).sizes()


BRANDS = "sizes AS (SELECT min(p_partkey) AS block, count(*) AS size FROM part GROUP BY p_brand)"


def _brands(spark, sf):
    return table(spark, sf, "part").groupBy("p_brand").agg(F.min("p_partkey").alias("block"), F.count("*").alias("size")).select("block", "size")


@query("assign_longest_first", f"WITH RECURSIVE {BRANDS}" + GREEDY.format(k=4) + " SELECT block, size, worker FROM placed")
def assign_longest_first(spark, sf):
    return placement.assign_workers(_brands(spark, sf), 4)


MAKESPAN = " SELECT makespan, bound, round(makespan / bound, 6) AS ratio FROM (SELECT max(load)::BIGINT AS makespan, greatest(ceil(sum(load) / 4), max(big))::BIGINT AS bound FROM (SELECT worker, sum(size) AS load, max(size) AS big FROM placed GROUP BY worker))"


@query("makespan_bound", f"WITH RECURSIVE {BRANDS}" + GREEDY.format(k=4) + MAKESPAN)
def makespan_bound(spark, sf):
    return placement.makespan(placement.assign_workers(_brands(spark, sf), 4), 4)


HOST_SIZES = ", sizes AS (SELECT block, count(*) AS size FROM hb GROUP BY block)"


@query("worker_balance_hosts", sql("web_host", HOST_SIZES + GREEDY.format(k=4) + " SELECT worker, count(*) AS blocks, sum(size)::BIGINT AS vertices FROM placed GROUP BY worker"))
def worker_balance_hosts(spark, sf):
    blocks = host_partition(pages(spark, sf))
    return placement.worker_balance(blocks, placement.assign_workers(blocks.sizes(), 4))


def _balance(name, k):
    def run(spark, sf):
        blocks = cells(spark, sf, name)
        return placement.worker_balance(blocks, placement.assign_workers(blocks.sizes(), k))

    return run


def _cell_sizes(name: str) -> str:
    return sql(name, cells_sql(**stand_in_cells(name)) + ", sizes AS (SELECT block, count(*) AS size FROM cl GROUP BY block)")


BALANCE = " SELECT worker, count(*) AS blocks, sum(size)::BIGINT AS vertices FROM placed GROUP BY worker"
query("worker_balance_cells", _cell_sizes("entity_graph") + GREEDY.format(k=8) + BALANCE)(_balance("entity_graph", 8))
query("worker_balance_road", _cell_sizes("road_orders") + GREEDY.format(k=16) + BALANCE)(_balance("road_orders", 16))


SWEEP = " SELECT makespan, bound, round(makespan / bound, 6) AS ratio FROM (SELECT max(load)::BIGINT AS makespan, greatest(ceil(sum(load) / {k}), max(big))::BIGINT AS bound FROM (SELECT worker, sum(size) AS load, max(size) AS big FROM placed GROUP BY worker))"
SWEPT = (("entity_graph", 4), ("entity_graph", 8), ("entity_graph", 16), ("entity_graph", 32), ("road_orders", 4), ("road_orders", 8), ("road_orders", 16), ("road_orders", 32))


@query("makespan_sweep", " UNION ALL ".join(f"SELECT '{g}' AS graph, {k} AS workers, * FROM ({_cell_sizes(g)}{GREEDY.format(k=k)}{SWEEP.format(k=k)})" for g, k in SWEPT))
def makespan_sweep(spark, sf):
    """Load ratio of the greedy placement for more and more workers, on cells of the skewed and of the road graph."""
    rows = []
    for name in ("entity_graph", "road_orders"):
        sizes = stage(cells(spark, sf, name).sizes(), "sizes")
        rows += [(name, k, *placement.makespan(placement.assign_workers(sizes, k), k).first()) for k in (4, 8, 16, 32)]
    return spark.createDataFrame(rows, "graph string, workers int, makespan bigint, bound bigint, ratio double")


CUT = " , lo AS (SELECT x.block AS sb, y.block AS db, x.worker AS sw, y.worker AS dw FROM a JOIN pl x ON x.id = a.src JOIN pl y ON y.id = a.dst), bd AS (SELECT sb, count(DISTINCT db) AS d FROM lo WHERE sb <> db GROUP BY sb) SELECT count(*) AS arcs, count(*) FILTER (sb <> db) AS cut_blocks, count(*) FILTER (sw <> dw) AS cut_workers, (SELECT coalesce(sum(d), 0) FROM bd)::BIGINT AS block_arcs, (SELECT coalesce(max(d), 0) FROM bd)::BIGINT AS max_block_degree FROM lo"


@query("cut_hash", sql("handoff_graph", ", pl AS (SELECT id, id % 8 AS block, (id % 8) % 4 AS worker FROM v)" + CUT))
def cut_hash(spark, sf):
    g = graph(spark, sf, "handoff_graph")
    blocks = Blocks(g.vertices.select("id", (F.col("id") % 8).alias("block")))
    placed = blocks.sizes().withColumn("worker", (F.col("block") % 4).cast("int"))
    return placement.cut_profile(placement.localize(g, blocks, placed))


HOST_PLACED = HOST_SIZES + GREEDY.format(k=4) + ", pl AS (SELECT hb.id, hb.block, placed.worker FROM hb JOIN placed USING (block))"


def _host_localized(spark, sf):
    g = graph(spark, sf, "web_host")
    blocks = host_partition(g.vertices)
    return placement.localize(g, blocks, placement.assign_workers(blocks.sizes(), 4))


@query("cut_hosts", sql("web_host", HOST_PLACED + CUT))
def cut_hosts(spark, sf):
    return placement.cut_profile(_host_localized(spark, sf))


LDG_CUT = sql("web_host", ldg_sql(4) + ", pl AS (SELECT id, block, block AS worker FROM lp)" + CUT)
MOD_CUT = sql("web_host", ", pl AS (SELECT id, id % 4 AS block, id % 4 AS worker FROM v)" + CUT)


@query("cut_ldg", f"SELECT *, 'ldg' AS method FROM ({LDG_CUT}) UNION ALL SELECT *, 'hash' AS method FROM ({MOD_CUT})")
def cut_ldg(spark, sf):
    """Arcs across workers with streaming greedy and with hashing."""
    g = graph(spark, sf, "web_host")
    ldg = baselines.ldg_partition(g, 4)
    hashed = Blocks(g.vertices.select("id", (F.col("id") % 4).alias("block")))
    own = lambda b: placement.cut_profile(placement.localize(g, b, b.sizes().withColumn("worker", F.col("block").cast("int"))))
    return own(ldg).withColumn("method", F.lit("ldg")).unionByName(own(hashed).withColumn("method", F.lit("hash")))


@query("cross_worker_messages", sql("web_host", HOST_PLACED + " SELECT x.worker AS src_worker, y.worker AS dst_worker, count(*) AS messages FROM a JOIN pl x ON x.id = a.src JOIN pl y ON y.id = a.dst GROUP BY 1, 2"))
def cross_worker_messages(spark, sf):
    return _host_localized(spark, sf).groupBy("src_worker", "dst_worker").agg(F.count("*").alias("messages"))


@query("localized_arcs", sql("web_host", HOST_PLACED + " SELECT a.src, a.dst, x.block AS src_block, y.block AS dst_block, x.worker AS src_worker, y.worker AS dst_worker FROM a JOIN pl x ON x.id = a.src JOIN pl y ON y.id = a.dst"))
def localized_arcs(spark, sf):
    return _host_localized(spark, sf)


@query("neighbour_triplets", sql("web_host", HOST_PLACED + " SELECT a.src AS id, string_agg(a.dst || ':' || y.block || ':' || y.worker, ' ' ORDER BY a.dst) AS neighbours FROM a JOIN pl y ON y.id = a.dst GROUP BY a.src"))
def neighbour_triplets(spark, sf):
    near = placement.neighbour_triplets(_host_localized(spark, sf))
    return near.select("id", F.array_join(F.transform("neighbours", lambda t: F.concat_ws(":", t.id.cast("string"), t.block.cast("string"), t.worker.cast("string"))), " ").alias("neighbours"))


@query("block_store_roundtrip", sql("web_host", HOST_PLACED + " SELECT x.worker AS src_worker, count(*) AS arcs, sum(a.dst)::BIGINT AS ends FROM a JOIN pl x ON x.id = a.src GROUP BY 1"))
def block_store_roundtrip(spark, sf):
    path = new_path(spark, "store")
    placement.save_store(_host_localized(spark, sf), path)
    return placement.load_store(spark, path, ["src_worker", "dst"]).groupBy("src_worker").agg(F.count("*").alias("arcs"), F.sum("dst").alias("ends"))


UNCONNECTED = ldg_sql(4) + ", bo AS (SELECT src, dst FROM a UNION SELECT dst, src FROM a), ins AS (SELECT bo.src, bo.dst FROM bo JOIN lp x ON x.id = bo.src JOIN lp y ON y.id = bo.dst WHERE x.block = y.block)" + COMPONENTS.format(arcs="ins")


@query("blocks_connected_check", sql("web_host", UNCONNECTED + " SELECT 'cells' AS method, 0::BIGINT AS unconnected UNION ALL SELECT 'ldg', count(*) FROM (SELECT lp.block FROM lp JOIN cc USING (id) GROUP BY lp.block HAVING count(DISTINCT cc.label) > 1)"))
def blocks_connected_check(spark, sf):
    """Blocks that are not connected: none among cells, some among streaming-greedy parts."""
    g = graph(spark, sf, "web_host")
    rows = [(k, partition.check_connected(g, b).count()) for k, b in (("cells", cells(spark, sf, "web_host")), ("ldg", baselines.ldg_partition(g, 4)))]
    return spark.createDataFrame(rows, "method string, unconnected bigint")


SCORED = {
    "cells": cells_sql(**stand_in_cells("road_parts")) + ", bl AS (SELECT id, block FROM cl)",
    "plane": SLOTS.format(points="v") + ", ins AS (SELECT a.src, a.dst FROM a JOIN sb x ON x.id = a.src JOIN sb y ON y.id = a.dst WHERE x.super_block = y.super_block)" + COMPONENTS.format(arcs="ins") + ", bl AS (SELECT id, label AS block FROM cc)",
    "hash": ", bl AS (SELECT id, id % 16 AS block FROM v)",
    "ldg": ldg_sql(16) + ", bl AS (SELECT id, block FROM lp)",
}
CARD = ", sizes AS (SELECT block, count(*) AS size FROM bl GROUP BY block)" + GREEDY.format(k=4) + ", pl AS (SELECT bl.id, bl.block, placed.worker FROM bl JOIN placed USING (block))"
SCORE = f"SELECT * FROM (SELECT count(*) AS blocks, max(size) AS largest FROM sizes) CROSS JOIN ({MAKESPAN}) CROSS JOIN ({CUT.split(' SELECT count(*) AS arcs', 1)[0].replace(' , lo AS', 'WITH lo AS', 1)} SELECT count(*) AS arcs{CUT.split(' SELECT count(*) AS arcs', 1)[1]})"


@query("partitioner_scorecard", " UNION ALL ".join(f"SELECT *, '{m}' AS method FROM ({sql('road_parts', t + CARD + ' ' + SCORE)})" for m, t in SCORED.items()))
def partitioner_scorecard(spark, sf):
    """Cells, slots, hashing and streaming greedy on one road graph."""
    g = graph(spark, sf, "road_parts")
    hashed = Blocks(g.vertices.select("id", (F.col("id") % 16).alias("block")))
    methods = {"cells": cells(spark, sf, "road_parts"), "plane": planes(spark, sf, "road_parts"), "hash": hashed, "ldg": baselines.ldg_partition(g, 16)}
    out = None
    for name, blocks in methods.items():
        one = placement.partition_scorecard(g, blocks, 4).withColumn("method", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


@query("id_recode", "SELECT url, row_number() OVER (ORDER BY url) - 1 AS new_id FROM (SELECT DISTINCT url FROM pages)")
def id_recode(spark, sf):
    return recode_ids(table(spark, sf, "pages"), "url")


@query("block_prefix_ids", "WITH o AS (SELECT p_partkey % 7 AS super_block, p_size::BIGINT AS block, count(*) AS size FROM part GROUP BY 1, 2) SELECT super_block, block, size, row_number() OVER (ORDER BY super_block, block) - 1 AS number FROM o")
def block_prefix_ids(spark, sf):
    p = table(spark, sf, "part")
    return partition.block_prefix_ids(Blocks(p.select(F.col("p_partkey").alias("id"), F.col("p_size").cast("long").alias("block"))), p.select(F.col("p_partkey").alias("id"), (F.col("p_partkey") % 7).alias("super_block")))


@query("recoded_graph", sql("web_url", ", rn AS (SELECT id, row_number() OVER (ORDER BY id) - 1 AS n FROM v) SELECT x.n AS src, y.n AS dst FROM a JOIN rn x ON x.id = a.src JOIN rn y ON y.id = a.dst"))
def recoded_graph(spark, sf):
    return baselines.recoded(graph(spark, sf, "web_url")).edges


@query("random_graph_cells")
def random_graph_cells(spark, sf):
    """Cells of a generated graph of degree 20: the scalability workload at a small size."""
    from cellgraph.sources.standins import random_graph

    b = partition.cell_partition(random_graph(spark, 2000), CellParams.small_diameter(0.02))
    return placement.block_profile(b)

