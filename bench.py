"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

The queries are those of the published comparison: components in vertex and in block mode, shortest paths and
search on a road graph in hybrid mode, ranks, the cell and the plane partitioner, and the scalability of the cell
partitioner on random graphs of degree 20.  The vertex-mode runs on a road graph are capped in steps, and say so.
"""

from __future__ import annotations

import json
import os
import sys
import time

HERE = os.path.dirname(os.path.abspath(__file__))
os.environ.setdefault("PYSPARK_PYTHON", sys.executable)
os.environ["PYTHONPATH"] = os.pathsep.join(filter(None, [HERE, os.environ.get("PYTHONPATH")]))  # for the workers
sys.path.insert(0, HERE)

from pyspark.sql import SparkSession  # noqa: E402

CAP = 30


def timed(out: dict, name: str, f):
    began = time.time()
    try:
        got = f()
    except Exception as e:  # one failure must not hide the other figures
        print(f"{name}: {type(e).__name__}: {str(e)[:200]}", file=sys.stderr)
        out[name] = None
        return None
    out[name] = round(time.time() - began, 2)
    return got


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.driver.memory", "8g").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    from cellgraph.operators import baselines, components, partition, paths, placement, rank
    from cellgraph.operators.partition import CellParams
    from cellgraph.runtime.hybrid import block_store
    from cellgraph.runtime.staging import stage
    from cellgraph.sources import standins

    seconds: dict[str, float | None] = {}
    facts: dict[str, object] = {}

    def held(g):
        from dataclasses import replace

        return replace(g, vertices=stage(g.vertices, "bench-v"), edges=stage(g.edges, "bench-e"))

    def note(name, run):
        if run is not None:
            facts[name] = {"steps": run.steps, "messages": run.messages["msgs_raw"], **{k: round(v, 2) for k, v in run.seconds.items()}}

    def phases(name, blocks):
        if blocks is not None:
            facts[name] = {k: round(v, 2) for k, v in blocks.seconds}

    entity, road = held(standins.entity_graph(spark, sf)), held(standins.road_orders(spark, sf))
    cells = timed(seconds, "cells_entity", lambda: partition.cell_partition(entity, CellParams.small_diameter(0.01)))
    phases("cells_entity", cells)
    note("cc_entity_vertex", timed(seconds, "cc_entity_vertex", lambda: components.components(entity)))
    note("cc_entity_block", timed(seconds, "cc_entity_block", lambda: _run(components.components(entity, "block", cells))))
    road_cells = timed(seconds, "cells_road", lambda: partition.cell_partition(road, CellParams.spatial(0.01)))
    plane = timed(seconds, "plane_road", lambda: partition.plane_partition(road, 0.01, 20, 20))
    phases("cells_road", road_cells)
    phases("plane_road", plane)
    note(f"cc_road_vertex_{CAP}_steps", timed(seconds, f"cc_road_vertex_{CAP}_steps", lambda: components.components(road, max_steps=CAP)))
    note("cc_road_block_cells", timed(seconds, "cc_road_block_cells", lambda: _run(components.components(road, "block", road_cells))))
    if plane is not None:
        note("cc_road_block_plane", timed(seconds, "cc_road_block_plane", lambda: _run(components.components(road, "block", plane))))
    source = standins.lattice_width(road.vertices.count()) + 2
    store = timed(seconds, "store_road", lambda: block_store(road, road_cells.assign, "weight"))
    note("sssp_road_hybrid", timed(seconds, "sssp_road_hybrid", lambda: _run(paths.shortest_paths(road, source, "hybrid", road_cells, store))))
    note("bfs_road_hybrid", timed(seconds, "bfs_road_hybrid", lambda: _run(paths.bfs(road, source, "hybrid", road_cells))))
    web = held(standins.web_host(spark, sf))
    note("pagerank_10", timed(seconds, "pagerank_10", lambda: rank.pagerank(web, steps=10)))
    hosts = partition.host_partition(standins.pages(spark, sf))
    timed(seconds, "local_and_block_rank", lambda: _count(rank.block_rank(web, stage(rank.local_rank(web, hosts), "lpr"))))
    dense = held(standins.copurchase_graph(spark, sf))
    coarse = timed(seconds, "coarsen_road", lambda: baselines.coarsen_partition(road, 8))
    phases("coarsen_road", coarse and coarse.blocks)
    timed(seconds, "ldg_web", lambda: baselines.ldg_partition(web, 8))
    note("cc_dense_vertex", timed(seconds, "cc_dense_vertex", lambda: components.components(dense)))
    note("cc_entity_gas", timed(seconds, "cc_entity_gas", lambda: baselines.run_gas(entity, baselines.gas_components())))
    placed = {k: placement.assign_workers(cells.sizes(), k) for k in (6, 9, 12, 15)} if cells is not None else {}
    for k, workers in placed.items():  # what crosses workers, and how even they are, as their number grows
        m = placement.makespan(workers, k).first()
        cut = placement.cut_profile(placement.localize(entity, cells, workers)).first()
        facts[f"workers_{k}"] = {"load_ratio": m.ratio, "arcs_across": cut.cut_workers}
    for n in (50_000, 200_000, 500_000):
        g = held(standins.random_graph(spark, n))
        timed(seconds, f"cells_random_{n // 1000}k", lambda: partition.cell_partition(g, CellParams.small_diameter(0.01)))
    total = round(sum(s or 0 for s in seconds.values()), 2)
    print(json.dumps({"metric": "headline_seconds", "value": total, "unit": "sec", "queries": seconds, "sf": sf, "facts": facts}))


def _count(df):
    df.write.format("noop").mode("overwrite").save()
    return df


def _run(run):
    _count(run.values)
    return run


if __name__ == "__main__":
    main()
