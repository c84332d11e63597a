"""Hand-made graphs and agreements between modes, partitioners and baselines."""

import random

import pytest
from pyspark.sql import functions as F

from cellgraph.model import Blocks, Graph
from cellgraph.operators import baselines, components, partition, paths, placement, rank
from cellgraph.operators.partition import CellParams
from cellgraph.runtime import supersteps
from cellgraph.runtime.hybrid import block_store, bounded_blocks, run_hybrid, shortest_inside
from cellgraph.runtime.supersteps import DealtArcs, Mutation, run_supersteps


def make(spark, arcs, vertices=None, directed=False, weights=None):
    rows = [(a, b, float(weights[i]) if weights else 1.0) for i, (a, b) in enumerate(arcs)]
    if not directed:
        rows += [(b, a, w) for a, b, w in rows]
    ids = sorted({x for a, b in arcs for x in (a, b)} | set(vertices or ()))
    e = spark.createDataFrame(rows or [(0, 0, 0.0)], "src bigint, dst bigint, weight double")
    return Graph(spark.createDataFrame([(i,) for i in ids], "id bigint"), e if rows else e.limit(0), directed, "weight")


def blocks_of(spark, groups):
    return Blocks(spark.createDataFrame([(v, min(g)) for g in groups for v in g], "id bigint, block bigint"))


def values(df, *cols):
    return {r[0]: (r[1] if len(cols) == 2 else tuple(r)[1:]) for r in df.select(*cols).collect()}


BRIDGE = [(0, 1), (1, 2), (0, 2), (2, 3), (3, 4), (4, 5), (3, 5)]


def test_components_in_all_modes(spark):
    g = make(spark, [*BRIDGE, (10, 11), (12, 13)], [20])
    b = blocks_of(spark, [{0, 1, 2}, {3, 4, 5}, {10, 11}, {12}, {13}, {20}])
    want = dict.fromkeys(range(6), 0) | {10: 10, 11: 10, 12: 12, 13: 12, 20: 20}
    vertex, block = components.components(g), components.components(g, "block", b)
    assert values(vertex.values, "id", "component") == want == values(block.values, "id", "component")
    assert values(baselines.run_gas(g, baselines.gas_components()).values, "id", "value") == want
    assert values(components.components(g, combiner=False, pruned=False, max_steps=6).values, "id", "component") == want
    assert block.messages["msgs_raw"] < vertex.messages["msgs_raw"] and placement.message_bound(vertex, 2 * 9)
    assert components.contract(g, b.assign).count() == 4


def test_overlaid_state_gives_the_same_runs(spark, sf):
    from cellgraph.sources.standins import conversation_chains

    g = conversation_chains(spark, sf)
    a, b = components.components(g), components.components(g, rewrite_rows=0)
    keep = ("step", "active", "msgs_raw", "msgs_combined")
    assert [[r[k] for k in keep] for r in a.trace] == [[r[k] for k in keep] for r in b.trace]
    assert values(a.values, "id", "component") == values(b.values, "id", "component")
    ring = make(spark, [(i, i + 1) for i in range(14)] + [(0, 10)], weights=[1 + i % 3 for i in range(14)] + [90])
    assert values(paths.shortest_paths(ring, 0).values, "id", "dist") == values(paths.shortest_paths(ring, 0, rewrite_rows=0).values, "id", "dist")


def test_steps_of_a_path(spark):
    run = components.components(make(spark, [(i, i + 1) for i in range(4)]))
    assert run.steps == 5 and run.trace[-1]["active"] == 0


def test_detour_reopens_a_block(spark):
    g = make(spark, [(0, 9), (0, 1), (1, 2), (2, 3), (3, 9)], weights=[100, 1, 1, 1, 1])
    b = blocks_of(spark, [{0, 9, 3}, {1, 2}])
    want = {0: 0.0, 1: 1.0, 2: 2.0, 3: 3.0, 9: 4.0}
    for run in (paths.shortest_paths(g, 0), paths.shortest_paths(g, 0, "hybrid", b)):
        assert values(run.values, "id", "dist") == want
        assert values(paths.normalise_prev(g, run.values), "id", "prev") == {0: None, 1: 0, 2: 1, 3: 2, 9: 3}
    run = paths.shortest_paths(g, 0)
    assert [r.id for r in paths.path_to(run.values, [9]).orderBy("position").collect()] == [0, 1, 2, 3, 9]
    with pytest.raises(ValueError):
        paths.shortest_paths(g, 77)


def test_reachability(spark):
    g = make(spark, [(0, 1), (1, 2), (3, 2), (4, 5)], directed=True)
    b = blocks_of(spark, [{0, 1}, {2, 3}, {4, 5}])
    for s, t, want in ((0, 2, True), (2, 0, False), (0, 3, False), (0, 5, False), (4, 4, True), (0, -1, False)):
        assert paths.reachable(g, s, t)[0] is want and paths.reachable(g, s, t, "hybrid", b)[0] is want
    assert values(paths.bfs(g, 0).values, "id", "hop") == {0: 0, 1: 1, 2: 2}


def test_random_graphs_agree(spark):
    rng = random.Random(3)
    arcs = sorted({(rng.randrange(60), rng.randrange(60)) for _ in range(90)})
    arcs = [(a, b) for a, b in arcs if a != b]
    g = make(spark, arcs, range(60), directed=True, weights=[rng.randrange(1, 9) for _ in arcs])
    b = partition.cell_partition(g, CellParams(p_samp=0.1, delta_max=3, b_max=15, p_max=0.5))
    assert partition.check_connected(g, b).isEmpty() and b.assign.count() == 60
    want = values(paths.shortest_paths(g, 0).values, "id", "dist")
    assert values(paths.shortest_paths(g, 0, "hybrid", b).values, "id", "dist") == want
    seeds = lambda a: a.where("id = 0").select(F.col("id").alias("dst"), F.col("block").alias("dst_block"), F.lit(0.0).alias("a"), F.lit(-1).alias("b"))
    other = baselines.run_partition_centric(g, shortest_inside(), seeds, 4, "weight").values
    assert {k: (None if v == float("inf") else v) for k, v in values(other, "id", "a").items()} == want
    cc = values(components.components(g).values, "id", "component")
    assert values(components.components(g, "block", b).values, "id", "component") == cc
    hits = set(values(paths.bfs(g, 0).values, "id", "hop"))
    for t in (5, 17, 44):
        assert paths.reachable(g, 0, t)[0] == (t in hits) == paths.reachable(g, 0, t, "hybrid", b)[0]


def test_nearest_source_wins(spark):
    g = make(spark, [(0, 1), (1, 2), (2, 9), (9, 3), (3, 4), (4, 5), (5, 6), (9, 10), (10, 11), (11, 12), (12, 13), (13, 14)])
    run = partition.voronoi(g, spark.createDataFrame([(1,), (5,), (14,)], "id bigint"))
    got = values(run.values, "id", "block", "hop")
    assert got[9] == (1, 2) and got[3] == (5, 2) and got[12] == (14, 2)
    half = partition.voronoi(g, spark.createDataFrame([(1,)], "id bigint"), max_steps=2)
    assert half.values.where("block IS NULL").count() == 9  # 13 vertices, of which 1, 0, 2 and 9 are within two hops


def test_cells_obey_their_bounds(spark, sf):
    from cellgraph.sources.standins import road_orders

    g = road_orders(spark, sf)
    b = partition.cell_partition(g, CellParams(p_samp=0.02, delta_max=8, b_max=60, p_max=0.3))
    n = g.vertices.count()
    assert b.assign.select("id").distinct().count() == n == b.assign.count()
    assert partition.check_connected(g, b).isEmpty()
    rounds = sum(r["assigned"] for r in b.rounds)
    assert rounds == n and all(r["msgs_raw"] <= g.edges.count() for r in b.rounds if r["round"])
    v, c = components.components(g, max_steps=30), components.components(g, "block", b)
    assert c.steps < v.steps and c.messages["msgs_raw"] < v.messages["msgs_raw"]


def test_slots_and_split(spark):
    points = spark.createDataFrame([(i, float(i % 9), float(i // 9)) for i in range(81)], "id bigint, x double, y double")
    xs, ys = partition.plane_slots(points, 3, 3, exact=True)
    sizes = partition.assign_slots(points, xs, ys).groupBy("super_block").count().collect()
    assert len(sizes) == 9 and {r["count"] for r in sizes} <= {6, 9, 12}
    g = Graph(points, make(spark, [(0, 1), (2, 3)]).edges)
    parts = partition.plane_partition(g, 1.0, 1, 1).assign
    assert values(parts, "id", "block")[1] == 0 and values(parts, "id", "block")[3] == 2 and parts.select("block").distinct().count() == 79


def test_longest_first_within_four_thirds(spark):
    sizes = spark.createDataFrame([(i, s) for i, s in enumerate([7, 7, 6, 6, 5, 5, 4, 4, 4])], "block bigint, size bigint")
    m = placement.makespan(placement.assign_workers(sizes, 4), 4).first()
    assert m.bound == 12 and m.makespan <= 4 / 3 * 12


def test_ranks(spark):
    chain = make(spark, [(0, 1), (1, 2), (3, 2)], directed=True)
    drop, keep = rank.pagerank(chain, "drop", 20), rank.pagerank(chain, "aggregate", 20)
    assert drop.trace[-1]["total"] < 1 and abs(keep.trace[-1]["total"] - 1) < 1e-12
    totals = [r["total"] for r in drop.trace]
    assert all(a >= b - 1e-12 for a, b in zip(totals, totals[1:]))
    full = rank.pagerank(chain, "materialize", 20)
    assert values(full.values, "id", "pr") == pytest.approx(values(keep.values, "id", "pr"))
    ring = make(spark, [(i, (i + 1) % 6) for i in range(6)] + [(0, 3), (2, 5)], directed=True)
    b = blocks_of(spark, [{0, 1, 2}, {3, 4, 5}])
    want = values(rank.pagerank(ring, "drop", tol=1e-6).values, "id", "pr")
    assert values(rank.pagerank(ring, "aggregate", tol=1e-6).values, "id", "pr") == pytest.approx(want, abs=1e-6)
    assert values(rank.block_pagerank(ring, b, tol=1e-6).values, "id", "pr") == pytest.approx(want, abs=1e-6)
    assert values(rank.delta_pagerank(ring, tol=1e-6).values, "id", "pr") == pytest.approx(want, abs=1e-5)
    assert values(rank.delta_pagerank(ring, "hybrid", b, tol=1e-6).values, "id", "pr") == pytest.approx(want, abs=1e-5)
    local = rank.local_rank(ring, b)
    assert all(abs(r.s - 1) < 1e-9 for r in local.groupBy("block").agg(F.sum("lpr").alias("s")).collect())


def test_kendall_counts_reversed_pairs(spark):
    rng = random.Random(1)
    for n in (1, 2, 50, 300):
        a, b = list(range(n)), list(range(n))
        rng.shuffle(a)
        rng.shuffle(b)
        frame = lambda p: spark.createDataFrame(list(enumerate(p)), "id bigint, position bigint")
        want = sum((a[i] - a[j]) * (b[i] - b[j]) < 0 for i in range(n) for j in range(i))
        assert rank.kendall_distance(frame(a), frame(b)).first().pairs == want


def test_competitors(spark):
    g = make(spark, BRIDGE)
    cut = lambda b: placement.cut_profile(placement.localize(g, b, b.sizes().withColumn("worker", F.col("block").cast("int")))).first().cut_blocks
    assert cut(baselines.multilevel_partition(g, 2)) == 2
    assert baselines.ldg_partition(g, 2).sizes().agg(F.max("size")).first()[0] <= 4
    coarse = baselines.coarsen_partition(g, 2, target=3)
    assert coarse.log and coarse.blocks.assign.count() == 6 and [k for k, _ in coarse.blocks.seconds] == ["coarsen", "partition", "uncoarsen", "recode"]
    assert sorted(r.new_id for r in coarse.ids.collect()) == list(range(6))
    with pytest.raises(ValueError):
        baselines.multilevel_partition(g, 2, max_arcs=3)
    grid = make(spark, [(10 * y + x, 10 * y + x + 1) for y in range(10) for x in range(9)] + [(10 * y + x, 10 * y + 10 + x) for y in range(9) for x in range(10)])
    parts = baselines.multilevel_partition(grid, 4)
    assert parts.sizes().agg(F.max("size")).first()[0] <= 30 and cut_arcs(grid, parts) <= 2 * 40 < cut_arcs(grid, Blocks(grid.vertices.selectExpr("id", "id % 4 AS block")))


def cut_arcs(g, b):
    return components.route(g, b.assign).where("src_block <> dst_block").count()


def test_unconnected_blocks_are_refused(spark):
    g, b = make(spark, [(0, 1), (2, 3)]), blocks_of(spark, [{0, 1, 2, 3}])
    for run in (lambda: components.components(g, "block", b), lambda: paths.shortest_paths(g, 0, "hybrid", b), lambda: paths.reachable(g, 0, 3, "hybrid", b), lambda: rank.delta_pagerank(g, "hybrid", b)):
        with pytest.raises(ValueError, match="not connected"):
            run()
    cut = partition.partition_with(g, lambda h: b)
    assert values(cut.assign, "id", "block") == {0: 0, 1: 0, 2: 2, 3: 2} and cut.connected
    with pytest.raises(ValueError):
        partition.partition_with(g, lambda h: Blocks(b.assign.where("id < 3")))


def test_splitting_in_memory_and_by_supersteps_agree(spark):
    rng = random.Random(5)
    arcs = [(a, b) for a, b in ((rng.randrange(80), rng.randrange(80)) for _ in range(70)) if a != b]
    g = make(spark, arcs, range(80))
    assign = g.vertices.selectExpr("id", "id % 3 AS block")
    want = values(partition.split_disconnected(g, assign).assign, "id", "block")
    assert values(partition.split_disconnected(g, assign, most=5).assign, "id", "block") == want
    assert values(partition.split_disconnected(g, assign, most=0).assign, "id", "block") == want


def test_auto_mode(spark):
    g = make(spark, [(i, i + 1) for i in range(12)])
    b = partition.cell_partition(g, CellParams(p_samp=0.2, delta_max=4, p_max=0.5))
    assert set(values(components.components(g, "auto", b).values, "id", "component").values()) == {0}
    assert values(paths.shortest_paths(g, 0, "auto", b).values, "id", "dist")[12] == 12


def test_checkpoint_and_limits(spark, tmp_path):
    g = make(spark, [(i, i + 1) for i in range(6)])
    first = run_supersteps(g, components.min_label(), max_steps=2, checkpoint_to=str(tmp_path / "c"), checkpoint_every=2)
    assert not first.finished
    run = run_supersteps(g, components.min_label(), resume_from=str(tmp_path / "c"))
    assert set(values(run.values, "id", "label").values()) == {0} and run.trace[0]["step"] == 3 and run.finished
    part = rank.pagerank(g, tol=1e-2, max_steps=3, checkpoint_to=str(tmp_path / "r"), checkpoint_every=3)
    rest = rank.pagerank(g, tol=1e-2, resume_from=str(tmp_path / "r"))
    whole = rank.pagerank(g, tol=1e-2)
    assert not part.finished and rest.steps == whole.steps
    assert values(rest.values, "id", "pr") == pytest.approx(values(whole.values, "id", "pr"))


def test_hybrid_resumes_and_reports_its_limit(spark, tmp_path):
    g = make(spark, [(i, i + 1) for i in range(20)], weights=[1 + i % 4 for i in range(20)])
    b = blocks_of(spark, [set(range(i, min(i + 2, 21))) for i in range(0, 21, 2)])
    want = paths.shortest_paths(g, 0, "hybrid", b)
    part = paths.shortest_paths(g, 0, "hybrid", b, max_steps=6, checkpoint_to=str(tmp_path / "h"), checkpoint_every=6)
    rest = paths.shortest_paths(g, 0, "hybrid", b, resume_from=str(tmp_path / "h"))
    assert want.finished and not part.finished and rest.finished and rest.steps == want.steps and rest.trace[0]["step"] == 7
    assert values(rest.values, "id", "dist") == values(want.values, "id", "dist") == values(paths.shortest_paths(g, 0).values, "id", "dist")


def test_cells_resume_behind_the_rounds_that_are_kept(spark, sf, tmp_path):
    from cellgraph.sources.standins import road_orders

    g, params, path = road_orders(spark, sf), CellParams(p_samp=0.02, delta_max=4, b_max=60, p_max=0.3), str(tmp_path / "cells")
    want = partition.cell_partition(g, params, checkpoint_to=path)
    import shutil

    last = max(r["round"] for r in want.rounds)
    assert last > 1
    shutil.rmtree(f"{path}/report={last:04d}")  # as if the job had died in its last round
    got = partition.cell_partition(g, params, checkpoint_to=path)
    assert got.rounds == want.rounds and values(got.assign, "id", "block") == values(want.assign, "id", "block")


def test_mutation_between_steps(spark):
    g = make(spark, [(i, i + 1) for i in range(7)] + [(20, 21)])
    rows = lambda pairs: spark.createDataFrame([(a, b, 1.0) for a, b in pairs] + [(b, a, 1.0) for a, b in pairs], "src bigint, dst bigint, weight double")
    ids = lambda *v: spark.createDataFrame([(x,) for x in v], "id bigint")
    grow = lambda now: Mutation(add_vertices=ids(30), add_arcs=rows([(1, 20), (7, 30)])) if now["step"] == 3 else None
    run = run_supersteps(g, components.min_label(), mutate=grow)
    assert values(run.values, "id", "label") == dict.fromkeys([*range(8), 20, 21, 30], 0)
    assert [r["n"] for r in run.trace][2:4] == [11, 11] and run.trace[0]["n"] == 10
    shrink = lambda now: Mutation(delete_vertices=ids(3), delete_arcs=rows([(20, 21)])) if now["step"] == 1 else None
    got = values(run_supersteps(g, components.min_label(), mutate=shrink).values, "id", "label")
    assert 3 not in got and got[21] == 20 and got[2] == 0 and got[4] == 3 and got[7] == 3  # label 3 was known before 3 went


def test_steps_know_the_run(spark):
    """Step number, vertices, active vertices and aggregates of the step before are columns."""
    start = lambda v: v.select("id", F.lit(0).cast("bigint").alias("seen"), F.lit(True).alias("active"))
    program = supersteps.VertexProgram(
        start, lambda s: s.select("dst", F.lit(1).alias("m")), {"got": F.sum("m")},
        {"seen": F.col("_step") * 1000 + F.col("_n") * 100 + F.col("_active") * 10 + F.col("_agg_most")}, F.col("_step") < 3, {"most": F.max(F.col("seen") % 10)}, all_receive=True,
    )
    run = run_supersteps(make(spark, [(0, 1), (1, 2)]), program)
    assert run.steps == 3 and set(values(run.values, "id", "seen").values()) == {3 * 1000 + 300 + 30}


def test_hubs_are_dealt_in_slices(spark, monkeypatch):
    g = make(spark, [(0, i) for i in range(1, 200)] + [(5, 300), (300, 301)])
    arcs = DealtArcs(g.edges, hub_arcs=20)
    at = {r[0]: r[1] for r in arcs.table.groupBy("src").agg(F.count_distinct("_slice")).collect()}
    assert at[0] > 5 and at[5] == 1 and arcs.count == g.edges.count()
    arcs.free()
    want = values(components.components(g).values, "id", "component")
    monkeypatch.setattr(supersteps, "HUB_ARCS", 20)
    run = components.components(g)
    assert values(run.values, "id", "component") == want
    assert run.messages == components.components(g).messages


def test_large_blocks_are_cut(spark):
    g = make(spark, [(i, i + 1) for i in range(16)])
    one = Blocks(g.vertices.selectExpr("id", "0L AS block"))
    with pytest.raises(ValueError, match="arcs"):
        block_store(g, one.assign, "weight", most=4)
    cut = bounded_blocks(g, one, most=4)
    assert cut.assign.count() == 17 and cut.sizes().count() > 3
    seeds = cut.assign.where("id = 0").select(F.col("id").alias("dst"), F.col("block").alias("dst_block"), F.lit(0.0).alias("a"), F.lit(-1).alias("b"))
    run = run_hybrid(block_store(g, cut.assign, "weight"), shortest_inside(), seeds)
    assert values(run.values, "id", "a") == {i: float(i) for i in range(17)}


def test_gather_apply_scatter_programs(spark):
    g = make(spark, [(0, 1), (1, 2), (0, 2), (2, 3), (5, 6)], weights=[1, 1, 5, 2, 1], directed=True)
    got = baselines.run_gas(g, baselines.gas_distances(0, F.col("weight")))
    assert values(got.values, "id", "value") == values(paths.shortest_paths(g, 0).values, "id", "dist") and got.finished
    shares = rank.with_shares(g)
    got = baselines.run_gas(shares, baselines.gas_rank(6, 1e-4))
    assert values(got.values, "id", "value") == pytest.approx(values(rank.pagerank(g, "drop", tol=1e-4).values, "id", "pr"), abs=1e-4)


def test_loops_parallel_arcs_and_empty_graphs(spark):
    g = make(spark, [(0, 0), (0, 1), (0, 1), (1, 2)], directed=True).clean()
    assert sorted((r.src, r.dst) for r in g.edges.collect()) == [(0, 1), (1, 2)]
    none = make(spark, [], [])
    assert components.components(none).values.count() == 0 and rank.pagerank(none).values.count() == 0
    lonely = make(spark, [], [3, 4])
    assert values(components.components(lonely).values, "id", "component") == {3: 3, 4: 4}
    assert partition.cell_partition(lonely).assign.count() == 2


STEPS = ("step", "active", "msgs_raw", "msgs_combined", "n")


def test_a_race_in_one_task_is_the_run_by_jobs(spark):
    # Two ways of one length to 3 and 9, a loop, a parallel arc, an arc to no vertex and one from none, a part that is not reached.
    arcs = [(0, 1), (0, 2), (2, 3), (1, 3), (3, 3), (3, 4), (4, 9), (3, 9), (3, 9), (9, 99), (98, 9), (20, 21), (9, 0)]
    ends = sorted({x for a in arcs for x in a} - {98, 99}) + [30]
    g = Graph(spark.createDataFrame([(i,) for i in ends], "id long"), spark.createDataFrame([(a, b, 1 + (a + b) % 3) for a, b in arcs], "src long, dst long, weight long"), True, "weight")
    for by in (lambda **kw: paths.shortest_paths(g, 0, **kw), lambda **kw: paths.bfs(g, 0, **kw), lambda **kw: paths.shortest_paths(g, 0, max_steps=2, **kw), lambda **kw: paths.shortest_paths(g, 30, **kw)):
        a, b = by(), by(task_arcs=0)
        assert sorted(map(str, a.values.collect())) == sorted(map(str, b.values.collect())) and a.values.dtypes == b.values.dtypes
        assert [[r[k] for k in STEPS] for r in a.trace] == [[r[k] for k in STEPS] for r in b.trace]
        assert (a.steps, a.finished) == (b.steps, b.finished)


def test_costs_that_are_no_numbers_run_by_jobs(spark):
    arcs = spark.createDataFrame([(0, 1, 1.0), (1, 2, None), (0, 2, 5.0), (2, 3, float("inf")), (0, 4, float("nan"))], "src long, dst long, weight double")
    g = Graph(spark.range(6), arcs, True, "weight")
    assert sorted(map(str, paths.shortest_paths(g, 0).values.collect())) == sorted(map(str, paths.shortest_paths(g, 0, task_arcs=0).values.collect()))


def test_long_search_costs_no_job_a_step(spark):
    n = 3000
    g = Graph(spark.range(n), spark.range(n - 1).selectExpr("id AS src", "id + 1 AS dst"), True)
    run = paths.bfs(g, 0)
    assert run.steps == n and run.finished and run.messages == {"msgs_raw": n - 1, "msgs_combined": n - 1}
    assert run.values.where("hop <> id").isEmpty() and run.values.count() == n
    assert run.seconds["compute"] < 60  # 3,000 jobs take far longer


def test_labels_in_one_task_are_the_run_by_jobs(spark):
    g = make(spark, [(0, 7), (7, 3), (3, 12), (12, 5), (5, 1), (20, 21), (21, 22), (22, 20), (40, 40)], [50, 2**63 - 5])
    for kw in ({}, {"max_steps": 2}):
        a, b = components.components(g, **kw), components.components(g, task_arcs=0, **kw)
        assert values(a.values, "id", "component") == values(b.values, "id", "component") and a.values.dtypes == b.values.dtypes
        assert [[r[k] for k in STEPS] for r in a.trace] == [[r[k] for k in STEPS] for r in b.trace]
        assert (a.steps, a.finished) == (b.steps, b.finished)


def test_long_components_cost_no_job_a_step(spark):
    n = 2000
    g = Graph(spark.range(n), spark.range(n - 1).selectExpr("id AS src", "id + 1 AS dst"), True)
    run = components.components(g)
    # The least label walks from one end to the other, and the last step is silent.
    assert run.steps == n and run.finished and run.values.where("component <> 0").isEmpty()
    assert run.seconds["compute"] < 60


def test_hybrid_in_one_task_is_the_run_by_jobs(spark):
    from cellgraph.runtime import hybrid

    r = random.Random(3)
    g = make(spark, [(i, i + 1) for i in range(10)] + [(r.randrange(11), r.randrange(11)) for _ in range(4)], [50], weights=[1 + i % 4 for i in range(14)])
    assign = g.vertices.selectExpr("id", "id div 4 AS block")
    seed = lambda at, b: assign.where(f"id = {at}").select(F.col("id").alias("dst"), F.col("block").alias("dst_block"), F.lit(0.0).alias("a"), F.lit(b).alias("b"))
    shares = spark.createDataFrame([(v, v // 4, 0.2, 0) for v in range(11)], "dst long, dst_block long, a double, b long")
    plain, two_way = block_store(g, assign, "weight"), block_store(g, assign, two_way=True)
    labels = assign.select(F.col("id").alias("dst"), F.col("block").alias("dst_block"), F.col("id").cast("double").alias("a"), F.lit(0).alias("b"))
    runs = [(plain, hybrid.shortest_inside(), seed(0, -1), {}), (plain, hybrid.shortest_inside(), seed(0, -1), {"max_steps": 3}), (plain, hybrid.shortest_inside(), seed(99, -1), {}), (plain, baselines.least_label_inside(), labels, {})]
    runs += [(two_way, hybrid.two_way_inside(), seed(0, 2).unionAll(seed(10, 1)), {}), (plain, hybrid.drain_inside(0.1, 1e-2), shares, {})]
    for store, program, seeds, kw in runs:
        a, b = run_hybrid(store, program, seeds, task_rows=1000, **kw), run_hybrid(store, program, seeds, task_rows=0, **kw)
        assert (a.steps, a.finished) == (b.steps, b.finished) and a.values.dtypes == b.values.dtypes
        keep = [k for k in (b.trace or [{}])[0] if k not in ("seconds", "total")]
        assert [[t[k] for k in keep] for t in a.trace] == [[t[k] for k in keep] for t in b.trace] and [t["total"] for t in a.trace] == pytest.approx([t["total"] for t in b.trace])
        left, right = values(a.values, "id", "a"), values(b.values, "id", "a")
        assert left.keys() == right.keys() and [left[k] for k in left] == pytest.approx([right[k] for k in left])
        if program.best == "min":
            assert values(a.values, "id", "block", "a", "b") == values(b.values, "id", "block", "a", "b")


def test_long_search_in_whole_partitions_costs_no_job_a_step(spark):
    n = 400
    g = Graph(spark.range(n), spark.range(n - 1).selectExpr("id AS src", "id + 1 AS dst"), True)
    seeds = lambda assign: assign.where("id = 0").select(F.col("id").alias("dst"), F.col("block").alias("dst_block"), F.lit(0.0).alias("a"), F.lit(-1).alias("b"))
    run = baselines.run_partition_centric(g, shortest_inside(), seeds, 2)
    assert run.steps > 100 and run.finished and run.values.where("a <> id").isEmpty() and run.values.count() == n
    assert run.seconds["compute"] < 60
