"""Queries and operators that must run to their own end, not to a cap."""

import time

import pytest

from cellgraph.model import Blocks, Graph
from cellgraph.operators import placement, rank
from cellgraph.queries import QUERIES, graphs


def line(spark, n):
    """Vertices 0 ... n - 1 in a row, both directions, weight 1."""
    arcs = [(i, i + 1, 1) for i in range(n - 1)]
    return Graph(spark.range(n), spark.createDataFrame(arcs + [(b, a, w) for a, b, w in arcs], "src long, dst long, weight long"), True, "weight")


def tens(g):
    return Blocks(g.vertices.selectExpr("id", "id div 10 AS block"))


def test_steps_by_mode_run_to_the_end(spark, sf, monkeypatch):
    n = 40
    g = line(spark, n)
    monkeypatch.setattr(graphs, "graph", lambda *a: g)
    monkeypatch.setattr(graphs, "road_source", lambda *a: 0)
    monkeypatch.setattr(graphs, "cells", lambda *a: tens(g))
    monkeypatch.setattr(graphs, "planes", lambda *a: tens(g))
    got = {r["mode"]: (r.steps, r.messages) for r in QUERIES["sssp_steps_by_mode"](spark, sf).collect()}
    # Vertex i sends its distance in step i + 1 to its neighbours; the last vertex's mail is the last.
    assert got["vertex"] == (n, 2 * (n - 1))
    assert got["cells"][0] < n and got["plane"][0] < n


@pytest.mark.parametrize(("name", "wanted"), [("cc_entity_plain_profile", "entity_graph"), ("cc_chains_plain_profile", "conversation_chains")])
def test_plain_profile_labels_long_paths(spark, sf, monkeypatch, name, wanted):
    g, asked = line(spark, 16), []
    monkeypatch.setattr(graphs, "graph", lambda spark, sf, which: asked.append(which) or g)
    rows = QUERIES[name](spark, sf).collect()
    assert asked == [wanted]
    assert len(rows) == 16 and {r.component for r in rows} == {0}


def ranked(n, arcs, tol):
    """Rank of a small graph by plain iteration; sinks give to all."""
    out = {i: [b for a, b in arcs if a == i] for i in range(n)}
    pr = [1 / n] * n
    while True:
        new = [(1 - rank.DAMPING) / n + rank.DAMPING * sum(pr[i] / n for i in range(n) if not out[i])] * n
        for i in range(n):
            for j in out[i]:
                new[j] += rank.DAMPING * pr[i] / len(out[i])
        pr, old = new, pr
        if max(abs(a - b) for a, b in zip(pr, old)) < tol / n:
            return pr


def test_local_and_block_ranks_stop_by_change(spark):
    # Cycle of 24 with one chord: mass goes round for more than ten steps.
    n, tol = 24, 1e-3
    arcs = [(i, (i + 1) % n) for i in range(n)] + [(0, 12)]
    edges = spark.createDataFrame(arcs, "src long, dst long")
    g = Graph(spark.range(n), edges, True)
    want = ranked(n, arcs, tol)
    got = {r.id: r.lpr for r in rank.local_rank(g, Blocks(g.vertices.selectExpr("id", "0L AS block")), tol=tol).collect()}
    assert [got[i] for i in range(n)] == pytest.approx(want, abs=1e-9)
    # Blocks of one vertex: the block graph is the graph.
    single = rank.local_rank(g, Blocks(g.vertices.selectExpr("id", "id AS block")), tol=tol)
    got = {r.block: r.br for r in rank.block_rank(g, single, tol=tol).collect()}
    assert [got[i] for i in range(n)] == pytest.approx(want, abs=1e-9)


def test_placement_does_not_depend_on_the_driver_bound(spark, monkeypatch):
    sizes = [500, 90, 40, 12, 12, 7, 7, 7, 5, 5] + [3] * 60 + [2] * 101 + [1] * 200
    blocks = spark.createDataFrame([(i * 37 % 1009, s) for i, s in enumerate(sizes)], "block long, size long")
    rows = lambda: sorted(placement.assign_workers(blocks, 5).collect())
    want = rows()
    loads = lambda placed: [sum(r["size"] for r in placed if r.worker == w) for w in range(5)]
    assert max(loads(want)) == 500
    for bound in (1, 3, 40):
        monkeypatch.setattr(placement, "DRIVER_BLOCKS", bound)
        got = rows()
        assert len(got) == len(sizes) and max(loads(got)) == 500
        assert got == want


def test_search_goes_through_a_long_host(spark, tmp_path):
    # Pages of one host, each linked to the next one and to the first: as many steps as pages.
    n = 1500
    pages = spark.range(n).selectExpr("id + 10 AS page_id", "concat('http://a.example/', id) AS url", "'<p></p>' AS html")
    pages.write.parquet(f"{tmp_path}/pages.parquet")
    began = time.time()
    rows = QUERIES["bfs_web"](spark, str(tmp_path)).collect()
    assert sorted((r.id, r.hop) for r in rows) == [(i + 10, i) for i in range(n)]
    assert time.time() - began < 120
