"""Registered queries against their SQL on the smallest tables, and the entry file without the optional subpackage."""

import os
import shutil
import subprocess
import sys

import duckdb
import pytest

from cellgraph.queries import ORACLE_SQL, QUERIES

SMALL = "/root/testdata/sf0.001"
PICK = ["stats_entity", "cc_chains", "contract_counts", "rank_standard", "local_rank_hosts", "assign_longest_first", "worker_balance_hosts", "plane_vectors", "join_asof_last_event", "join_interval_events", "agg_cube_region_kind", "win_running_prefix", "set_except_all", "fn_vector_distance", "stream_session_users", "udtf_links", "kendall_web", "id_recode", "neighbour_triplets", "datasource_adjacency", "stream_interval_join", "sql_recursive_bfs", "combiner_sum", "aggregator_and", "mutation_add_vertices", "mutation_between_steps", "globals_in_steps", "block_init_adjacency", "active_counts", "cells_web", "cells_rounds_report", "ldg_stream", "partitioner_scorecard", "local_rank_cells", "rank_run_over_workers", "kendall_converged_web_anchor", "stream_mutation_log", "join_full_rank_diff", "sort_multi_key", "terminate_early"]


@pytest.fixture(scope="module")
def tables():
    c = duckdb.connect()
    for f in os.listdir(SMALL):
        c.sql(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{SMALL}/{f}'")
    return c


@pytest.mark.parametrize("name", PICK)
def test_same_rows_as_sql(spark, tables, name):
    df = QUERIES[name](spark, SMALL)
    cols = sorted(df.columns)
    got = sorted(str(tuple(r[c] for c in cols)) for r in df.collect())
    rel = tables.sql(ORACLE_SQL[name])
    at = [rel.columns.index(c) for c in cols]
    assert got == sorted(str(tuple(r[i] for i in at)) for r in rel.fetchall())


@pytest.mark.parametrize("pipeline", [["corpus_pipeline.py"], []])
def test_entry_works_without_the_subpackage(tmp_path, pipeline):
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    for name in ("cellgraph", "__spark_entry__.py", *pipeline):
        source = os.path.join(root, name)
        (shutil.copytree if os.path.isdir(source) else shutil.copy)(source, tmp_path / name, **({"ignore": shutil.ignore_patterns("llm", "__pycache__")} if os.path.isdir(source) else {}))
    code = "import __spark_entry__ as e; q = e.queries(); assert q and not any(n.startswith('op') and n[2].isdigit() for n in q) and 'pipeline' not in q; assert set(e.oracle_sql()) <= set(q)"
    subprocess.run([sys.executable, "-B", "-c", code], cwd=tmp_path, check=True, timeout=120)
