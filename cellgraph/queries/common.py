"""SQL of the stand-in graphs, and what several queries share."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from cellgraph.model import Blocks, Graph
from cellgraph.operators.partition import CellParams, cell_partition, plane_partition
from cellgraph.runtime.staging import small_enough
from cellgraph.sources import standins

#: Exact quantiles are taken of at most so many points.
EXACT_ROWS = 5_000_000

ROAD = """
 n AS (SELECT {key}::BIGINT AS id FROM {table}),
 w AS (SELECT ceil(sqrt(count(*)))::BIGINT AS w FROM n),
 v AS (SELECT id, (id % w)::DOUBLE AS x, (id // w)::DOUBLE AS y FROM n, w),
 l AS (SELECT id AS a, id + 1 AS b FROM n, w WHERE id % w <> w - 1 AND (7 * id + id // w) % 5 <> 0
       UNION ALL SELECT id, id + w FROM n, w WHERE (11 * id + id // w) % 3 <> 0),
 k AS (SELECT a, b, 1 + (31 * a + 17 * b) % 9 AS weight FROM l WHERE b IN (SELECT id FROM n)),
 a AS (SELECT a AS src, b AS dst, weight FROM k UNION ALL SELECT b, a, weight FROM k)"""

ANCHORS = """
 pw AS (SELECT page_id AS id, regexp_extract(url, '^https?://([^/?#]+)', 1) AS host, regexp_extract_all(html, '<li><a href="/[^"]*">([^<]*)</a></li>', 1) AS w FROM pages),
 tg AS (SELECT w[1] AS word, min(id) AS dst FROM pw WHERE len(w) > 0 GROUP BY 1),
 an AS (SELECT DISTINCT p.id AS src, t.dst FROM (SELECT id, unnest(w) AS word FROM pw) p JOIN tg t USING (word) WHERE p.id <> t.dst)"""

GRAPH_SQL = {
    "entity_graph": """
 l AS (
  SELECT n_regionkey::BIGINT * 8 AS a, n_nationkey::BIGINT * 8 + 1 AS b FROM nation
  UNION SELECT c_nationkey::BIGINT * 8 + 1, c_custkey * 8 + 2 FROM customer
  UNION SELECT s_nationkey::BIGINT * 8 + 1, s_suppkey * 8 + 3 FROM supplier
  UNION SELECT o_custkey * 8 + 2, o_orderkey * 8 + 5 FROM orders
  UNION SELECT l_orderkey * 8 + 5, l_partkey * 8 + 4 FROM lineitem
  UNION SELECT l_orderkey * 8 + 5, l_suppkey * 8 + 3 FROM lineitem
  UNION SELECT o_orderkey * 8 + 5, substr(o_orderpriority, 1, 1)::BIGINT * 8 + 6 FROM orders
  UNION SELECT (conv_id * 64 + turn) * 8 + 7, (conv_id * 64 + nxt) * 8 + 7 FROM (SELECT conv_id, turn, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS nxt FROM conversations) WHERE nxt IS NOT NULL),
 a AS (SELECT a AS src, b AS dst FROM l WHERE a <> b UNION SELECT b, a FROM l WHERE a <> b),
 v AS (SELECT r_regionkey::BIGINT * 8 AS id FROM region UNION ALL SELECT n_nationkey::BIGINT * 8 + 1 FROM nation UNION ALL SELECT c_custkey * 8 + 2 FROM customer
  UNION ALL SELECT s_suppkey * 8 + 3 FROM supplier UNION ALL SELECT p_partkey * 8 + 4 FROM part UNION ALL SELECT o_orderkey * 8 + 5 FROM orders
  UNION ALL SELECT DISTINCT substr(o_orderpriority, 1, 1)::BIGINT * 8 + 6 FROM orders UNION ALL SELECT DISTINCT (conv_id * 64 + turn) * 8 + 7 FROM conversations)""",
    "copurchase_graph": """
 i AS (SELECT DISTINCT l_orderkey AS o, l_partkey AS p FROM lineitem),
 a AS (SELECT DISTINCT x.p AS src, y.p AS dst FROM i x JOIN i y ON x.o = y.o AND x.p <> y.p),
 v AS (SELECT p_partkey AS id FROM part)""",
    "handoff_graph": """
 a AS (SELECT x.user_id AS src, y.user_id AS dst, count(*)::BIGINT AS weight FROM events x JOIN events y ON y.event_id = x.event_id + 1 AND x.user_id <> y.user_id GROUP BY 1, 2),
 v AS (SELECT DISTINCT user_id AS id FROM events)""",
    "road_orders": ROAD.format(key="o_orderkey", table="orders"),
    "road_parts": ROAD.format(key="p_partkey", table="part"),
    "web_anchor": ANCHORS + ", a AS (SELECT src, dst FROM an), v AS (SELECT page_id AS id FROM pages)",
    "web_host": ANCHORS
    + """, hf AS (SELECT host, min(id) AS first FROM pw GROUP BY host),
 a AS (SELECT src, dst FROM an UNION SELECT id, nxt FROM (SELECT id, lead(id) OVER (PARTITION BY host ORDER BY id) AS nxt FROM pw) WHERE nxt IS NOT NULL UNION SELECT id, first FROM pw JOIN hf USING (host) WHERE id <> first),
 hb AS (SELECT pw.id, hf.first AS block FROM pw JOIN hf USING (host)),
 v AS (SELECT page_id AS id FROM pages)""",
    "web_url": ANCHORS
    + """, nm AS (SELECT DISTINCT id AS src, host || '/' || word AS name FROM (SELECT id, host, unnest(w) AS word FROM pw)),
 nn AS (SELECT name, row_number() OVER (ORDER BY name) + 1000000000 AS dst FROM (SELECT DISTINCT name FROM nm)),
 a AS (SELECT src, dst FROM nm JOIN nn USING (name)), v AS (SELECT page_id AS id FROM pages UNION ALL SELECT dst FROM nn)""",
    "conversation_chains": """
 l AS (SELECT conv_id * 64 + turn AS a, lead(conv_id * 64 + turn) OVER (PARTITION BY conv_id ORDER BY turn) AS b FROM conversations),
 a AS (SELECT DISTINCT a AS src, b AS dst FROM l WHERE b IS NOT NULL AND a <> b UNION SELECT b, a FROM l WHERE b IS NOT NULL AND a <> b),
 v AS (SELECT DISTINCT conv_id * 64 + turn AS id FROM conversations)""",
    "dup_docs": """
 l AS (SELECT doc_id AS a, min(doc_id) OVER (PARTITION BY text) AS b FROM documents),
 a AS (SELECT a AS src, b AS dst FROM l WHERE a <> b UNION SELECT b, a FROM l WHERE a <> b),
 v AS (SELECT doc_id AS id FROM documents)""",
}


def sql(graph: str, rest: str) -> str:
    """A query over ``v`` and ``a`` of a stand-in; ``rest`` may go on with further common tables."""
    return f"WITH RECURSIVE {GRAPH_SQL[graph]} {rest}"


def graph(spark: SparkSession, sf_dir: str, name: str) -> Graph:
    return getattr(standins, name)(spark, sf_dir)


_CELLS: dict[tuple, Blocks] = {}


def _state_of(g: Graph) -> tuple:
    """Name, length and time of the files that a graph is read from: tables that have changed are other tables."""
    spark = g.vertices.sparkSession
    path, conf, out = spark.sparkContext._jvm.org.apache.hadoop.fs.Path, spark.sparkContext._jsc.hadoopConfiguration(), []
    for name in sorted({*g.vertices.inputFiles(), *g.edges.inputFiles()}):
        s = path(name).getFileSystem(conf).getFileStatus(path(name))
        out.append((name, s.getLen(), s.getModificationTime()))
    return tuple(out)


def cells(spark: SparkSession, sf_dir: str, name: str, fresh: bool = False) -> Blocks:
    """The cell partition of a stand-in; jobs behind the partitioner read what it has written, as long as the tables are the same.  ``fresh`` runs it anyway."""
    g = graph(spark, sf_dir, name)
    key = (spark.sparkContext.applicationId, _state_of(g), name, "cells")
    if fresh or key not in _CELLS:
        n = g.vertices.count()
        p = 0.05 if n <= 1000 else 0.01
        _CELLS[key] = cell_partition(g, CellParams.spatial(p) if name.startswith("road") else CellParams.small_diameter(p))
    return _CELLS[key]


def planes(spark: SparkSession, sf_dir: str, name: str, nx: int = 4, ny: int = 4) -> Blocks:
    g = graph(spark, sf_dir, name)
    key = (spark.sparkContext.applicationId, _state_of(g), name, nx, ny)
    if key not in _CELLS:
        # The SQL check cuts at exact quantiles; sketches are for tables that do not fit one buffer.
        _CELLS[key] = plane_partition(g, 1.0, nx, ny, exact=small_enough(g.vertices, EXACT_ROWS))
    return _CELLS[key]


def road_source(spark: SparkSession, sf_dir: str, name: str) -> int:
    return standins.lattice_width(graph(spark, sf_dir, name).vertices.count()) + 2


ROAD_SOURCE = "(SELECT w + 2 FROM w)"


def least(g: Graph) -> int:
    return g.vertices.agg(F.min("id")).first()[0]


COMPONENTS = """, cc(id, label) USING KEY (id) AS (
 SELECT id, id FROM v UNION
 SELECT e.dst, min(n.label) FROM cc n JOIN {arcs} e ON e.src = n.id JOIN recurring.cc r ON r.id = e.dst WHERE n.label < r.label GROUP BY e.dst)"""
HOPS = """, bf(id, hop) USING KEY (id) AS (
 SELECT {source} AS id, 0::BIGINT AS hop UNION
 SELECT e.dst, min(n.hop) + 1 FROM bf n JOIN a e ON e.src = n.id LEFT JOIN recurring.bf r ON r.id = e.dst WHERE r.id IS NULL GROUP BY e.dst)"""
DISTANCES = """, sp(id, dist) USING KEY (id) AS (
 SELECT {source} AS id, 0::BIGINT AS dist UNION
 SELECT e.dst, min(n.dist + e.weight) FROM sp n JOIN a e ON e.src = n.id LEFT JOIN recurring.sp r ON r.id = e.dst WHERE n.dist + e.weight < coalesce(r.dist, 9223372036854775807) GROUP BY e.dst)"""


def cc_steps_sql(vertices: str = "v", arcs: str = "a", table: str = "st") -> str:
    """Table (step, id, label, changed, raw): the labels of every step of min-label, who changed, and the messages that came."""
    return f""", {table}(step, id, label, changed, raw) AS (
 SELECT 0, id, id, true, 0::BIGINT FROM {vertices} UNION ALL
 SELECT s.step + 1, s.id, least(s.label, coalesce(m.heard, s.label)), coalesce(m.heard < s.label, false), coalesce(m.raw, 0)
 FROM {table} s LEFT JOIN (SELECT e.dst, min(p.label) AS heard, count(*) AS raw FROM {table} p JOIN {arcs} e ON e.src = p.id WHERE p.changed GROUP BY e.dst) m ON m.dst = s.id
 WHERE EXISTS (SELECT 1 FROM {table} WHERE changed))"""


CC_STEPS = cc_steps_sql()
STEP_TABLE = "SELECT step, count(*) FILTER (changed) AS active, sum(raw)::BIGINT AS msgs_raw, count(*) FILTER (raw > 0) AS msgs_combined FROM {table} WHERE step > 0 GROUP BY step"


def cells_sql(p: float, delta_max: int, b_max: int | None = None, f: float = 2.0, gamma: float = 0.9, p_max: float = 0.1, seed: int = 7, small: float | None = None, directed: bool = False) -> str:
    """Common tables of the cell partitioner over ``v`` and ``a`` with the portable sampler: f<i> (id, block, hop) the search of
    round i, g<i> its cells, u<i> the vertices left behind it, w<i> whether it took place, cl (id, block) all
    blocks, lo the leftovers.  ``small`` replaces ``p`` (and the largest cell) in graphs of up to 1,000 vertices.
    """
    pick = lambda x, y: str(x) if small is None else f"(CASE WHEN (SELECT n FROM n0) <= 1000 THEN {y} ELSE {x} END)"
    arcs = "ua" if directed else "a"
    both = ", ua AS MATERIALIZED (SELECT src, dst FROM a UNION SELECT dst, src FROM a)" if directed else ""
    out, i, share, other = both + ", u0 AS MATERIALIZED (SELECT id FROM v), n0 AS MATERIALIZED (SELECT count(*) AS n FROM u0)", 1, p, small or p
    while share <= p_max:
        within = pick("true", str(other <= p_max).lower())
        begins = "n > 0" if i == 1 else f"n > 0 AND n <= {gamma} * (SELECT n FROM n{i - 2}) AND {within} AND (SELECT yes FROM w{i - 1})"
        limit = "" if b_max is None else f" WHERE block IN (SELECT block FROM f{i} GROUP BY block HAVING count(*) <= {pick(b_max, int(100 / (small or p)))})"
        out += f""", w{i} AS MATERIALIZED (SELECT {begins} AS yes FROM n{i - 1}),
 f{i}(id, block, hop) USING KEY (id) AS (
  SELECT id, id, 0 FROM u{i - 1} WHERE (SELECT yes FROM w{i}) AND (31 * (id % 1000003) * (id % 1000003) + 7919 * (id % 1000003) + {104_729 * i + seed}) % 1000003 < {pick(int(share * 1_000_003), int(other * 1_000_003))} UNION
  SELECT e.dst, min(n.block), min(n.hop) + 1 FROM f{i} n JOIN {arcs} e ON e.src = n.id SEMI JOIN u{i - 1} u ON u.id = e.dst LEFT JOIN recurring.f{i} r ON r.id = e.dst WHERE r.id IS NULL AND n.hop < {delta_max} GROUP BY e.dst),
 g{i} AS MATERIALIZED (SELECT id, block FROM f{i}{limit}),
 u{i} AS MATERIALIZED (SELECT id FROM u{i - 1} ANTI JOIN g{i} USING (id)), n{i} AS MATERIALIZED (SELECT count(*) AS n FROM u{i})"""
        i, share, other = i + 1, share * f, other * f
    found = "".join(f"SELECT id, block FROM g{j} UNION ALL " for j in range(1, i))
    return out + f""", lv AS MATERIALIZED (SELECT id FROM u{i - 1}), lo(id, block) USING KEY (id) AS (SELECT id, id FROM lv UNION
  SELECT e.dst, min(n.block) FROM lo n JOIN {arcs} e ON e.src = n.id JOIN recurring.lo r ON r.id = e.dst WHERE n.block < r.block GROUP BY e.dst), cl AS MATERIALIZED ({found}SELECT id, block FROM lo)"""


def cells_report_sql(p: float, delta_max: int, f: float = 2.0, p_max: float = 0.1, small: float | None = None, **kw) -> str:
    """The report of the rounds, behind ``cells_sql`` of the same arguments."""
    out, i, share, other = cc_steps_sql("lv", "la", "ls"), 1, p, small or p
    rows = []
    while share <= p_max:
        of = share if small is None else f"CASE WHEN (SELECT n FROM n0) <= 1000 THEN {other} ELSE {share} END"
        sent = f"(SELECT count(*) FROM f{i} x JOIN a ON a.src = x.id SEMI JOIN u{i - 1} y ON y.id = a.dst WHERE x.hop < {delta_max})"
        rows.append(f"SELECT {i} AS round, ({of})::DOUBLE AS p, (SELECT n FROM n{i - 1}) AS active, (SELECT count(*) FROM g{i}) AS assigned, (SELECT least({delta_max}, coalesce(max(hop), 0) + 1) FROM f{i})::INTEGER AS steps, {sent} AS messages WHERE (SELECT yes FROM w{i})")
        i, share, other = i + 1, share * f, other * f
    rows.append("SELECT 0, 0::DOUBLE, (SELECT count(*) FROM lv), (SELECT count(*) FROM lv), (SELECT max(step) FROM ls)::INTEGER, (SELECT sum(raw) FROM ls)::BIGINT WHERE EXISTS (SELECT 1 FROM lv)")
    arcs = ", la AS MATERIALIZED (SELECT a.src, a.dst FROM a SEMI JOIN lv x ON x.id = a.src SEMI JOIN lv y ON y.id = a.dst)"
    return arcs + out + " " + " UNION ALL ".join(rows)


def stand_in_cells(name: str) -> dict:
    """Arguments of ``cells_sql`` for the cells that ``cells`` makes of a stand-in."""
    return {"p": 0.01, "small": 0.05, "delta_max": 50 if name.startswith("road") else 10, "b_max": None if name.startswith("road") else 10_000, "directed": name in ("web_host", "handoff_graph")}


def ldg_sql(k: int, table: str = "lp") -> str:
    """Table (id, block) of the streaming greedy over ``v`` and ``a`` in id order."""
    return f""", lb AS (SELECT src, dst FROM a WHERE src <> dst UNION SELECT dst, src FROM a WHERE src <> dst), li AS (SELECT id, row_number() OVER (ORDER BY id) AS i FROM v), lc AS (SELECT greatest(1.0::DOUBLE, count(*)::DOUBLE / {k}) AS cap FROM v),
 ln AS MATERIALIZED (SELECT x.i, coalesce(list(y.i) FILTER (y.i IS NOT NULL), []) AS nb FROM li x LEFT JOIN lb ON lb.src = x.id LEFT JOIN li y ON y.id = lb.dst GROUP BY x.i),
 lr(i, place, loads) AS (SELECT 0::BIGINT, []::BIGINT[], list_transform(range({k}), lambda w: 0::BIGINT) UNION ALL
  SELECT i, list_append(place, b), list_transform(loads, lambda x, j: CASE WHEN j = b + 1 THEN x + 1 ELSE x END) FROM (
   SELECT n.i, r.place, r.loads, -(list_max(list_transform(range({k}), lambda w: {{'s': len(list_filter(n.nb, lambda j: r.place[j] = w)) * (1 - r.loads[w + 1] / c.cap), 'l': -r.loads[w + 1], 'w': -w}})))['w'] AS b
   FROM lr r JOIN ln n ON n.i = r.i + 1 CROSS JOIN lc c)),
 lf AS MATERIALIZED (SELECT place FROM lr ORDER BY i DESC LIMIT 1), {table} AS MATERIALIZED (SELECT id, place[i] AS block FROM li, lf)"""


def rank_sql(steps: int, sinks: str) -> str:
    """Common tables nv, od, r0 ... r<steps> (id, pr)."""
    out = ", nv AS (SELECT count(*)::DOUBLE AS n FROM v), od AS (SELECT v.id, count(a.src) AS d FROM v LEFT JOIN a ON a.src = v.id GROUP BY v.id), r0 AS (SELECT id, 1 / n AS pr FROM v, nv)"
    for i in range(1, steps + 1):
        lost = f" + 0.85 * (SELECT coalesce(sum(r.pr), 0) FROM r{i - 1} r JOIN od USING (id) WHERE d = 0) / n" if sinks == "aggregate" else ""
        out += f", r{i} AS MATERIALIZED (SELECT v.id, 0.15 / n{lost} + 0.85 * coalesce(s.got, 0) AS pr FROM v CROSS JOIN nv LEFT JOIN (SELECT a.dst, sum(r.pr / d) AS got FROM r{i - 1} r JOIN od USING (id) JOIN a ON a.src = r.id GROUP BY a.dst) s ON s.dst = v.id)"
    return out


def local_rank_sql(steps: int, blocks: str = "hb") -> str:
    """Common tables l0 ... l<steps> (id, block, pr) inside the blocks of ``blocks`` (id, block)."""
    out = f", ia AS (SELECT a.src, a.dst FROM a JOIN {blocks} x ON x.id = a.src JOIN {blocks} y ON y.id = a.dst WHERE x.block = y.block)"
    out += f", io AS (SELECT b.id, b.block, (SELECT count(*) FROM ia WHERE ia.src = b.id) AS d, count(*) OVER (PARTITION BY b.block) AS size FROM {blocks} b), l0 AS (SELECT id, block, 1.0::DOUBLE / size AS pr FROM io)"
    for i in range(1, steps + 1):
        out += f""", l{i} AS MATERIALIZED (SELECT io.id, io.block, 0.15::DOUBLE / size + 0.85::DOUBLE * (coalesce(s.got, 0) + coalesce(k.lost, 0) / size) AS pr FROM io
 LEFT JOIN (SELECT ia.dst, sum(p.pr / o.d) AS got FROM l{i - 1} p JOIN io o USING (id) JOIN ia ON ia.src = p.id GROUP BY ia.dst) s ON s.dst = io.id
 LEFT JOIN (SELECT p.block, sum(p.pr) AS lost FROM l{i - 1} p JOIN io o USING (id) WHERE o.d = 0 GROUP BY p.block) k ON k.block = io.block)"""
    return out


def block_rank_sql(steps: int, local: str, blocks: str = "hb") -> str:
    """Common tables bw (arcs), b0 ... b<steps> (block, br) from local ranks ``local``."""
    out = f", ga AS (SELECT src, count(*) AS d FROM a GROUP BY src), bw AS (SELECT x.block AS sb, y.block AS db, sum(l.pr / ga.d) AS w FROM a JOIN {blocks} x ON x.id = a.src JOIN {blocks} y ON y.id = a.dst JOIN {local} l ON l.id = a.src JOIN ga ON ga.src = a.src GROUP BY 1, 2)"
    out += f", bb AS (SELECT DISTINCT block FROM {blocks}), bn AS (SELECT count(*)::DOUBLE AS n FROM bb), bk AS (SELECT sb, sum(w) AS kept FROM bw GROUP BY sb), b0 AS (SELECT block, 1 / n AS br FROM bb, bn)"
    for i in range(1, steps + 1):
        out += f", b{i} AS MATERIALIZED (SELECT bb.block, 0.15 / n + 0.85 * (SELECT sum(p.br * (1 - coalesce(kept, 0))) FROM b{i - 1} p LEFT JOIN bk ON bk.sb = p.block) / n + 0.85 * coalesce(s.got, 0) AS br FROM bb CROSS JOIN bn LEFT JOIN (SELECT db, sum(p.br * w) AS got FROM b{i - 1} p JOIN bw ON bw.sb = p.block GROUP BY db) s ON s.db = bb.block)"
    return out


GREEDY = """, gb AS (SELECT row_number() OVER (ORDER BY size DESC, block) AS i, block, size FROM sizes),
 gr(i, loads, block, size, worker) AS (
 SELECT 0::BIGINT, list_transform(range({k}), lambda x: 0::BIGINT), NULL::BIGINT, NULL::BIGINT, NULL::INTEGER UNION ALL
 SELECT b.i, list_transform(r.loads, lambda x, j: CASE WHEN j = list_position(r.loads, list_min(r.loads)) THEN x + b.size ELSE x END), b.block, b.size, (list_position(r.loads, list_min(r.loads)) - 1)::INTEGER
 FROM gr r JOIN gb b ON b.i = r.i + 1), placed AS (SELECT block, size, worker FROM gr WHERE i > 0)"""
