"""Queries of the operators around the graph methods: scans, filters, joins, aggregates, windows, sets, functions."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from cellgraph.functions import udfs
from cellgraph.model import Graph
from cellgraph.operators import baselines, components, rank
from cellgraph.operators.joins import asof_last, interval_pairs, range_slots, within_bands
from cellgraph.operators.partition import portable_sample
from cellgraph.operators.recode import prefix_sums
from cellgraph.queries.common import COMPONENTS, graph, rank_sql, sql
from cellgraph.queries.registry import query
from cellgraph.runtime.staging import new_path, stage
from cellgraph.sources import adjacency, files
from cellgraph.sources.tables import scan, table

# Scans and sinks.


@query("scan_parquet_pruned", "SELECT o_orderkey, o_custkey FROM orders WHERE o_totalprice > 100000")
def scan_parquet_pruned(spark, sf):
    return scan(spark, sf, "orders", ["o_orderkey", "o_custkey"], F.col("o_totalprice") > 100000)


ORDER_PART = "SELECT DISTINCT l_orderkey AS src, l_partkey AS dst FROM lineitem"


def _order_part(spark, sf):
    return table(spark, sf, "lineitem").select(F.col("l_orderkey").alias("src"), F.col("l_partkey").alias("dst")).distinct()


def _through(fmt, schema):
    def run(spark, sf):
        path = new_path(spark, fmt)
        _order_part(spark, sf).write.format("csv" if fmt == "tsv" else fmt).options(**({"sep": "\t"} if fmt == "tsv" else {})).save(path)
        return files.read_edges(spark, path, fmt, schema=schema)

    return run


for _fmt in ("csv", "tsv", "json", "orc", "parquet"):
    query(f"scan_{_fmt}_edges", ORDER_PART)(_through(_fmt, "src bigint, dst bigint"))


@query("scan_text_adjacency", sql("copurchase_graph", "SELECT src, dst FROM a"))
def scan_text_adjacency(spark, sf):
    path = new_path(spark, "adjacency")
    files.write_adjacency(graph(spark, sf, "copurchase_graph").edges, path)
    return files.read_adjacency(spark, path)


@query("datasource_adjacency", sql("conversation_chains", "SELECT src, dst FROM a"))
def datasource_adjacency(spark, sf):
    path = new_path(spark, "adjacency")
    files.write_adjacency(graph(spark, sf, "conversation_chains").edges, path)
    adjacency.register(spark)
    return spark.read.format("adjacency").load(path)


@query("sink_roundtrip_partitioned", "SELECT o_orderkey % 4 AS worker, count(*) AS orders FROM orders GROUP BY 1")
def sink_roundtrip_partitioned(spark, sf):
    path = new_path(spark, "sink")
    table(spark, sf, "orders").select("o_orderkey", (F.col("o_orderkey") % 4).alias("worker")).write.partitionBy("worker").parquet(path)
    return spark.read.parquet(path).groupBy(F.col("worker").cast("long").alias("worker")).agg(F.count("*").alias("orders"))


# Projections and filters.


@query("proj_edge_kinds", "SELECT l_orderkey AS src, l_partkey AS dst, 'part' AS kind FROM lineitem UNION ALL SELECT o_orderkey, o_custkey, 'customer' FROM orders")
def proj_edge_kinds(spark, sf):
    return table(spark, sf, "lineitem").selectExpr("l_orderkey AS src", "l_partkey AS dst", "'part' AS kind").unionByName(table(spark, sf, "orders").selectExpr("o_orderkey AS src", "o_custkey AS dst", "'customer' AS kind"))


@query("filter_time_slice", "SELECT o_orderkey AS src, o_custkey AS dst FROM orders WHERE o_orderdate >= TIMESTAMP '1995-01-01' AND o_orderdate < TIMESTAMP '1996-01-01'")
def filter_time_slice(spark, sf):
    return table(spark, sf, "orders").where("o_orderdate >= TIMESTAMP_NTZ '1995-01-01 00:00:00' AND o_orderdate < TIMESTAMP_NTZ '1996-01-01 00:00:00'").selectExpr("o_orderkey AS src", "o_custkey AS dst")


@query("filter_isin_between", "SELECT o_orderkey FROM orders WHERE o_orderstatus IN ('F', 'P') AND o_totalprice BETWEEN 1000 AND 200000")
def filter_isin_between(spark, sf):
    return table(spark, sf, "orders").where(F.col("o_orderstatus").isin("F", "P") & F.col("o_totalprice").between(1000, 200000)).select("o_orderkey")


@query("case_tags", sql("web_host", "SELECT src, dst, CASE WHEN src < dst THEN 2 WHEN src > dst THEN 1 ELSE 3 END AS tag FROM a"))
def case_tags(spark, sf):
    return graph(spark, sf, "web_host").edges.select("src", "dst", F.when(F.col("src") < F.col("dst"), 2).when(F.col("src") > F.col("dst"), 1).otherwise(3).alias("tag"))


@query("drop_loops_dupes", "SELECT DISTINCT l_partkey % 50 AS src, l_suppkey % 50 AS dst FROM lineitem WHERE l_partkey % 50 <> l_suppkey % 50")
def drop_loops_dupes(spark, sf):
    arcs = table(spark, sf, "lineitem").selectExpr("l_partkey % 50 AS src", "l_suppkey % 50 AS dst")
    return Graph(arcs.selectExpr("src AS id").distinct(), arcs, True).clean().edges


# Joins.


@query("join_inner_route", sql("web_host", "SELECT src, dst, x.block AS src_block, y.block AS dst_block FROM a JOIN hb x ON x.id = src JOIN hb y ON y.id = dst"))
def join_inner_route(spark, sf):
    from cellgraph.operators.partition import host_partition

    g = graph(spark, sf, "web_host")
    return components.route(g, host_partition(g.vertices).assign).select("src", "dst", "src_block", "dst_block")


@query("join_left_isolated", "SELECT c_custkey AS id, count(o_orderkey) AS degree FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY 1")
def join_left_isolated(spark, sf):
    return table(spark, sf, "customer").join(table(spark, sf, "orders"), F.col("o_custkey") == F.col("c_custkey"), "left").groupBy(F.col("c_custkey").alias("id")).agg(F.count("o_orderkey").alias("degree"))


@query("join_semi_induced", "SELECT l_orderkey, l_linenumber, l_partkey FROM lineitem WHERE l_orderkey IN (SELECT o_orderkey FROM orders WHERE o_orderstatus = 'O')")
def join_semi_induced(spark, sf):
    return table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey").join(table(spark, sf, "orders").where("o_orderstatus = 'O'").select(F.col("o_orderkey").alias("l_orderkey")), "l_orderkey", "left_semi")


@query("join_anti_unassigned", "SELECT p_partkey AS id FROM part WHERE p_partkey NOT IN (SELECT l_partkey FROM lineitem WHERE l_quantity > 45)")
def join_anti_unassigned(spark, sf):
    return table(spark, sf, "part").select(F.col("p_partkey").alias("id")).join(table(spark, sf, "lineitem").where("l_quantity > 45").select(F.col("l_partkey").alias("id")), "id", "left_anti")


@query("join_full_rank_diff", sql("web_anchor", rank_sql(3, "drop") + " SELECT coalesce(x.id, y.id) AS id, round(coalesce(y.pr, 0) - coalesce(x.pr, 0), 8) AS diff FROM (SELECT * FROM r1 WHERE id IN (SELECT src FROM a)) x FULL JOIN (SELECT * FROM r3 WHERE id IN (SELECT dst FROM a)) y ON x.id = y.id"))
def join_full_rank_diff(spark, sf):
    """Ranks of pages that link after one step beside those of pages that are linked to after three."""
    g = graph(spark, sf, "web_anchor")
    ends = lambda c: g.edges.select(F.col(c).alias("id")).distinct()
    a = rank.pagerank(g, "drop", 1).values.join(ends("src"), "id", "left_semi")
    b = rank.pagerank(g, "drop", 3).values.join(ends("dst"), "id", "left_semi").withColumnRenamed("pr", "pr3")
    return a.join(b, "id", "full_outer").select("id", F.round(F.coalesce("pr3", F.lit(0.0)) - F.coalesce("pr", F.lit(0.0)), 8).alias("diff"))


@query("join_broadcast_assignment", "SELECT l_partkey % 16 AS block, (l_partkey % 16) % 4 AS worker, count(*) AS arcs FROM lineitem GROUP BY 1, 2")
def join_broadcast_assignment(spark, sf):
    placed = spark.range(16).select(F.col("id").alias("block"), (F.col("id") % 4).alias("worker"))  # 16 rows
    return table(spark, sf, "lineitem").select((F.col("l_partkey") % 16).alias("block")).join(F.broadcast(placed), "block").groupBy("block", "worker").agg(F.count("*").alias("arcs"))


CUTS = (5.0, 11.0, 23.0)


@query("join_range_slots", sql("road_parts", "SELECT v.id, (SELECT count(*) FROM (VALUES (5.0), (11.0), (23.0)) c(cut) WHERE cut <= v.x)::BIGINT AS slot FROM v"))
def join_range_slots(spark, sf):
    return range_slots(graph(spark, sf, "road_parts").vertices.select("id", "x"), "x", list(CUTS))


@query("join_interval_events", "SELECT x.event_id AS a, y.event_id AS b FROM events x JOIN events y ON x.event_type = 'error' AND y.event_type = 'error' AND x.event_id < y.event_id AND y.ts - x.ts <= INTERVAL 10 MINUTE AND y.ts >= x.ts")
def join_interval_events(spark, sf):
    e = table(spark, sf, "events").where("event_type = 'error'").select("event_id", "ts")
    return interval_pairs(e, "event_id", "ts", 600)


@query("join_asof_last_event", "SELECT p.event_id, p.user_id, (SELECT max(q.event_id) FROM events q WHERE q.user_id = p.user_id AND q.event_type = 'view' AND (q.ts, q.event_id) < (p.ts, p.event_id)) AS last_view FROM events p WHERE p.event_type = 'purchase'")
def join_asof_last_event(spark, sf):
    e = table(spark, sf, "events").select("event_id", "user_id", "ts", "event_type")
    return asof_last(e.where("event_type = 'purchase'"), e.where("event_type = 'view'"), "user_id", "ts", "event_id").withColumnRenamed("last_id", "last_view")


@query("join_theta_pairs", "SELECT x.p_partkey AS a, y.p_partkey AS b FROM part x JOIN part y ON x.p_brand = y.p_brand AND x.p_partkey < y.p_partkey AND x.p_retailprice > y.p_retailprice")
def join_theta_pairs(spark, sf):
    """Pairs of parts of a brand whose order by price is the reverse of that by key."""
    p = table(spark, sf, "part").select("p_partkey", "p_brand", "p_retailprice")
    a, b = p.alias("a"), p.alias("b")
    return a.join(b, (F.col("a.p_brand") == F.col("b.p_brand")) & (F.col("a.p_partkey") < F.col("b.p_partkey")) & (F.col("a.p_retailprice") > F.col("b.p_retailprice"))).select(F.col("a.p_partkey").alias("a"), F.col("b.p_partkey").alias("b"))


@query("join_nested_loop_bands", "SELECT b.band, count(*) AS parts FROM part JOIN (VALUES ('low', 0.0, 1200.0), ('middle', 1000.0, 1600.0), ('high', 1500.0, 1e9)) b(band, lo, hi) ON p_retailprice >= lo AND p_retailprice < hi GROUP BY 1")
def join_nested_loop_bands(spark, sf):
    """Parts in price bands that overlap."""
    bands = spark.createDataFrame([("low", 0.0, 1200.0), ("middle", 1000.0, 1600.0), ("high", 1500.0, 1e9)], "band string, lo double, hi double")
    return within_bands(table(spark, sf, "part").select("p_retailprice"), "p_retailprice", bands).groupBy("band").agg(F.count("*").alias("parts"))


@query("join_cross_guarded", sql("web_anchor", ", si AS (SELECT id FROM v WHERE id NOT IN (SELECT src FROM a)) SELECT src, dst FROM a UNION ALL SELECT si.id, v.id FROM si, v"))
def join_cross_guarded(spark, sf):
    return rank.materialise_sinks(graph(spark, sf, "web_anchor")).edges


PARENTS = "SELECT id, CASE WHEN id > 0 THEN id // 2 END AS prev FROM (SELECT p_partkey AS id FROM part)"


@query("join_nullsafe_prev", f"WITH p AS ({PARENTS}) SELECT x.id AS a, y.id AS b FROM p x JOIN p y ON x.prev IS NOT DISTINCT FROM y.prev AND x.id < y.id")
def join_nullsafe_prev(spark, sf):
    p = table(spark, sf, "part").selectExpr("p_partkey AS id", "CASE WHEN p_partkey > 0 THEN p_partkey div 2 END AS prev")
    a, b = p.alias("a"), p.alias("b")
    return a.join(b, F.col("a.prev").eqNullSafe(F.col("b.prev")) & (F.col("a.id") < F.col("b.id"))).select(F.col("a.id").alias("a"), F.col("b.id").alias("b"))


HINTED = "SELECT o_orderstatus, count(*) AS lines FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1"
for _hint in ("merge", "shuffle_hash"):
    query(f"join_{_hint}_hint", HINTED)(lambda spark, sf, h=_hint: table(spark, sf, "orders").join(table(spark, sf, "lineitem").select(F.col("l_orderkey").alias("o_orderkey")).hint(h), "o_orderkey").groupBy("o_orderstatus").agg(F.count("*").alias("lines")))

# Aggregates.

LINES = "lineitem"


@query("agg_degree", "SELECT l_partkey AS id, count(*) AS degree FROM lineitem GROUP BY 1")
def agg_degree(spark, sf):
    return table(spark, sf, LINES).groupBy(F.col("l_partkey").alias("id")).agg(F.count("*").alias("degree"))


@query("agg_distinct_neighbours", "SELECT l_partkey AS id, count(DISTINCT l_suppkey) AS near FROM lineitem GROUP BY 1")
def agg_distinct_neighbours(spark, sf):
    return table(spark, sf, LINES).groupBy(F.col("l_partkey").alias("id")).agg(F.count_distinct("l_suppkey").alias("near"))


@query("agg_approx_distinct")
def agg_approx_distinct(spark, sf):
    return table(spark, sf, LINES).groupBy("l_linestatus").agg(F.approx_count_distinct("l_orderkey").alias("orders"))


@query("agg_percentile_cuts", "SELECT o_orderstatus, round(quantile_cont(o_totalprice, 0.25), 4) AS low, round(quantile_cont(o_totalprice, 0.75), 4) AS high FROM orders GROUP BY 1")
def agg_percentile_cuts(spark, sf):
    return table(spark, sf, "orders").groupBy("o_orderstatus").agg(F.round(F.percentile("o_totalprice", 0.25), 4).alias("low"), F.round(F.percentile("o_totalprice", 0.75), 4).alias("high"))


@query("agg_percentile_approx")
def agg_percentile_approx(spark, sf):
    return table(spark, sf, "orders").groupBy("o_orderstatus").agg(F.percentile_approx("o_totalprice", [0.25, 0.5, 0.75], 10000).alias("cuts"))


@query("agg_collect_adjacency", sql("web_host", "SELECT src AS id, string_agg(dst::VARCHAR, ',' ORDER BY dst) AS near FROM a GROUP BY src"))
def agg_collect_adjacency(spark, sf):
    g = graph(spark, sf, "web_host")
    return g.edges.groupBy(F.col("src").alias("id")).agg(F.array_join(F.transform(F.array_sort(F.collect_list("dst")), lambda d: d.cast("string")), ",").alias("near"))


@query("agg_min_by_prev", sql("road_parts", "SELECT dst, arg_min(src, weight * 10000000 + src) AS prev FROM a GROUP BY dst"))
def agg_min_by_prev(spark, sf):
    return graph(spark, sf, "road_parts").edges.groupBy("dst").agg(F.min_by("src", F.struct("weight", "src")).alias("prev"))


@query("agg_bit_or", sql("handoff_graph", "SELECT src, bit_or(dst % 16) AS bits FROM a GROUP BY src"))
def agg_bit_or(spark, sf):
    return graph(spark, sf, "handoff_graph").edges.groupBy("src").agg(F.bit_or(F.col("dst") % 16).alias("bits"))


@query("agg_bool_and", "SELECT l_orderkey, bool_and(l_quantity < 40) AS small FROM lineitem GROUP BY 1")
def agg_bool_and(spark, sf):
    return table(spark, sf, LINES).groupBy("l_orderkey").agg(F.bool_and(F.col("l_quantity") < 40).alias("small"))


NATIONS = "customer JOIN nation ON c_nationkey = n_nationkey"


def _nations(spark, sf):
    return table(spark, sf, "customer").join(table(spark, sf, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))


@query("agg_rollup_kind", f"SELECT n_regionkey, c_mktsegment, count(*) AS n FROM {NATIONS} GROUP BY ROLLUP (n_regionkey, c_mktsegment)")
def agg_rollup_kind(spark, sf):
    return _nations(spark, sf).rollup("n_regionkey", "c_mktsegment").agg(F.count("*").alias("n"))


@query("agg_cube_region_kind", f"SELECT n_regionkey, c_mktsegment, count(*) AS n FROM {NATIONS} GROUP BY CUBE (n_regionkey, c_mktsegment)")
def agg_cube_region_kind(spark, sf):
    return _nations(spark, sf).cube("n_regionkey", "c_mktsegment").agg(F.count("*").alias("n"))


@query("agg_grouping_sets", f"SELECT n_regionkey, c_mktsegment, count(*) AS n FROM {NATIONS} GROUP BY GROUPING SETS ((n_regionkey), (c_mktsegment))")
def agg_grouping_sets(spark, sf):
    return _nations(spark, sf).groupingSets([[F.col("n_regionkey")], [F.col("c_mktsegment")]], "n_regionkey", "c_mktsegment").agg(F.count("*").alias("n"))


@query("agg_pivot_steps", "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS F, count(*) FILTER (o_orderstatus = 'O') AS O, count(*) FILTER (o_orderstatus = 'P') AS P FROM orders GROUP BY 1")
def agg_pivot_steps(spark, sf):
    return table(spark, sf, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count("o_orderkey")).na.fill(0)


@query("agg_partial_final_salted", sql("entity_graph", "SELECT dst, sum(src % 100)::BIGINT AS total FROM a GROUP BY dst"))
def agg_partial_final_salted(spark, sf):
    return baselines.hub_sums(graph(spark, sf, "entity_graph").edges, "dst", F.col("src") % 100)


@query("agg_stddev_balance", "SELECT round(stddev_pop(n), 6) AS spread FROM (SELECT l_suppkey % 16 AS w, count(*) AS n FROM lineitem GROUP BY 1)")
def agg_stddev_balance(spark, sf):
    return table(spark, sf, LINES).groupBy(F.col("l_suppkey") % 16).count().agg(F.round(F.stddev_pop("count"), 6).alias("spread"))


# Windows.


@query("win_row_number_rank", sql("web_anchor", rank_sql(3, "drop") + " SELECT id, row_number() OVER (ORDER BY -round(pr, 9), id) - 1 AS position FROM r3"))
def win_row_number_rank(spark, sf):
    return rank.rank_positions(rank.pagerank(graph(spark, sf, "web_anchor"), "drop", 3).values)


@query("win_dense_rank_blocks", "SELECT p_partkey, dense_rank() OVER (PARTITION BY p_brand ORDER BY p_size) AS r FROM part")
def win_dense_rank_blocks(spark, sf):
    return table(spark, sf, "part").select("p_partkey", F.dense_rank().over(Window.partitionBy("p_brand").orderBy("p_size")).cast("long").alias("r"))


@query("win_ntile_slots", "SELECT p_partkey, ntile(4) OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey) AS slot FROM part")
def win_ntile_slots(spark, sf):
    return table(spark, sf, "part").select("p_partkey", F.ntile(4).over(Window.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey")).cast("long").alias("slot"))


@query("win_lead_handoff", "SELECT event_id, user_id, lead(event_id) OVER (PARTITION BY user_id ORDER BY event_id) AS nxt FROM events")
def win_lead_handoff(spark, sf):
    return table(spark, sf, "events").select("event_id", "user_id", F.lead("event_id").over(Window.partitionBy("user_id").orderBy("event_id")).alias("nxt"))


@query("win_lag_ratio", "SELECT conv_id, turn, round(length(text) / nullif(lag(length(text)) OVER (PARTITION BY conv_id ORDER BY turn), 0), 6) AS ratio FROM conversations")
def win_lag_ratio(spark, sf):
    w = Window.partitionBy("conv_id").orderBy("turn")
    return table(spark, sf, "conversations").select("conv_id", "turn", F.round(F.length("text") / F.nullif(F.lag(F.length("text")).over(w), F.lit(0)), 6).alias("ratio"))


@query("win_running_prefix", "SELECT p_partkey, p_size, (sum(p_size) OVER (ORDER BY p_partkey) - p_size)::BIGINT AS before FROM part")
def win_running_prefix(spark, sf):
    return prefix_sums(table(spark, sf, "part").select("p_partkey", "p_size"), "p_partkey", "p_size", "before").select("p_partkey", "p_size", F.col("before").cast("long").alias("before"))


@query("win_moving_average", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS smooth FROM events")
def win_moving_average(spark, sf):
    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(-2, 0)
    return table(spark, sf, "events").select("event_id", F.round(F.avg("value").over(w), 4).alias("smooth"))


@query("win_range_time", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS recent FROM events")
def win_range_time(spark, sf):
    seconds = F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ '1970-01-01 00:00:00', ts) div 1000000")
    w = Window.partitionBy("user_id").orderBy("s").rangeBetween(-3600, 0)
    return table(spark, sf, "events").select("event_id", "user_id", seconds.alias("s")).select("event_id", F.count("*").over(w).alias("recent"))


@query("win_first_last", "SELECT DISTINCT conv_id, first_value(role) OVER w AS opened, last_value(role) OVER w AS closed FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def win_first_last(spark, sf):
    w = Window.partitionBy("conv_id").orderBy("turn").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(spark, sf, "conversations").select("conv_id", F.first("role").over(w).alias("opened"), F.last("role").over(w).alias("closed")).distinct()


# Sorting, first rows, sets.


@query("topk_hubs", sql("entity_graph", "SELECT src AS id, count(*) AS degree FROM a GROUP BY src ORDER BY degree DESC, id LIMIT 10"))
def topk_hubs(spark, sf):
    return graph(spark, sf, "entity_graph").edges.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("degree")).orderBy(F.desc("degree"), "id").limit(10)


@query("topk_per_block", "SELECT p_brand, p_partkey, rank FROM (SELECT p_brand, p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey)::INTEGER AS rank FROM part) WHERE rank <= 3")
def topk_per_block(spark, sf):
    return baselines.ranked(table(spark, sf, "part"), "p_brand", 3, F.desc("p_retailprice"), F.col("p_partkey")).select("p_brand", "p_partkey", "rank")


@query("sort_multi_key", "SELECT o_orderkey, strftime(o_orderdate, '%Y-%m-%d') AS day FROM orders ORDER BY o_orderpriority, o_totalprice DESC, o_orderkey")
def sort_multi_key(spark, sf):
    return table(spark, sf, "orders").orderBy("o_orderpriority", F.desc("o_totalprice"), "o_orderkey").select("o_orderkey", F.date_format("o_orderdate", "yyyy-MM-dd").alias("day"))


@query("limit_offset", "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 20 OFFSET 50")
def limit_offset(spark, sf):
    return table(spark, sf, "orders").select("o_orderkey").orderBy("o_orderkey").offset(50).limit(20)


A_SET, B_SET = "SELECT l_partkey AS src, l_suppkey AS dst FROM lineitem WHERE l_returnflag = 'R'", "SELECT l_partkey AS src, l_suppkey AS dst FROM lineitem WHERE l_linestatus = 'F'"


def _slices(spark, sf):
    pick = lambda p: table(spark, sf, LINES).where(p).selectExpr("l_partkey AS src", "l_suppkey AS dst")
    return pick("l_returnflag = 'R'"), pick("l_linestatus = 'F'")


for _name, _word, _op in (
    ("set_union", "UNION", lambda a, b: a.union(b).distinct()), ("set_union_all", "UNION ALL", lambda a, b: a.union(b)), ("set_intersect", "INTERSECT", lambda a, b: a.intersect(b)),
    ("set_except", "EXCEPT", lambda a, b: a.subtract(b)), ("set_except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b)), ("set_intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b)),
):
    query(_name, f"({A_SET}) {_word} ({B_SET})")(lambda spark, sf, op=_op: op(*_slices(spark, sf)))

# Functions.


@query("fn_url_host", "SELECT page_id, regexp_extract(url, '^https?://([^/?#]+)', 1) AS host FROM pages")
def fn_url_host(spark, sf):
    return table(spark, sf, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"))


@query("fn_regex_links", "SELECT page_id, len(regexp_extract_all(html, '<a href=\"/[^\"]*\">', 0)) AS links FROM pages")
def fn_regex_links(spark, sf):
    return table(spark, sf, "pages").select("page_id", F.size(F.regexp_extract_all("html", F.lit('<a href="/[^"]*">'), F.lit(0))).cast("long").alias("links"))


@query("fn_date_trunc", "SELECT strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month, count(*) AS orders FROM orders GROUP BY 1")
def fn_date_trunc(spark, sf):
    return table(spark, sf, "orders").groupBy(F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("month")).agg(F.count("*").alias("orders"))


@query("fn_interval", "SELECT o_orderkey, strftime(o_orderdate + INTERVAL 45 DAY, '%Y-%m-%d') AS due FROM orders")
def fn_interval(spark, sf):
    return table(spark, sf, "orders").select("o_orderkey", F.date_format(F.expr("o_orderdate + INTERVAL 45 DAYS"), "yyyy-MM-dd").alias("due"))


@query("fn_math_bits", "SELECT o_orderkey, o_orderkey * 8 + 5 AS packed, (o_orderkey * 8 + 5) // 8 AS key, ((o_orderkey * 8 + 5) & 7) AS kind, (o_orderkey >> 2) AS high FROM orders")
def fn_math_bits(spark, sf):
    k = F.col("o_orderkey")
    return table(spark, sf, "orders").select("o_orderkey", (k * 8 + 5).alias("packed"), F.expr("(o_orderkey * 8 + 5) div 8").alias("key"), (k * 8 + 5).bitwiseAND(F.lit(7).cast("long")).alias("kind"), F.shiftright(k, 2).alias("high"))


NEAR = "SELECT src AS id, list(dst ORDER BY dst) AS near FROM a GROUP BY src"


def _near(spark, sf):
    return graph(spark, sf, "web_host").edges.groupBy(F.col("src").alias("id")).agg(F.array_sort(F.collect_list("dst")).alias("near"))


@query("fn_array_hof", sql("web_host", f", nr AS ({NEAR}) SELECT id, coalesce(list_sum(list_transform(list_filter(near, lambda x: x > id), lambda x: x - id)), 0)::BIGINT AS ahead FROM nr"))
def fn_array_hof(spark, sf):
    return _near(spark, sf).select("id", F.aggregate(F.transform(F.filter("near", lambda x: x > F.col("id")), lambda x: x - F.col("id")), F.lit(0).cast("long"), lambda s, x: s + x).alias("ahead"))


@query("fn_array_set", sql("web_host", f", nr AS ({NEAR}) SELECT x.id AS a, y.id AS b, len(list_intersect(x.near, y.near)) AS common FROM nr x JOIN nr y ON y.id = x.id + 1"))
def fn_array_set(spark, sf):
    n = _near(spark, sf)
    m = n.select((F.col("id") - 1).alias("a"), F.col("id").alias("b"), F.col("near").alias("other"))
    return n.withColumnRenamed("id", "a").join(m, "a").select("a", "b", F.size(F.array_intersect("near", "other")).cast("long").alias("common"))


@query("fn_map_counters", "SELECT o_custkey, string_agg(o_orderstatus || '=' || n, ',' ORDER BY o_orderstatus) AS counters FROM (SELECT o_custkey, o_orderstatus, count(*) AS n FROM orders GROUP BY 1, 2) WHERE n > 1 GROUP BY 1")
def fn_map_counters(spark, sf):
    counts = table(spark, sf, "orders").groupBy("o_custkey", "o_orderstatus").agg(F.count("*").alias("n"))
    maps = counts.groupBy("o_custkey").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "n"))).alias("m")).withColumn("m", F.map_filter("m", lambda k, v: v > 1))
    return maps.where(F.size("m") > 0).select("o_custkey", F.array_join(F.transform(F.array_sort(F.map_entries("m")), lambda e: F.concat_ws("=", e.key, e.value.cast("string"))), ",").alias("counters"))


@query("fn_json_props", "SELECT event_id, json_extract_string(props, '$.k')::BIGINT AS k FROM events")
def fn_json_props(spark, sf):
    return table(spark, sf, "events").select("event_id", F.from_json("props", "k bigint").k.alias("k"))


@query("fn_struct_order", sql("road_parts", "SELECT dst, min(weight) AS d, min(src) FILTER (weight = m) AS p FROM (SELECT *, min(weight) OVER (PARTITION BY dst) AS m FROM a) GROUP BY dst"))
def fn_struct_order(spark, sf):
    return graph(spark, sf, "road_parts").edges.groupBy("dst").agg(F.min(F.struct("weight", "src")).alias("m")).select("dst", F.col("m.weight").alias("d"), F.col("m.src").alias("p"))


@query("fn_vector_distance", "SELECT x.vec_id AS a, round(sqrt(list_sum(list_transform(list_zip(x.embedding, y.embedding), lambda p: power(p[1]::DOUBLE - p[2]::DOUBLE, 2)))), 5) AS d FROM embeddings x JOIN embeddings y ON y.vec_id = x.vec_id + 1")
def fn_vector_distance(spark, sf):
    e = table(spark, sf, "embeddings").select(F.col("vec_id").alias("a"), F.col("embedding").cast("array<double>").alias("x"))
    nxt = e.select((F.col("a") - 1).alias("a"), F.col("x").alias("y"))
    return e.join(nxt, "a").select("a", F.round(F.sqrt(F.aggregate(F.zip_with("x", "y", lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, v: s + v)), 5).alias("d"))


@query("fn_string_parts", "SELECT page_id, upper(substr(url, 1, 5)) AS head, string_split(url, '/')[3] AS host FROM pages")
def fn_string_parts(spark, sf):
    return table(spark, sf, "pages").select("page_id", F.upper(F.substring("url", 1, 5)).alias("head"), F.element_at(F.split("url", "/"), 3).alias("host"))


# User functions, table functions, views.


@query("udf_host", "SELECT page_id, regexp_extract(url, '^https?://([^/?#]+)', 1) AS host FROM pages")
def udf_host(spark, sf):
    return table(spark, sf, "pages").select("page_id", udfs.host_of("url").alias("host"))


SAMPLE = "(31 * (p_partkey % 1000003) * (p_partkey % 1000003) + 7919 * (p_partkey % 1000003) + 104729 + 7) % 1000003 < 50000"


@query("udf_portable_sample", f"SELECT p_partkey AS id FROM part WHERE {SAMPLE}")
def udf_portable_sample(spark, sf):
    udfs.register(spark)
    table(spark, sf, "part").createOrReplaceTempView("_parts")
    return spark.sql("SELECT p_partkey AS id FROM _parts WHERE sampled(p_partkey, 0.05D, 1)")


@query("fn_portable_sample", f"SELECT p_partkey AS id FROM part WHERE {SAMPLE}")
def fn_portable_sample(spark, sf):
    return table(spark, sf, "part").select(F.col("p_partkey").alias("id")).where(portable_sample(F.col("id"), 0.05, 1))


@query("udaf_block_profile", "SELECT p_brand, round(max(p_retailprice) - min(p_retailprice), 4) AS spread FROM part GROUP BY 1")
def udaf_block_profile(spark, sf):
    return table(spark, sf, "part").groupBy("p_brand").agg(F.round(udfs.spread("p_retailprice"), 4).alias("spread"))


@query("udtf_adjacency", sql("conversation_chains", "SELECT src, dst FROM a"))
def udtf_adjacency(spark, sf):
    udfs.register(spark)
    path = new_path(spark, "adjacency")
    files.write_adjacency(graph(spark, sf, "conversation_chains").edges, path)
    spark.read.text(path).createOrReplaceTempView("_lines")
    return spark.sql("SELECT t.src, t.dst FROM _lines, LATERAL parse_adjacency(value) t")


@query("udtf_links", "SELECT page_id, i - 1 AS place, w[i] AS word FROM (SELECT page_id, w, unnest(range(1, len(w) + 1)) AS i FROM (SELECT page_id, regexp_extract_all(html, '<li><a href=\"/[^\"]*\">([^<]*)</a></li>', 1) AS w FROM pages))")
def udtf_links(spark, sf):
    udfs.register(spark)
    table(spark, sf, "pages").createOrReplaceTempView("_pages")
    return spark.sql("SELECT page_id, CAST(t.place AS BIGINT) AS place, t.word FROM _pages, LATERAL expand_links(html) t")


@query("sql_view_components", sql("conversation_chains", COMPONENTS.format(arcs="a") + " SELECT label AS component, count(*) AS vertices FROM cc GROUP BY label HAVING count(*) > 3"))
def sql_view_components(spark, sf):
    g = graph(spark, sf, "conversation_chains")
    g.register("chains")
    components.components(g).values.createOrReplaceTempView("chains_components")
    return spark.sql("SELECT component, count(*) AS vertices FROM chains_vertices JOIN chains_components USING (id) GROUP BY component HAVING count(*) > 3")


@query("sql_recursive_bfs", sql("web_host", ", r(id, hop) AS (SELECT (SELECT min(id) FROM v), 0 UNION SELECT a.dst, r.hop + 1 FROM r JOIN a ON a.src = r.id WHERE r.hop < 3) SELECT id, min(hop)::INTEGER AS hop FROM r GROUP BY id"))
def sql_recursive_bfs(spark, sf):
    g = graph(spark, sf, "web_host")
    Graph(stage(g.vertices.select("id"), "v"), stage(g.edges, "e"), True).register("hosts")
    return spark.sql("""WITH RECURSIVE r(id, hop) AS (SELECT min(id), 0 FROM hosts_vertices UNION ALL SELECT e.dst, r.hop + 1 FROM r JOIN hosts_edges e ON e.src = r.id WHERE r.hop < 3)
        SELECT id, min(hop) AS hop FROM r GROUP BY id""")

