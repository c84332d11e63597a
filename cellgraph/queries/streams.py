"""Streaming queries: the stream is run over what is there, the result equals the batch answer."""

from __future__ import annotations

from pyspark.sql import functions as F

from cellgraph.queries.common import COMPONENTS
from cellgraph.queries.registry import query
from cellgraph.sources.tables import table
from cellgraph.streaming import events as ev

DAY = "strftime({}, '%Y-%m-%d %H:%M')"
FMT = "yyyy-MM-dd HH:mm"


def _start(df):
    return df.withColumn("start", F.date_format(ev.as_given("start"), FMT))


@query("stream_tumbling_pairs", f"SELECT {DAY.format('date_trunc(' + chr(39) + 'day' + chr(39) + ', ts)')} AS start, user_id, count(*) AS n FROM events GROUP BY 1, 2")
def stream_tumbling_pairs(spark, sf):
    return _start(ev.run_available(ev.tumbling_counts(ev.stream_events(spark, sf)), "complete"))


@query("stream_sliding_degree", f"""WITH s AS (SELECT event_type, time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') - INTERVAL 6 HOUR * i AS start FROM events, range(4) r(i))
 SELECT {DAY.format('start')} AS start, event_type, count(*) AS n FROM s GROUP BY 1, 2""")
def stream_sliding_degree(spark, sf):
    return _start(ev.run_available(ev.sliding_counts(ev.stream_events(spark, sf)), "complete"))


@query("stream_session_users", """WITH o AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events),
 g AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM o)
 SELECT strftime(min(ts), '%Y-%m-%d %H:%M') AS start, user_id, count(*) AS n FROM g GROUP BY user_id, k""")
def stream_session_users(spark, sf):
    return _start(ev.run_available(ev.session_counts(ev.stream_events(spark, sf)), "complete"))


@query("stream_dedup", "SELECT count(*) AS kept FROM (SELECT DISTINCT user_id, event_type FROM events)")
def stream_dedup(spark, sf):
    s = ev.stream_events(spark, sf).select("user_id", "event_type").dropDuplicates(["user_id", "event_type"])
    return ev.run_available(s).agg(F.count("*").alias("kept"))


@query("stream_dedup_watermark", "SELECT event_id FROM events")
def stream_dedup_watermark(spark, sf):
    """Every event twice; one of each stays."""
    s = ev.stream_events(spark, sf).withWatermark("ts", "1 hour")
    twice = s.withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2)))).dropDuplicatesWithinWatermark(["event_id"])
    return ev.run_available(twice.select("event_id"))


@query("stream_static_blocks", "SELECT user_id % 8 AS block, count(*) AS n FROM events GROUP BY 1")
def stream_static_blocks(spark, sf):
    blocks = table(spark, sf, "events").select("user_id").distinct().withColumn("block", F.col("user_id") % 8)
    joined = ev.stream_events(spark, sf).join(blocks, "user_id").groupBy("block").agg(F.count("*").alias("n"))
    return ev.run_available(joined, "complete")


@query("stream_interval_join", "SELECT x.event_id AS a, y.event_id AS b FROM events x JOIN events y ON x.user_id = y.user_id AND x.event_type = 'error' AND y.event_type = 'purchase' AND y.ts BETWEEN x.ts AND x.ts + INTERVAL 1 HOUR")
def stream_interval_join(spark, sf):
    e = ev.stream_events(spark, sf).withWatermark("ts", "1 hour")
    a = e.where("event_type = 'error'").select(F.col("event_id").alias("a"), F.col("user_id").alias("u"), F.col("ts").alias("t"))
    b = e.where("event_type = 'purchase'").select(F.col("event_id").alias("b"), F.col("user_id").alias("u2"), F.col("ts").alias("t2"))
    return ev.run_available(a.join(b, F.expr("u = u2 AND t2 >= t AND t2 <= t + INTERVAL 1 HOUR")).select("a", "b"))


@query("stream_late_drop")
def stream_late_drop(spark, sf):
    """Windows of ten minutes over events of which some are two hours late, as appended after the watermark."""
    return _start(ev.run_available(ev.tumbling_counts(ev.stream_events(spark, sf, late_every=17), "10 minutes")))


@query("stream_incremental_cc", "WITH RECURSIVE e AS (SELECT x.user_id AS src, y.user_id AS dst FROM events x JOIN events y ON y.event_id = x.event_id + 1 WHERE x.event_type = 'error'), a AS (SELECT src, dst FROM e UNION SELECT dst, src FROM e), v AS (SELECT DISTINCT src AS id FROM a)" + COMPONENTS.format(arcs="a") + " SELECT id, label AS component FROM cc")
def stream_incremental_cc(spark, sf):
    """User pairs of consecutive events folded into the labels batch by batch."""
    state = ev.IncrementalComponents(spark)
    nxt = table(spark, sf, "events").select((F.col("event_id") - 1).alias("event_id"), F.col("user_id").alias("dst"))
    arcs = ev.stream_events(spark, sf).where("event_type = 'error'").join(nxt, "event_id").select(F.col("user_id").alias("src"), "dst")
    ev.run_available(arcs, each=state.fold)
    return state.labels.select("id", F.col("label").alias("component"))


@query("stream_online_ldg")
def stream_online_ldg(spark, sf):
    """Users placed on four workers as their hand-offs arrive: vertices for each worker."""
    n = table(spark, sf, "events").select("user_id").distinct().count()
    state = ev.OnlineGreedy(spark, 4, n / 4)
    nxt = table(spark, sf, "events").select((F.col("event_id") - 1).alias("event_id"), F.col("user_id").alias("dst"))
    arcs = ev.stream_events(spark, sf).join(nxt, "event_id").select(F.col("user_id").alias("src"), "dst")
    ev.run_available(arcs, each=state.place)
    return state.placed.groupBy("worker").agg(F.count("*").alias("vertices"))


@query("stream_mutation_log", """WITH RECURSIVE l AS (SELECT x.event_id AS no, x.user_id AS src, y.user_id AS dst, CASE WHEN x.event_type IN ('error', 'signup') THEN 'delete' ELSE 'add' END AS op FROM events x JOIN events y ON y.event_id = x.event_id + 1 WHERE x.user_id <> y.user_id AND (x.event_id % 7 = 0 OR x.event_type = 'error')),
 e AS (SELECT src, dst FROM (SELECT src, dst, max_by(op, no) AS op FROM l GROUP BY src, dst) WHERE op = 'add'), a AS (SELECT src, dst FROM e UNION SELECT dst, src FROM e), v AS (SELECT DISTINCT src AS id FROM a)""" + COMPONENTS.format(arcs="a") + " SELECT id, label AS component FROM cc")
def stream_mutation_log(spark, sf):
    """Hand-offs that add arcs and errors that delete them, applied batch by batch: components of the users that still have arcs."""
    log = ev.MutationLog(spark)
    nxt = table(spark, sf, "events").select((F.col("event_id") - 1).alias("event_id"), F.col("user_id").alias("dst"))
    rows = ev.stream_events(spark, sf).join(nxt, "event_id").where("user_id <> dst AND (event_id % 7 = 0 OR event_type = 'error')")
    entries = rows.select(F.col("event_id").alias("at"), F.when(F.col("event_type").isin("error", "signup"), "delete").otherwise("add").alias("op"), F.col("user_id").alias("src"), "dst")
    ev.run_available(entries, each=log.apply)
    alive = log.arcs.select(F.col("src").alias("id")).unionAll(log.arcs.select(F.col("dst").alias("id"))).distinct()
    return log.labels.labels.join(alive, "id", "left_semi").select("id", F.col("label").alias("component"))


@query("stream_memory_sink", "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def stream_memory_sink(spark, sf):
    """Counts of a stream in complete mode, kept by the memory sink: for results that fit the driver."""
    return ev.run_in_memory(ev.stream_events(spark, sf).groupBy("event_type").agg(F.count("*").alias("n")), "complete")
