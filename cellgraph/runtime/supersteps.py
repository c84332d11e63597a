"""Vertex mode and block mode: supersteps as joins and aggregates.

A program says in column expressions what a vertex (or a block, which is a vertex of the block graph) starts
with, what it sends along its arcs, how messages to one target are combined, and how the target changes.  Each
superstep joins the active frontier with the arcs, combines, joins the inbox with the state, and writes the new
state to the shared folder, so lineage ends there and a lost executor costs one step at most.

The arcs are dealt by source once, in a number of partitions that follows from their count, and kept; steps then
shuffle messages, not arcs.  A source with more arcs than ``HUB_ARCS`` is dealt in slices, and its frontier row is
copied once for each.  Partial aggregation is the sender-side combiner.

Expressions may use what a step knows of the whole run, as literal columns: ``_step``, ``_n`` (vertices),
``_active`` (active after the step before) and ``_agg_<name>`` for each aggregate of the step before.
"""

from __future__ import annotations

import json
import time
from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cellgraph.model import Graph
from cellgraph.runtime import offers as race
from cellgraph.runtime.staging import Scratch, drop_path, new_path, small_enough, stage

ARCS_IN_PARTITION = 2_000_000
#: Arcs of one source beyond which they are dealt in slices of so many.
HUB_ARCS = 250_000
#: States of more rows are kept as base and overlay.
REWRITE_ROWS = 1_000_000
#: Counts of an inbox over placed arcs: messages from other workers, and other workers that sent some.
ACROSS = ("_across", "_senders")
#: Inboxes of at most so many rows are broadcast to the state.
BROADCAST_ROWS = 200_000


@dataclass(frozen=True)
class VertexProgram:
    """``start`` gives (id, state columns, active); ``emit`` turns frontier rows joined with arcs (columns of both; the
    frontier's id is src) into a dst and payload columns; ``combine`` names aggregates over the payload; ``update``
    names new state columns over the old ones and the combined ones (null where nothing came); ``changed`` says who
    is active next.  ``aggregates`` run over the vertices that a step has written (all of them if ``all_receive``)
    and are known in the next step; ``finished(now, before)`` may end the run on the trace rows of two steps.
    ``offers`` says that the program is a race of offers, which a task can run by itself on a graph that it holds.
    """

    start: Callable[[DataFrame], DataFrame]
    emit: Callable[[DataFrame], DataFrame]
    combine: dict[str, Column]
    update: dict[str, Column]
    changed: Column
    aggregates: dict[str, Column] = field(default_factory=dict)
    finished: Callable[[dict, dict], bool] | None = None
    all_receive: bool = False
    offers: race.Offers | None = None


@dataclass(frozen=True)
class Mutation:
    """Changes at the boundary of a step: vertices (id, ...) and arcs (src, dst, ...) to add and to delete.

    Deleted vertices take their arcs with them; added ones start as the program says; both ends of an added arc
    are active in the next step.  What messages have done before is not undone.
    """

    add_vertices: DataFrame | None = None
    delete_vertices: DataFrame | None = None
    add_arcs: DataFrame | None = None
    delete_arcs: DataFrame | None = None


@dataclass
class RunResult:
    """``finished`` is false if the run met the step limit that was asked for while there was still work."""

    values: DataFrame
    steps: int
    trace: list[dict]
    seconds: dict[str, float] = field(default_factory=dict)
    finished: bool = True

    @property
    def messages(self) -> dict[str, int]:
        return {k: sum(r[k] for r in self.trace) for k in ("msgs_raw", "msgs_combined")}

    def step_table(self, spark: SparkSession) -> DataFrame:
        rows = [(r["step"], r["active"], r["msgs_raw"], r["msgs_combined"], float(r["seconds"])) for r in self.trace]
        return spark.createDataFrame(rows, "step int, active bigint, msgs_raw bigint, msgs_combined bigint, seconds double")

    def write(self, path: str, fmt: str = "parquet", mode: str = "overwrite") -> None:
        began = time.time()
        self.values.write.format(fmt).mode(mode).save(path)
        self.seconds["dump"] = time.time() - began


def arc_partitions(arcs: int, cores: int) -> int:
    return max(min(cores, -(-arcs // 50_000)), -(-arcs // ARCS_IN_PARTITION), 1)


class DealtArcs:
    """Arcs by source (and slice, for hubs) in a fixed number of partitions, kept in memory and on disk; the plan above is read again for lost ones."""

    def __init__(self, arcs: DataFrame, hub_arcs: int | None = None):
        self.spark, most = arcs.sparkSession, hub_arcs or HUB_ARCS
        self.placed = {"src_worker", "dst_worker"} <= set(arcs.columns)
        degrees = arcs.groupBy("src").agg(F.count("*").alias("_d"))
        self.count, largest = degrees.agg(F.coalesce(F.sum("_d"), F.lit(0)), F.coalesce(F.max("_d"), F.lit(0))).first()
        parts = arc_partitions(self.count, self.spark.sparkContext.defaultParallelism)
        self.hubs: DataFrame | None = None
        if largest > most:
            # At most count / most rows: the share of sources with so many arcs.
            self.hubs = stage(degrees.where(F.col("_d") > most).select("src", F.ceil(F.col("_d") / most).cast("int").alias("_slices")), "hubs")
            sliced = self._with_slices(arcs).withColumn("_slice", F.pmod(F.xxhash64("dst"), F.col("_slices")).cast("int")).drop("_slices")
            self.table = sliced.repartition(parts, "src", "_slice").persist()
        else:
            self.table = arcs.repartition(parts, "src").persist()

    def _with_slices(self, rows: DataFrame) -> DataFrame:
        near = F.broadcast(self.hubs) if small_enough(self.hubs, BROADCAST_ROWS) else self.hubs
        return rows.join(near, "src", "left").withColumn("_slices", F.coalesce("_slices", F.lit(1)))

    def met_by(self, frontier: DataFrame) -> DataFrame:
        """Rows of ``frontier`` (src, ...) joined with their arcs."""
        if self.hubs is None:
            return frontier.join(self.table, "src")
        copies = self._with_slices(frontier).withColumn("_slice", F.explode(F.sequence(F.lit(0), F.col("_slices") - 1))).drop("_slices")
        return copies.join(self.table, ["src", "_slice"]).drop("_slice")

    def free(self) -> None:
        self.table.unpersist()


class _Whole:
    """The state as one table that each step writes anew: for states up to REWRITE_ROWS, where a job costs more than the rows."""

    def __init__(self, state: DataFrame, columns: list[str], scratch: Scratch):
        self.table, self.columns, self.scratch = state, columns, scratch
        self.touched = state

    def step(self, program: VertexProgram, inbox: DataFrame, known: dict[str, Column]) -> DataFrame:
        met = self.table.select(*self.columns).join(inbox, F.col("id") == F.col("dst"), "left").withColumns(known)
        self.table = self.touched = self.scratch.stage(met.select(*_updated(program, self.columns, [c for c in inbox.columns if c in ACROSS])), "state")
        return self.table

    def values(self) -> DataFrame:
        return self.table.select(*self.columns)


class _Overlaid:
    """The state as a base table and an overlay of the vertices that mail has reached since the base was written.

    A step reads both, looks up the inbox's targets (broadcast if a count says that they are few), and writes those
    alone; once the overlay holds an eighth of the base, both become a new base.  So a step with a small frontier
    neither shuffles nor writes the whole state.
    """

    def __init__(self, state: DataFrame, columns: list[str], rows: int, scratch: Scratch):
        self.base, self.columns, self.rows, self.scratch = state, columns, rows, scratch
        self.overlay: DataFrame | None = None
        self.touched = state

    def _latest(self) -> DataFrame:
        base = self.base.select(*self.columns)
        if self.overlay is None:
            return base
        return base.join(self.overlay.select("id"), "id", "left_anti").unionByName(self.overlay.select(*self.columns))

    def step(self, program: VertexProgram, inbox: DataFrame, known: dict[str, Column]) -> DataFrame:
        inbox = self.scratch.stage(inbox, "inbox")
        few = small_enough(inbox, BROADCAST_ROWS)
        near = F.broadcast(inbox) if few else inbox
        rows = self.base.select(*self.columns, F.lit(0).alias("_age")).join(near, F.col("id") == F.col("dst"))
        if self.overlay is not None:
            newer = self.overlay.select(*self.columns, F.lit(1).alias("_age")).join(near, F.col("id") == F.col("dst"))
            rows = rows.unionByName(newer)
            last = rows.groupBy("id").agg(F.max_by(F.struct(*[c for c in rows.columns if c != "id"]), "_age").alias("_r"))
            rows = last.select("id", *[F.col("_r")[c].alias(c) for c in rows.columns if c not in ("id", "_age")])
        self.touched = self.scratch.stage(rows.withColumns(known).select(*_updated(program, self.columns, [c for c in inbox.columns if c in ACROSS])), "touched")
        kept = self.touched.select(*self.columns)
        if self.overlay is not None:
            kept = self.overlay.join(self.touched.select("id"), "id", "left_anti").unionByName(kept)
        self.overlay = self.scratch.stage(kept, "overlay")
        if self.overlay.count() * 8 > self.rows:
            self.base, self.overlay = self.scratch.stage(self._latest(), "base"), None
        return self.touched

    def values(self) -> DataFrame:
        return self._latest()


def _updated(program: VertexProgram, columns: list[str], more: list[str]) -> list[Column]:
    mail = F.col("dst").isNotNull()
    active = F.coalesce(program.changed & (mail | F.lit(program.all_receive)), F.lit(False))
    return [*[program.update.get(c, F.col(c)).alias(c) for c in columns], active.alias("active"), F.coalesce("_raw", F.lit(0)).alias("_raw"), mail.cast("int").alias("_got"), *map(F.col, more)]


def _mutated(graph: Graph, m: Mutation) -> Graph:
    """The graph after a mutation; a vertex or arc that is there already is not added again."""
    vertices, arcs = graph.vertices, graph.edges
    if m.delete_arcs is not None:
        arcs = arcs.join(m.delete_arcs.select("src", "dst").distinct(), ["src", "dst"], "left_anti").select(*arcs.columns)
    if m.add_arcs is not None:
        new = m.add_arcs.dropDuplicates(["src", "dst"]).join(arcs.select("src", "dst"), ["src", "dst"], "left_anti")
        arcs = arcs.unionByName(new.select(*arcs.columns))
    if m.add_vertices is not None:
        new = m.add_vertices.dropDuplicates(["id"]).join(vertices.select("id"), "id", "left_anti")
        vertices = vertices.unionByName(new, allowMissingColumns=True)
    if m.delete_vertices is not None:
        gone = m.delete_vertices.select("id").distinct()
        vertices = vertices.join(gone, "id", "left_anti").select(*vertices.columns)
        for end in ("src", "dst"):
            arcs = arcs.join(gone.withColumnRenamed("id", end), end, "left_anti").select(*graph.edges.columns)
    return replace(graph, vertices=stage(vertices, "vertices"), edges=stage(arcs, "arcs"))


def _carried(store, program: VertexProgram, graph: Graph, m: Mutation) -> DataFrame:
    """State rows (with active) of the vertices of the mutated graph; new arcs wake both ends."""
    awake = store.touched.where("active").select("id")
    if m.add_arcs is not None:
        awake = awake.unionAll(m.add_arcs.select(F.col("src").alias("id"))).unionAll(m.add_arcs.select(F.col("dst").alias("id")))
    old = store.values()
    new = graph.vertices.join(old.select("id"), "id", "left_anti").select(*graph.vertices.columns)
    awake = awake.distinct().withColumn("_awake", F.lit(True))
    kept = old.join(graph.vertices.select("id"), "id", "left_semi").withColumn("active", F.lit(False))
    rows = kept.unionByName(program.start(new).select(*kept.columns)).join(awake, "id", "left")
    return stage(rows.select(*old.columns, (F.col("active") | F.coalesce("_awake", F.lit(False))).alias("active")), "mutated")


def run_supersteps(
    graph: Graph,
    program: VertexProgram,
    *,
    max_steps: int | None = None,
    combiner: bool = True,
    pruned: bool = True,
    resume_from: str | None = None,
    checkpoint_to: str | None = None,
    checkpoint_every: int = 0,
    mutate: Callable[[dict], Mutation | None] | None = None,
    rewrite_rows: int | None = None,
    arcs: DealtArcs | None = None,
    task_arcs: int | None = None,
) -> RunResult:
    """Run to silence or to ``program.finished``.  ``max_steps`` is for those who want fewer: ``RunResult.finished`` says whether the run got to its end.

    ``combiner=False`` sends every message to its target before they are combined; ``pruned=False`` lets all
    vertices send in every step (the plain profile).  With ``checkpoint_every`` the state and its step go to
    ``checkpoint_to``; ``resume_from`` starts there.  ``mutate`` gets the trace row of each step and may return a
    ``Mutation``.  Arcs with src_worker and dst_worker (``placement.placed_graph``) make the trace count the messages
    between workers, as sent and as combined by the sending worker.  ``arcs`` are dealt arcs of an earlier run on the same graph; targets that are no vertices of
    this run get no mail.

    A race of offers takes all its steps in one task if that holds the graph (``task_arcs`` arcs and as many
    vertices, ``offers.TASK_ARCS`` unless given; 0 for none), with the same values and trace, unless the caller asks for
    something that is between steps.
    """
    began = time.time()
    spark = graph.vertices.sparkSession
    own = arcs is None
    scratch = Scratch(spark)
    step, trace, done = 0, [], False
    before: dict = {}
    if resume_from is not None:
        state = spark.read.parquet(f"{resume_from}/state")
        manifest = json.loads(spark.read.text(f"{resume_from}/manifest").first()[0])
        step, before, done = manifest["step"], manifest["last"], manifest["done"]
    else:
        state = stage(program.start(graph.vertices), "start")
    columns = [c for c in state.columns if c not in ("active", "_raw", "_got", *ACROSS)]
    most = REWRITE_ROWS if rewrite_rows is None else rewrite_rows

    def kept(rows: DataFrame):
        nonlocal n
        n = rows.count()
        whole = program.all_receive or not pruned or n <= most
        return _Whole(rows, columns, scratch) if whole else _Overlaid(rows, columns, n, scratch)

    n = 0
    store = kept(state)
    plain = own and combiner and pruned and not (resume_from or checkpoint_every or mutate or program.aggregates or program.finished)
    most = race.TASK_ARCS if task_arcs is None else task_arcs
    plain = plain and rewrite_rows is None and not {"src_worker", "dst_worker"} <= set(graph.edges.columns)
    if plain and program.offers and set(columns) <= {"id", program.offers.value, program.offers.sender} and 0 < n <= most:
        graph = replace(graph, edges=stage(graph.edges, "arcs", path := new_path(spark, "arcs")))
        cost = [] if program.offers.cost is None else [program.offers.cost.alias("cost")]
        lean = graph.edges.select("src", "dst", *cost)
        if race.fits_task(state, n, lean, program.offers, most):
            loaded = time.time()
            values, trace, done = race.run_in_task(state, lean, program.offers, max_steps)
            drop_path(spark, path)
            return RunResult(values.select(*columns), len(trace), [r | {"n": n} for r in trace], {"load": loaded - began, "compute": time.time() - loaded}, done)
    arcs = DealtArcs(graph.edges) if own else arcs
    if not before:
        first = state.agg(F.count_if("active").alias("active"), *[c.alias(k) for k, c in program.aggregates.items()]).first()
        before = {"step": 0, **first.asDict()}
    loaded = time.time()
    try:
        while not done and (max_steps is None or step < max_steps):
            t = time.time()
            step += 1
            known = {"_step": F.lit(step), "_n": F.lit(n).cast("long"), "_active": F.lit(before["active"]).cast("long"), **{f"_agg_{k}": F.lit(before[k]) for k in program.aggregates}}
            frontier = store.touched.where("active") if pruned else store.values()
            met = arcs.met_by(frontier.select(F.col("id").alias("src"), *[c for c in columns if c != "id"])).withColumns(known)
            if arcs.placed:  # the workers of both ends travel with the target, and programs pass that on as it is
                sent = program.emit(met.withColumn("dst", F.struct("dst", "src_worker", "dst_worker")))
                sent = sent.withColumns({"_from": F.when(F.col("dst.src_worker") != F.col("dst.dst_worker"), F.col("dst.src_worker")), "dst": F.col("dst.dst")})
            else:
                sent = program.emit(met)
            if not combiner:
                sent = sent.repartition("dst")
            across = {"_across": F.count("_from"), "_senders": F.count_distinct("_from")} if arcs.placed else {}
            inbox = sent.groupBy("dst").agg(F.count("*").alias("_raw"), *[c.alias(k) for k, c in (program.combine | across).items()])
            written = store.step(program, inbox, known)
            crossed = [F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in across]
            got = written.agg(F.count_if("active").alias("active"), F.sum("_raw").alias("raw"), F.sum("_got").alias("got"), *crossed, *[c.alias(k) for k, c in program.aggregates.items()]).first()
            now = {"step": step, "active": got["active"], "msgs_raw": got["raw"] or 0, "msgs_combined": (got["got"] if combiner else got["raw"]) or 0} | {k: got[k] for k in program.aggregates}
            if across:
                now |= {"across_raw": got["_across"], "across_combined": got["_senders"]}
            change = mutate(now) if mutate is not None else None
            if change is not None:
                graph = _mutated(graph, change)
                state = _carried(store, program, graph, change)
                if own:
                    arcs.free()
                arcs, own = DealtArcs(graph.edges), True
                store = kept(state)
                now["active"] = state.where("active").count()
            done = program.finished(now, before) if program.finished else not now["active"]
            trace.append(now | {"n": n, "seconds": time.time() - t})
            before = now
            if checkpoint_every and step % checkpoint_every == 0:
                _save(store, checkpoint_to, {"step": step, "last": before, "done": done})
    finally:
        if own:
            arcs.free()
    return RunResult(store.values(), step, trace, {"load": loaded - began, "compute": time.time() - loaded}, done)


def _save(store, path: str, manifest: dict) -> None:
    """State, then the manifest that makes it count."""
    flags = store.touched.where("active").select("id", "active")
    spark = flags.sparkSession
    store.values().join(flags, "id", "left").withColumn("active", F.coalesce("active", F.lit(False))).write.mode("overwrite").parquet(f"{path}/state")
    spark.range(1).select(F.lit(json.dumps(manifest))).write.mode("overwrite").text(f"{path}/manifest")
