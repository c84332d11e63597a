"""What the block methods are compared with: gather-apply-scatter, whole partitions, streaming greedy, coarsening, multilevel."""

from __future__ import annotations

import time
from collections import deque
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from cellgraph.model import Blocks, Graph
from cellgraph.operators.partition import hash_placement
from cellgraph.operators.recode import recode_ids
from cellgraph.runtime.hybrid import HybridProgram, block_store, bounded_blocks, run_hybrid, take_less
from cellgraph.runtime.staging import Scratch, stage
from cellgraph.runtime.supersteps import DealtArcs, RunResult


@dataclass(frozen=True)
class GasProgram:
    """``start`` the first value of a vertex, ``gather`` an aggregate over (value of the in-neighbour, columns of the arc), ``merge`` the
    aggregate of its parts, ``apply`` (old value, gathered or null) to the new value; ``moved`` (old, new) says
    whether out-neighbours are signalled, ``asks`` who gathers first (all unless given).
    """

    start: Column
    gather: Column
    merge: Callable[[str], Column]
    apply: Callable[[Column, Column], Column]
    moved: Callable[[Column, Column], Column] = lambda old, new: ~new.eqNullSafe(old)
    asks: Column | None = None


def run_gas(graph: Graph, program: GasProgram, salt: int = 8, max_steps: int | None = None) -> RunResult:
    """Signalled vertices gather over all in-arcs (two stages, salted by source, so a hub's arcs meet in parts), apply, and signal their out-neighbours when changed."""
    began = time.time()
    arcs, scratch = DealtArcs(graph.edges), Scratch(graph.vertices.sparkSession)
    state = stage(graph.vertices.select("*", program.start.alias("value")).select("id", "value", (F.lit(True) if program.asks is None else program.asks).alias("signalled")), "gas")
    trace, step, done, loaded = [], 0, False, time.time()
    try:
        while not done and (max_steps is None or step < max_steps):
            t, step = time.time(), step + 1
            wanted = state.where("signalled").select(F.col("id").alias("dst"))
            parts = arcs.met_by(state.select(F.col("id").alias("src"), "value")).join(wanted, "dst", "left_semi")
            parts = parts.groupBy("dst", F.pmod(F.xxhash64("src"), F.lit(salt)).alias("salt")).agg(F.count("*").alias("raw"), program.gather.alias("part"))
            got = parts.groupBy("dst").agg(F.sum("raw").alias("raw"), program.merge("part").alias("got"))
            new = F.when(F.col("signalled"), program.apply(F.col("value"), F.col("got"))).otherwise(F.col("value"))
            changed = F.coalesce(program.moved(F.col("value"), new), ~new.eqNullSafe(F.col("value")))
            state = scratch.stage(state.join(got, F.col("id") == F.col("dst"), "left").select("id", new.alias("value"), changed.alias("changed"), F.coalesce("raw", F.lit(0)).alias("raw")), "gas-applied")
            moved, raw, combined = state.agg(F.count_if("changed"), F.sum("raw"), F.count_if(F.col("raw") > 0)).first()
            done = not moved
            if moved:
                told = arcs.met_by(state.where("changed").select(F.col("id").alias("src"))).select(F.col("dst").alias("id")).distinct().withColumn("signalled", F.lit(True))
                state = scratch.stage(state.select("id", "value").join(told, "id", "left").withColumn("signalled", F.coalesce("signalled", F.lit(False))), "gas")
            trace.append({"step": step, "active": moved, "msgs_raw": raw or 0, "msgs_combined": combined, "seconds": time.time() - t})
    finally:
        arcs.free()
    return RunResult(state.select("id", "value"), step, trace, {"load": loaded - began, "compute": time.time() - loaded}, done)


def gas_components() -> GasProgram:
    return GasProgram(F.col("id"), F.min("value"), F.min, lambda old, got: F.least(old, F.coalesce(got, old)))


def gas_distances(source: int, weight: Column) -> GasProgram:
    """Shortest distances (null where the source does not reach)."""
    first = F.when(F.col("id") == source, 0.0)
    return GasProgram(first, F.min(F.col("value") + weight), F.min, lambda old, got: F.least(old, got))


def gas_rank(n: int, tol: float) -> GasProgram:
    """Rank without the mass of sinks: value is the rank, shares need 1 / out-degree as ``w`` on the arcs; a vertex signals while it moves by tol / n or more."""
    new = lambda old, got: F.lit(0.15 / n) + 0.85 * F.coalesce(got, F.lit(0.0))
    return GasProgram(F.lit(1.0 / n), F.sum(F.col("value") * F.col("w")), F.sum, new, lambda old, new: F.abs(new - old) >= tol / n)


def run_partition_centric(graph: Graph, program: HybridProgram, seeds: Callable[[DataFrame], DataFrame], k: int, weight: str | None = None) -> RunResult:
    """Sequential work inside whole hash partitions (not connected ones), vertex messages between them, no block mode.

    A partition is a row that a task must hold: those of too many arcs are cut, so ``k`` is the least number of them.
    """
    assign = hash_placement(graph.vertices, k, portable=True).select("id", F.col("worker").cast("long").alias("block"))
    blocks = bounded_blocks(graph, Blocks(assign))
    return run_hybrid(block_store(graph, blocks.assign, weight), program, seeds(blocks.assign))


def least_label_inside() -> HybridProgram:
    """Min-label inside a partition: vertices that got a lower label pass it on until nothing changes."""

    def spread(block, active: list[int]) -> list[tuple]:
        work, out = active, {}
        while work:
            following = []
            for i in work:
                label = block.a[i]
                for e in range(block.ptr[i], block.ptr[i + 1]):
                    j = block.to[e]
                    if j < 0:
                        key = block.dst[e], block.owner[e]
                        if label < out.get(key, float("inf")):
                            out[key] = label
                    elif label < block.a[j]:
                        block.a[j] = label
                        following.append(j)
            work = following
        return [(v, o, label, 0) for (v, o), label in out.items()]

    return HybridProgram(take_less, spread)


def _adjacency(graph: Graph, order: str = "id") -> DataFrame:
    arcs = graph.undirected().edges.where("src <> dst").groupBy(F.col("src").alias("id")).agg(F.collect_list("dst").alias("near"))
    return graph.vertices.select("id").join(arcs, "id", "left").orderBy(order)


def ldg_partition(graph: Graph, k: int, capacity_slack: float = 1.0, max_arcs: int = 10_000_000) -> Blocks:
    """Streaming greedy: vertices in id order go to the partition that holds most of their placed neighbours, damped by how full it is.

    One pass over a stream of rows on the driver, as the method is sequential; refused above ``max_arcs``.
    ``cellgraph.streaming.events.OnlineGreedy`` is the form for larger graphs, over micro-batches.
    """
    arcs = graph.undirected().edges.count()
    if arcs > max_arcs:
        raise ValueError("too many arcs for the sequential pass; use the micro-batch form")
    n = graph.vertices.count()
    capacity = max(1.0, capacity_slack * n / k)
    place, loads, rows = {}, [0] * k, []
    for r in _adjacency(graph).toLocalIterator():
        held = [0] * k
        for v in r["near"] or ():
            if v in place:
                held[place[v]] += 1
        best = max(range(k), key=lambda w: (held[w] * (1 - loads[w] / capacity), -loads[w], -w))
        place[r["id"]] = best
        loads[best] += 1
        rows.append((r["id"], best))
    return Blocks(graph.vertices.sparkSession.createDataFrame(rows, "id bigint, block bigint"))


def multilevel_partition(graph: Graph, k: int, max_arcs: int = 2_000_000) -> Blocks:
    """Parts of about equal size with few arcs between them: the graph is coarsened level by level along heavy arcs, the
    smallest level is bisected again and again, and on the way back each level moves vertices that lower the cut.

    All on the driver, as the method is sequential; refused above ``max_arcs``.
    """
    arcs = graph.undirected().edges.where("src <> dst")
    n = arcs.count()
    if n > max_arcs:
        raise ValueError(f"{n} arcs do not fit the memory bound of {max_arcs}")
    weighted = arcs.select("src", "dst", (F.col("weight") if "weight" in arcs.columns else F.lit(1)).cast("double").alias("w"))
    size = {r[0]: r[1] for r in (graph.vertices.select("id", "size") if "size" in graph.vertices.columns else graph.vertices.select("id", F.lit(1).alias("size"))).collect()}
    near: dict[int, dict[int, float]] = {v: {} for v in size}
    for s, d, w in sorted(weighted.collect()):
        near[s][d] = near[s].get(d, 0.0) + w
    levels = []
    while len(size) > max(64, 16 * k):
        up = _heavy_matching(near, size)
        smaller = {}
        for v, n in size.items():
            smaller[up[v]] = smaller.get(up[v], 0) + n
        if len(smaller) > 0.95 * len(size):
            break
        links: dict[int, dict[int, float]] = {v: {} for v in smaller}
        for v, others in near.items():
            for x, w in others.items():
                if up[v] != up[x]:
                    links[up[v]][up[x]] = links[up[v]].get(up[x], 0.0) + w
        levels.append((near, size, up))
        near, size = links, smaller
    part = _bisect(sorted(size), near, size, k, 0)
    for near, size, up in reversed(levels):
        part = _refined({v: part[up[v]] for v in size}, near, size, k)
    return Blocks(graph.vertices.sparkSession.createDataFrame(sorted(part.items()), "id bigint, block bigint"))


def _heavy_matching(near: dict, size: dict) -> dict[int, int]:
    """Each vertex, the lightest first, with its heaviest free neighbour; both are named by the smaller id."""
    up: dict[int, int] = {}
    for v in sorted(size, key=lambda v: (size[v], v)):
        if v not in up:
            free = [(w, -x) for x, w in near[v].items() if x not in up]
            mate = -max(free)[1] if free else v
            up[v] = up[mate] = min(v, mate)
    return up


def _refined(part: dict[int, int], near: dict, size: dict, k: int, rounds: int = 4) -> dict[int, int]:
    """Boundary vertices move to the part they have most weight with, while that lowers the cut and no part gets over 5 % too large."""
    load = [0] * k
    for v, p in part.items():
        load[p] += size[v]
    most = 1.05 * sum(load) / k
    for _ in range(rounds):
        moved = 0
        for v in sorted(near):
            pull: dict[int, float] = {}
            for x, w in near[v].items():
                pull[part[x]] = pull.get(part[x], 0.0) + w
            own = part[v]
            fits = [(w, -p) for p, w in pull.items() if p != own and load[p] + size[v] <= most]
            if fits and max(fits)[0] > pull.get(own, 0.0):
                to = -max(fits)[1]
                part[v] = to
                load[own] -= size[v]
                load[to] += size[v]
                moved += 1
        if not moved:
            break
    return part


def _bisect(ids: list[int], near: dict, size: dict, k: int, first: int) -> dict[int, int]:
    """Halves grown by breadth-first search and refined, again and again."""
    if k == 1 or len(ids) <= 1:
        return dict.fromkeys(ids, first)
    inside, goal = set(ids), sum(size[v] for v in ids) * (k // 2) / k
    half: set[int] = set()
    load, queue, starts = 0, deque(), iter(ids)
    while load < goal:
        if not queue:
            v = next((x for x in starts if x not in half), None)
            if v is None:
                break
            queue.append(v)
        v = queue.popleft()
        if v not in half:
            half.add(v)
            load += size[v]
            queue.extend(sorted(x for x in near[v] if x in inside and x not in half))
    own = {v: {x: w for x, w in near[v].items() if x in inside} for v in ids}
    if k == 2:
        sides = _refined({v: int(v not in half) for v in ids}, own, size, 2)
        half = {v for v in ids if not sides[v]}
    left, right = [v for v in ids if v in half], [v for v in ids if v not in half]
    return _bisect(left, near, size, k // 2, first) | _bisect(right, near, size, k - k // 2, first + k // 2)


@dataclass(frozen=True)
class Coarsened:
    """``blocks`` (whose ``seconds`` are those of the four phases), the log of the coarsening, and ``ids`` (id, new_id): dense, part by part."""

    blocks: Blocks
    log: list[dict]
    ids: DataFrame


def coarsen_partition(graph: Graph, k: int, target: int = 2000) -> Coarsened:
    """Coarsen by matching along the heaviest arcs, partition the small graph on the driver, carry the parts back, number ids densely.

    A vertex proposes to its heaviest neighbour (the least of equals); mutual proposals merge, and so does a
    vertex whose choice is taken, with the one it chose, on the next round.  Rounds end at ``target`` vertices or
    when one takes less than a fiftieth away.
    """
    clock = [time.time()]
    scratch = Scratch(graph.vertices.sparkSession)
    up = stage(graph.vertices.select("id", F.col("id").alias("super")), "coarse-ids")
    arcs = stage(graph.undirected().edges.where("src <> dst").groupBy("src", "dst").agg(F.count("*").cast("double").alias("w")), "coarse-links")
    log, n = [], up.count()
    while n > target:
        choice = arcs.groupBy("src").agg(F.max_by("dst", F.struct("w", -F.col("dst"))).alias("to"))
        mutual = choice.alias("a").join(choice.alias("b"), (F.col("a.to") == F.col("b.src")) & (F.col("b.to") == F.col("a.src"))).select(F.col("a.src").alias("old"), F.least("a.src", "a.to").alias("new"))
        heads = mutual.select(F.col("old").alias("to"), F.col("new").alias("head"))
        followers = choice.join(mutual.select(F.col("old").alias("src")), "src", "left_anti").join(heads, "to").select(F.col("src").alias("old"), F.col("head").alias("new"))
        merged = scratch.stage(mutual.unionAll(followers), "coarse-map")
        ends = lambda c: merged.select(F.col("old").alias(c), F.col("new").alias(f"_{c}"))  # noqa: B023, E731
        arcs = scratch.stage(arcs.join(ends("src"), "src", "left").join(ends("dst"), "dst", "left").select(F.coalesce("_src", "src").alias("src"), F.coalesce("_dst", "dst").alias("dst"), "w").where("src <> dst").groupBy("src", "dst").agg(F.sum("w").alias("w")), "coarse-arcs")
        up = scratch.stage(up.join(merged, up["super"] == merged["old"], "left").select("id", F.coalesce("new", "super").alias("super")), "coarse")
        now = up.select("super").distinct().count()
        log.append({"vertices": n, "left": now})
        if now > 0.98 * n:
            break
        n = now
    clock.append(time.time())
    small = Graph(up.groupBy(F.col("super").alias("id")).agg(F.count("*").alias("size")), arcs.withColumnRenamed("w", "weight"))
    parts = stage(multilevel_partition(small, k).assign, "coarse-parts")
    clock.append(time.time())
    assign = stage(up.join(parts.select(F.col("id").alias("super"), "block"), "super").select("id", "block"), "coarse-blocks")
    clock.append(time.time())
    order = assign.select("id", F.struct("block", "id").alias("_o"))
    ids = stage(recode_ids(order, "_o", "new_id").select(F.col("_o.id").alias("id"), "new_id"), "coarse-recoded")
    clock.append(time.time())
    names = ("coarsen", "partition", "uncoarsen", "recode")
    return Coarsened(Blocks(assign, seconds=tuple((k, b - a) for k, a, b in zip(names, clock, clock[1:], strict=False))), log, ids)


def recoded(graph: Graph) -> Graph:
    """The graph with dense ids in id order: two joins of all arcs, which localised arcs do without."""
    ids = stage(recode_ids(graph.vertices, "id", "n"), "recode-ids")
    arcs = graph.edges.join(ids.select(F.col("id").alias("src"), F.col("n").alias("_s")), "src").join(ids.select(F.col("id").alias("dst"), F.col("n").alias("_d")), "dst")
    return Graph(ids.select(F.col("n").alias("id")), arcs.select(F.col("_s").alias("src"), F.col("_d").alias("dst")), graph.directed)


def hub_sums(arcs: DataFrame, key: str, value: Column, salt: int = 16) -> DataFrame:
    """(key, total): a sum in two stages, the first salted, for keys that hold a large share of the rows."""
    parts = arcs.groupBy(key, F.pmod(F.xxhash64(*[c for c in arcs.columns if c != key]), F.lit(salt)).alias("_salt")).agg(F.sum(value).alias("_part"))
    return parts.groupBy(key).agg(F.sum("_part").alias("total"))


def ranked(df: DataFrame, by: str, n: int, *order: Column) -> DataFrame:
    """The first ``n`` rows of each ``by`` in the order given."""
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(by).orderBy(*order))).where(F.col("rank") <= n)
