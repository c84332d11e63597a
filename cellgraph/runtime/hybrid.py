"""Hybrid mode: the vertices of a woken block take their messages, then the block drains its own work in memory and sends across its border.

A block is one row: its vertex ids, and its arcs by source as flat arrays.  The rows are dealt by block once,
sorted and kept; in a step the messages are dealt the same way, so neither blocks nor states are shuffled.  A step
runs the two phases of the program on the woken blocks over Arrow batches and writes their new states and
outboxes.  States are a kept base and a short chain of what the last steps wrote; the chain is joined to one table
after ``CHAIN`` steps, and to a new base once it holds half of the blocks.  Folders that nothing reads are deleted.

``bounded_blocks`` cuts blocks of more than ``BLOCK_ARCS`` arcs, so a row fits a task whatever the partitioner gave.
A store that a task holds as a whole (``TASK_ROWS``) is run there, step by step, as a job a step costs more than its messages.
"""

from __future__ import annotations

import heapq
import json
import struct
import time
from bisect import bisect_left
from collections import defaultdict
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cellgraph.model import Blocks, Graph
from cellgraph.operators.components import route
from cellgraph.runtime.staging import drop_path, new_path, stage
from cellgraph.runtime.supersteps import RunResult, arc_partitions

OUTBOX = "array<struct<dst:bigint,dst_block:bigint,a:double,b:bigint>>"
#: Arcs of a block, at most.
BLOCK_ARCS = 5_000_000
#: Vertices and arcs of a store, and its blocks, that a task holds.
TASK_ROWS = 5_000_000
TASK_BLOCKS = 50_000
#: A run has few seeds if it has so many times the vertices.
FEW = 8
#: Blocks in an Arrow batch, at most.
BATCH_BLOCKS = 256
#: Rows of a batch that the task of a whole store gives.
BATCH_ROWS = 100_000
#: Steps whose states are read one by one before they are joined to one table.
CHAIN = 4


class Block:
    """One block in memory: ids, states a and b, arcs of local vertex i at ptr[i]:ptr[i + 1], inbox by local vertex.

    ``to`` is the local target of an arc, or -1 where it leaves the block.  ``step`` and ``total`` (the aggregate of
    the step before) are what a block knows of the run.
    """

    __slots__ = ("a", "b", "dst", "extra", "ids", "inbox", "kind", "owner", "ptr", "step", "to", "total", "w")

    def __init__(self, ids, a, b, src, dst, owner, w, kind, inbox, block, step=0, total=0.0):
        self.ids, self.a, self.b, self.extra = ids.tolist(), a.tolist(), b.tolist(), None
        self.ptr = np.searchsorted(src, np.append(ids, np.iinfo(np.int64).max)).tolist()
        if len(ids):
            place = np.minimum(np.searchsorted(ids, dst), len(ids) - 1)
            self.to = np.where((owner == block) & (ids[place] == dst), place, -1).tolist()
        else:
            self.to = []
        self.dst, self.owner, self.w, self.kind = dst.tolist(), owner.tolist(), w.tolist(), kind.tolist()
        at, x, y = inbox
        self.inbox = list(zip(np.searchsorted(ids, at).tolist(), x.tolist(), y.tolist(), strict=True))
        self.step, self.total = step, total


@dataclass(frozen=True)
class HybridProgram:
    """``vertex(block)`` lets vertices take their messages and gives the active ones; ``block(block, active)`` works inside and gives
    the outbox (dst, its block, a, b).  ``best`` combines offers ('min' of (a, b), 'sum' of a, 'or' of b).

    ``partial`` is summed over the woken blocks of a step; every block knows the sum in the next step, and
    ``halt(sum)`` may end the run.
    """

    vertex: Callable[[Block], list[int]]
    block: Callable[[Block, list[int]], list[tuple]]
    best: str = "min"
    first_a: float = float("inf")
    first_b: int = -1
    partial: Callable[[Block], float] | None = None
    halt: Callable[[float], bool] | None = None


def take_less(block: Block) -> list[int]:
    """Vertices that got a strictly better (a, b) take it."""
    took = []
    for i, d, p in block.inbox:
        if d < block.a[i]:
            block.a[i], block.b[i] = d, p
            took.append(i)
    return took


def relax_inside(block: Block, active: list[int]) -> list[tuple]:
    """Shortest paths inside a block from the active vertices; offers for arcs that leave it."""
    a, b, ids, ptr, to, dst, w, owner = block.a, block.b, block.ids, block.ptr, block.to, block.dst, block.w, block.owner
    out: dict[int, tuple] = {}
    heap = [(a[i], i) for i in active]
    heapq.heapify(heap)
    while heap:
        d, i = heapq.heappop(heap)
        if d > a[i]:
            continue
        for e in range(ptr[i], ptr[i + 1]):
            offer, j = d + w[e], to[e]
            if j < 0:
                v = dst[e]
                if v not in out or offer < out[v][0]:
                    out[v] = (offer, ids[i], owner[e])
            elif offer < a[j]:
                a[j], b[j] = offer, ids[i]
                heapq.heappush(heap, (offer, j))
    return [(v, o, x, y) for v, (x, y, o) in out.items()]


def shortest_inside() -> HybridProgram:
    return HybridProgram(take_less, relax_inside)


def take_tags(block: Block) -> list[int]:
    """Vertices without a tag take the one that came, and are active."""
    took = []
    for i, _, tag in block.inbox:
        if block.b[i] == 0:
            took.append(i)
        block.b[i] |= tag
    return took


def spread_tags(block: Block, active: list[int]) -> list[tuple]:
    """Two-way tags inside a block: 2 came from the source along arcs, 1 from the target against them, 3 both.

    An arc is stored twice, with kind 2 as it runs and kind 1 against it, so one walk serves both directions.
    """
    queue, out = [(i, block.b[i]) for i in active], defaultdict(int)
    for i, tag in queue:
        for e in range(block.ptr[i], block.ptr[i + 1]):
            k, j = block.kind[e], block.to[e]
            if tag & k:
                if j < 0:
                    out[block.dst[e], block.owner[e]] |= k
                else:
                    old = block.b[j]
                    block.b[j] = old | k
                    if old == 0:
                        queue.append((j, k))
    return [(v, o, 0.0, tag) for (v, o), tag in out.items()]


def two_way_inside() -> HybridProgram:
    """Ends once a vertex of a woken block bears both tags."""
    return HybridProgram(take_tags, spread_tags, "or", 0.0, 0, lambda block: float(sum(t == 3 for t in block.b)), lambda met: met > 0)


def drain_inside(damping: float, least: float) -> HybridProgram:
    """Accumulative rank: arcs carry 1 / out-degree; mass is pushed while a vertex has at least ``least`` of it.

    a is the value with what is still pending, b the bits of the pending part, which goes on when more comes.
    """

    def take(block: Block) -> list[int]:
        pending = block.extra = defaultdict(float)
        for i, bits in enumerate(block.b):
            if bits:
                pending[i] = struct.unpack("<d", struct.pack("<q", bits))[0]
                block.a[i] -= pending[i]
        for i, m, _ in block.inbox:
            pending[i] += m
        return sorted(i for i, m in pending.items() if m >= least)

    def push(block: Block, active: list[int]) -> list[tuple]:
        pending, out, work = block.extra, defaultdict(float), active
        while work:
            following = set()
            for i in work:
                m = pending.pop(i, 0.0)
                block.a[i] += m
                for e in range(block.ptr[i], block.ptr[i + 1]):
                    j, share = block.to[e], damping * m * block.w[e]
                    if j < 0:
                        out[block.dst[e], block.owner[e]] += share
                    else:
                        pending[j] += share
                        if pending[j] >= least:
                            following.add(j)
            work = sorted(following)
        block.b = [0] * len(block.ids)
        for i, m in pending.items():
            block.a[i] += m
            block.b[i] = struct.unpack("<q", struct.pack("<d", m))[0]
        return [(v, o, m, 0) for (v, o), m in out.items() if m > 0]

    return HybridProgram(take, push, "sum", 0.0, 0)


def bounded_blocks(graph: Graph, blocks: Blocks, most: int = BLOCK_ARCS) -> Blocks:
    """The blocks with those of more than ``most`` arcs cut by a hash of the vertex, all named by their least vertex; as given if none is.

    Programs of hybrid mode are right on any blocks; a cut block sends messages where it worked inside before.
    """
    arcs = blocks.assign.join(graph.edges.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("_d")), "id")
    big = stage(arcs.groupBy("block").agg(F.sum("_d").alias("_d")).where(F.col("_d") > most).select("block", F.ceil(F.col("_d") / most).cast("int").alias("_parts")), "big-blocks")
    if big.isEmpty():
        return blocks
    cut = blocks.assign.join(big, "block", "left").select("id", "block", F.pmod(F.xxhash64("id"), F.coalesce("_parts", F.lit(1))).alias("_piece"))
    names = cut.groupBy("block", "_piece").agg(F.min("id").alias("_name"))
    return Blocks(stage(cut.join(names, ["block", "_piece"]).select("id", F.col("_name").alias("block")), "bounded"))


def block_store(graph: Graph, assign: DataFrame, weight: str | None = None, two_way: bool = False, most: int = BLOCK_ARCS) -> DataFrame:
    """One row a block: block, ids, and its arcs by source in src, dst, owner (the target's block), w, kind.

    Refused if a block has more arcs than a row should hold (twice ``most``, for the slack of a cut by hash).
    """
    routed = route(graph, assign)
    w = (F.col(weight) if weight else F.lit(1.0)).cast("double").alias("w")
    arcs = routed.select("src_block", "src", "dst", F.col("dst_block").alias("owner"), w, F.lit(2).alias("kind"))
    if two_way:
        arcs = arcs.unionAll(routed.select(F.col("dst_block").alias("src_block"), F.col("dst").alias("src"), F.col("src").alias("dst"), F.col("src_block").alias("owner"), w, F.lit(1).alias("kind")))
    arcs = stage(arcs, "block-arcs")
    largest = arcs.groupBy("src_block").count().agg(F.max("count")).first()[0] or 0
    if largest > 2 * most:
        raise ValueError(f"a block has {largest} arcs; bounded_blocks() cuts blocks, and vertex mode deals the arcs of a single large vertex in slices")
    lists = arcs.groupBy(F.col("src_block").alias("block")).agg(F.array_sort(F.collect_list(F.struct("src", "dst", "owner", "w", "kind"))).alias("arcs"))
    ids = assign.groupBy("block").agg(F.array_sort(F.collect_list("id")).alias("ids"))
    empty = F.lit([]).cast("array<struct<src:bigint,dst:bigint,owner:bigint,w:double,kind:int>>")
    rows = ids.join(lists, "block", "left").withColumn("arcs", F.coalesce("arcs", empty))
    return stage(rows.select("block", "ids", *[F.col(f"arcs.{c}").alias(c) for c in ("src", "dst", "owner", "w", "kind")]), "blocks")


def _rows(column) -> Callable[[int], np.ndarray]:
    """Row -> numpy array of a list column; None where it is null."""
    offsets, values, valid = column.offsets.to_numpy(), column.values.to_numpy(zero_copy_only=False), column.is_valid().to_numpy(zero_copy_only=False)
    return lambda i: values[offsets[i] : offsets[i + 1]] if valid[i] else None


def _mapped(program: HybridProgram, step: int, total: float):
    import pyarrow as pa

    def lists(rows: list[list], kind) -> pa.ListArray:
        offsets = np.cumsum([0, *map(len, rows)])
        return pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array([x for r in rows for x in r], kind))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            col = {name: _rows(batch.column(name)) for name in ("ids", "src", "dst", "owner", "w", "kind", "a", "b", "to", "x", "y")}
            names, out_rows = batch.column("block").to_pylist(), []
            states_a, states_b, active, partial = [], [], [], []
            for i, name in enumerate(names):
                ids, a, b = col["ids"](i), col["a"](i), col["b"](i)
                if a is None:
                    a, b = np.full(len(ids), program.first_a), np.full(len(ids), program.first_b, np.int64)
                block = Block(ids, a, b, *[col[c](i) for c in ("src", "dst", "owner", "w", "kind")], [col[c](i) for c in ("to", "x", "y")], name, step, total)
                woken = program.vertex(block)
                out_rows.append(program.block(block, woken))
                states_a.append(block.a)
                states_b.append(block.b)
                active.append(len(woken))
                partial.append(float(program.partial(block)) if program.partial else 0.0)
            out = [m for r in out_rows for m in r]
            parts = [pa.array([m[k] for m in out], t) for k, t in enumerate((pa.int64(), pa.int64(), pa.float64(), pa.int64()))]
            offsets = pa.array(np.cumsum([0, *map(len, out_rows)]), pa.int32())
            outbox = pa.ListArray.from_arrays(offsets, pa.StructArray.from_arrays(parts, ["dst", "dst_block", "a", "b"]))
            yield pa.RecordBatch.from_arrays(
                [batch.column("block"), lists(states_a, pa.float64()), lists(states_b, pa.int64()), outbox, batch.column("raw"), pa.array([len(col["to"](i)) for i in range(len(names))], pa.int64()), pa.array(active, pa.int64()), pa.array(partial, pa.float64())],
                ["block", "a", "b", "out", "raw", "combined", "active", "partial"],
            )

    return run


BLOCK_COLUMNS = ("ids", "src", "dst", "owner", "w", "kind")
#: What the task of a whole store gives: values, and behind them a row a step, whose ``id`` is null.
ALONE = "id bigint, block bigint, a double, b bigint, step int, active bigint, vertices bigint, raw bigint, combined bigint, total double, ended boolean, seconds double"


def _better(best: str) -> Callable[[tuple, tuple], tuple]:
    """Two (a, b) for one vertex, combined as ``combine`` does."""
    if best == "min":
        return min
    of_a = (lambda x, y: x + y) if best == "sum" else max
    of_b = (lambda x, y: x | y) if best == "or" else max
    return lambda x, y: (of_a(x[0], y[0]), of_b(x[1], y[1]))


def _alone(program: HybridProgram, max_steps: int | None):
    import pyarrow as pa

    names, kinds = zip(*(c.split() for c in ALONE.split(", ")), strict=True)
    types = [{"bigint": pa.int64(), "int": pa.int32(), "double": pa.float64(), "boolean": pa.bool_()}[k] for k in kinds]

    def batch(columns: list, first: int) -> pa.RecordBatch:
        given = {first + i: pa.array(c, types[first + i]) for i, c in enumerate(columns)}
        return pa.RecordBatch.from_arrays([given[i] if i in given else pa.nulls(len(columns[0]), t) for i, t in enumerate(types)], list(names))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        blocks, messages, nothing = {}, [], (np.empty(0, np.int64),) * 3
        ints, floats, rows, col, seeds = {}, {}, None, None, None  # equal numbers of all blocks are one object, as a list of them is most of the memory
        for rows in batches:
            col = {c: _rows(rows.column(c)) for c in BLOCK_COLUMNS}
            seeds = zip(*(rows.column(c).to_pylist() for c in ("to", "x", "y")), strict=True)
            for i, (name, (to, x, y)) in enumerate(zip(rows.column("block").to_pylist(), seeds, strict=True)):
                ids = col["ids"](i)
                if ids is None:
                    messages.append((to, name, x, y))
                else:
                    block = blocks[name] = Block(ids, np.full(len(ids), program.first_a), np.full(len(ids), program.first_b, np.int64), *[col[c](i) for c in BLOCK_COLUMNS[1:]], nothing, name)
                    for c in ("ids", "dst", "owner", "to", "ptr", "a", "b", "w"):
                        seen = floats if c in ("a", "w") else ints
                        setattr(block, c, [seen.setdefault(x, x) for x in getattr(block, c)])
        rows = col = seeds = ints = floats = None
        better, trace, total, ended = _better(program.best), [], 0.0, False
        while not ended and (max_steps is None or len(trace) < max_steps):
            began = time.time()
            mail: dict[int, dict[int, tuple]] = defaultdict(dict)
            raw = 0
            for to, name, *offer in messages:
                if name in blocks:
                    raw += 1
                    box, offer = mail[name], tuple(offer)
                    box[to] = better(box[to], offer) if to in box else offer
            if not mail:
                ended = True
                break
            messages, active, partial = [], 0, 0.0
            for name, box in sorted(mail.items()):
                block = blocks[name]
                block.inbox, block.extra = [(bisect_left(block.ids, to), *offer) for to, offer in sorted(box.items())], None
                block.step, block.total = len(trace) + 1, total
                woken = program.vertex(block)
                messages += program.block(block, woken)
                active += len(woken)
                partial += float(program.partial(block)) if program.partial else 0.0
            total = partial
            ended = not messages or bool(program.halt and program.halt(total))
            trace.append((len(trace) + 1, len(mail), active, raw, sum(map(len, mail.values())), total, ended, time.time() - began))
        if trace:
            trace[-1] = (*trace[-1][:6], ended, trace[-1][7])
        held: list[tuple] = []
        for name, block in blocks.items():
            for at in range(0, len(block.ids), BATCH_ROWS):
                part = slice(at, at + BATCH_ROWS)
                held += zip(block.ids[part], [name] * len(block.ids[part]), block.a[part], block.b[part], strict=True)
                if len(held) >= BATCH_ROWS:
                    yield batch(list(zip(*held, strict=True)), 0)
                    held = []
        for rows, first in ((held, 0), *[(trace[at : at + BATCH_ROWS], 4) for at in range(0, len(trace), BATCH_ROWS)]):
            if rows:
                yield batch(list(zip(*rows, strict=True)), first)

    return run


def _run_alone(store: DataFrame, program: HybridProgram, seeds: DataFrame, max_steps: int | None) -> tuple[DataFrame, list[dict], bool]:
    """Values, trace and whether the run has ended: all blocks in one task, with the same steps and messages."""
    none = [F.lit(None).cast(dict(store.dtypes)[c]).alias(c) for c in BLOCK_COLUMNS]
    rows = store.select("block", *BLOCK_COLUMNS, *[F.lit(None).cast(t).alias(c) for c, t in (("to", "bigint"), ("x", "double"), ("y", "bigint"))])
    rows = rows.unionAll(seeds.select("dst_block", *none, "dst", "a", "b"))
    done = stage(rows.repartition(1).mapInArrow(_alone(program, max_steps), ALONE), "hybrid-values")
    steps = sorted(done.where("step IS NOT NULL").drop("id", "block", "a", "b").collect(), key=lambda r: r["step"])
    trace = [{"step": r["step"], "active": r["active"], "vertices": r["vertices"], "msgs_raw": r["raw"], "msgs_combined": r["combined"], "total": r["total"], "seconds": r["seconds"]} for r in steps]
    return done.where("step IS NULL").select("id", "block", "a", "b"), trace, steps[-1]["ended"] if steps else max_steps != 0


def combine(messages: DataFrame, best: str, parts: int) -> DataFrame:
    """(block, to, x, y, raw): one row a block with at most one message for each target, dealt by block in ``parts``.

    Kernels have combined what a block sends, so the messages travel as they are and meet in one exchange.
    """
    m = messages.repartition(parts, "dst_block").groupBy("dst_block", "dst")
    if best == "min":
        one = m.agg(F.count("*").alias("raw"), F.min(F.struct("a", "b")).alias("m")).select("dst_block", "dst", "raw", "m.a", "m.b")
    else:
        agg = F.sum("a").alias("a") if best == "sum" else F.max("a").alias("a")
        one = m.agg(F.count("*").alias("raw"), agg, (F.bit_or("b") if best == "or" else F.max("b")).alias("b"))
    mail = one.groupBy(F.col("dst_block").alias("block")).agg(F.collect_list(F.struct("dst", "a", "b")).alias("m"), F.sum("raw").alias("raw"))
    return mail.select("block", F.col("m.dst").alias("to"), F.col("m.a").alias("x"), F.col("m.b").alias("y"), "raw")


class _States:
    """Latest state of each block that a step has written: a kept base below a chain of step tables."""

    def __init__(self, spark: SparkSession, parts: int, blocks: int):
        self.spark, self.parts, self.blocks = spark, parts, blocks
        self.base: DataFrame | None = None
        self.chain: list[tuple[int, DataFrame, str]] = []
        self.base_path: str | None = None
        self.old: list[str] = []

    def _newest(self) -> DataFrame:
        tables = [df.select("block", "a", "b", F.lit(i).alias("_at")) for i, (_, df, _) in enumerate(self.chain)]
        rows = tables[0]
        for t in tables[1:]:
            rows = rows.unionAll(t)
        if len(tables) == 1:
            return rows.drop("_at")
        return rows.groupBy("block").agg(F.max_by(F.struct("a", "b"), "_at").alias("_s")).select("block", "_s.a", "_s.b")

    def latest(self) -> DataFrame | None:
        if not self.chain:
            return self.base
        new = self._newest()
        return new if self.base is None else self.base.join(new.select("block"), "block", "left_anti").unionByName(new)

    def joined(self, woken: DataFrame) -> DataFrame:
        """``woken`` with a and b; null for blocks that no step has written."""
        sides = ([self._newest()] if self.chain else []) + ([self.base] if self.base is not None else [])
        if not sides:
            return woken.withColumns({"a": F.lit(None).cast("array<double>"), "b": F.lit(None).cast("array<bigint>")})
        for i, side in enumerate(sides):
            woken = woken.join(side.select("block", F.struct("a", "b").alias(f"_s{i}")), "block", "left")
        state = F.coalesce(*[F.col(f"_s{i}") for i in range(len(sides))])
        return woken.withColumns({"a": state["a"], "b": state["b"]}).drop(*[f"_s{i}" for i in range(len(sides))])

    def add(self, rows: int, done: DataFrame, path: str) -> None:
        for gone in self.old:
            drop_path(self.spark, gone)
        self.old = []
        self.chain.append((rows, done, path))
        if len(self.chain) > CHAIN:
            whole = sum(n for n, *_ in self.chain) * 2 > self.blocks
            to = new_path(self.spark, "hybrid-states")
            table = stage(self.latest() if whole else self._newest(), "hybrid-states", to)
            self.old = [p for _, _, p in self.chain]  # the last one still holds the messages of the next step
            if whole:
                if self.base is not None:
                    self.base.unpersist()
                self.old += [self.base_path] if self.base_path else []
                self.base_path, self.base, self.chain = to, table.repartition(self.parts, "block").sortWithinPartitions("block").persist(), []
            else:
                self.chain = [(table.count(), table, to)]

    def free(self) -> None:
        if self.base is not None:
            self.base.unpersist()


@contextmanager
def small_batches(spark: SparkSession, rows: int):
    """Arrow batches of at most ``rows`` rows inside the context (a runtime setting)."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, min(rows, int(before)) if int(before) > 0 else rows)
    try:
        yield
    finally:
        spark.conf.set(key, before)


def run_hybrid(
    store: DataFrame,
    program: HybridProgram,
    seeds: DataFrame,
    *,
    max_steps: int | None = None,
    checkpoint_to: str | None = None,
    checkpoint_every: int = 0,
    resume_from: str | None = None,
    task_rows: int | None = None,
) -> RunResult:
    """Until no messages are left or ``program.halt`` says so.  ``seeds``: (dst, dst_block, a, b), the messages of step 1.

    ``max_steps`` is for those who want fewer; ``RunResult.finished`` says whether the run got to its end.  With
    ``checkpoint_every`` states and messages go to ``checkpoint_to``; ``resume_from`` starts there.  A store of at most ``task_rows`` vertices
    and arcs takes all its steps in one task, unless the run is to restart; if ``task_rows`` is not given, ``TASK_ROWS`` holds, and
    runs that wake most vertices in their first step go by jobs, as they do most of their work in few steps.
    """
    began = time.time()
    spark = store.sparkSession
    blocks, arcs, ids = store.agg(F.count("*"), F.coalesce(F.sum(F.size("src")), F.lit(0)), F.coalesce(F.sum(F.size("ids")), F.lit(0))).first()
    messages = seeds.select("dst", "dst_block", F.col("a").cast("double").alias("a"), F.col("b").cast("bigint").alias("b"))
    held = arcs + ids <= (TASK_ROWS if task_rows is None else task_rows) and blocks <= TASK_BLOCKS
    if held and not (resume_from or checkpoint_every) and (task_rows is not None or messages.count() * FEW <= ids):
        loaded = time.time()
        with small_batches(spark, BATCH_BLOCKS):
            values, trace, ended = _run_alone(store, program, messages, max_steps)
        return RunResult(values, len(trace), trace, {"load": loaded - began, "compute": time.time() - loaded}, ended)
    parts = arc_partitions(max(arcs, blocks), spark.sparkContext.defaultParallelism)
    kept = store.repartition(parts, "block").sortWithinPartitions("block").persist()
    states = _States(spark, parts, blocks)
    step, total, trace, ended = 0, 0.0, [], False
    if resume_from is not None:
        manifest = json.loads(spark.read.text(f"{resume_from}/manifest").first()[0])
        step, total, ended = manifest["step"], manifest["total"], manifest["ended"]
        states.base = stage(spark.read.parquet(f"{resume_from}/states"), "resumed").repartition(parts, "block").sortWithinPartitions("block").persist()
        messages = stage(spark.read.parquet(f"{resume_from}/messages"), "resumed")
    loaded = time.time()
    try:
        with small_batches(spark, BATCH_BLOCKS):
            while not ended and (max_steps is None or step < max_steps):
                t = time.time()
                woken = states.joined(combine(messages, program.best, parts).join(kept, "block"))
                path = new_path(spark, "hybrid-step")
                done = stage(woken.mapInArrow(_mapped(program, step + 1, total), f"block bigint, a array<double>, b array<bigint>, out {OUTBOX}, raw bigint, combined bigint, active bigint, partial double"), "hybrid-step", path)
                got = done.agg(F.count("*").alias("blocks"), *[F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("raw", "combined", "active", "partial")], F.coalesce(F.sum(F.size("out")), F.lit(0)).alias("out")).first()
                if not got["blocks"]:
                    ended = True
                    break
                step, total = step + 1, got["partial"]
                states.add(got["blocks"], done.select("block", "a", "b"), path)
                messages = done.select(F.explode("out").alias("o")).select("o.dst", "o.dst_block", "o.a", "o.b")
                ended = not got["out"] or bool(program.halt and program.halt(total))
                trace.append({"step": step, "active": got["blocks"], "vertices": got["active"], "msgs_raw": got["raw"], "msgs_combined": got["combined"], "total": total, "seconds": time.time() - t})
                if checkpoint_every and step % checkpoint_every == 0:
                    states.latest().write.mode("overwrite").parquet(f"{checkpoint_to}/states")
                    messages.write.mode("overwrite").parquet(f"{checkpoint_to}/messages")
                    spark.range(1).select(F.lit(json.dumps({"step": step, "total": total, "ended": ended}))).write.mode("overwrite").text(f"{checkpoint_to}/manifest")
            values = store.select("block", "ids")
            last = states.latest()
            first = F.transform("ids", lambda _: F.struct(F.lit(program.first_a).cast("double").alias("a"), F.lit(program.first_b).cast("bigint").alias("b")))
            if last is not None:
                values = values.join(last, "block", "left")
                values = values.withColumns({c: F.coalesce(c, first[c]) for c in ("a", "b")})
            else:
                values = values.withColumns({c: first[c] for c in ("a", "b")})
            values = stage(values.select("block", F.explode(F.arrays_zip("ids", "a", "b")).alias("z")).select(F.col("z.ids").alias("id"), "block", "z.a", "z.b"), "hybrid-values")
    finally:
        states.free()
        kept.unpersist()
    return RunResult(values, step, trace, {"load": loaded - began, "compute": time.time() - loaded}, ended)
