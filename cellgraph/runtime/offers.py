"""Supersteps of a race of offers in one task: the same steps and messages as in vertex mode, without a job for each.

A race over a long graph (a road, a chain of pages) takes hundreds or thousands of steps of a few messages, and a
step costs a job whatever it sends.  A graph of at most ``TASK_ARCS`` arcs and as many vertices is what a task can
hold (hybrid mode gives a task blocks of that size), so there the arcs are sorted by source once and each step
touches the arcs of its frontier only.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cellgraph.runtime.staging import stage

#: Arcs, and vertices, that a task holds.
TASK_ARCS = 5_000_000
#: Rows of a batch that a task gives.
BATCH_ROWS = 100_000
MOST_ID = 2**63 - 1


@dataclass(frozen=True)
class Offers:
    """Says that a program is a race: an active vertex offers its ``value`` plus ``cost`` (over the arc; nothing if None) along
    its arcs; the least offer to a vertex is taken, and passed on, if the vertex has no value or a greater one.
    ``sender`` is the state column of the id that made the offer, the least of equal ones.
    """

    value: str
    cost: Column | None = None
    sender: str | None = None


def _no_value(kind: str):
    return MOST_ID if kind == "bigint" else float("inf")


def fits_task(state: DataFrame, rows: int, arcs: DataFrame, offers: Offers, most: int) -> bool:
    """Whether a task holds the race, and arrays can: each id once, every cost a finite number, and no id or value that stands for none there."""
    if not 0 < rows <= most:
        return False
    none = (F.col("id") == MOST_ID) | F.coalesce(F.col(offers.value) >= _no_value(dict(state.dtypes)[offers.value]), F.lit(False))
    ids, taken = state.agg(F.count_distinct("id"), F.count_if(none)).first()
    if ids < rows or taken:
        return False
    odd = F.lit(False) if "cost" not in arcs.columns else F.coalesce(~(F.abs("cost") < float("inf")), F.lit(True))
    count, strange = arcs.agg(F.count("*"), F.count_if(odd)).first()
    return count <= most and not strange


def run_in_task(state: DataFrame, arcs: DataFrame, offers: Offers, max_steps: int | None = None) -> tuple[DataFrame, list[dict], bool]:
    """Values, trace rows and whether the race has ended.  ``state`` (id, value[, sender], active), ``arcs`` (src, dst[, cost])."""
    kind = dict(state.dtypes)[offers.value]
    none = F.lit(None).cast("bigint")
    sender = F.col(offers.sender) if offers.sender else none
    cost = F.col("cost") if "cost" in arcs.columns else F.lit(None)
    rows = state.select(F.col("id").alias("a"), sender.alias("b"), F.col(offers.value).alias("v"), F.col("active").alias("awake"))
    rows = rows.unionAll(arcs.where("src IS NOT NULL AND dst IS NOT NULL").select("src", "dst", cost.cast(kind), F.lit(None).cast("boolean")))
    out = f"id bigint, value {kind}, sender bigint, step int, active bigint, raw bigint, got bigint, seconds double"
    done = stage(rows.repartition(1).mapInArrow(_raced(kind, offers.sender is not None, max_steps), out), "race")
    values = done.where("step IS NULL").select("id", F.col("value").alias(offers.value), *([F.col("sender").alias(offers.sender)] if offers.sender else []))
    trace = [
        {"step": r["step"], "active": r["active"], "msgs_raw": r["raw"], "msgs_combined": r["got"], "seconds": r["seconds"]}
        for r in sorted(done.where("step IS NOT NULL").drop("id", "value", "sender").collect(), key=lambda r: r["step"])
    ]
    return values, trace, bool(trace) and not trace[-1]["active"]


def _raced(kind: str, named: bool, max_steps: int | None):
    import pyarrow as pa
    import pyarrow.compute as pc

    last = _no_value(kind)  # more than any offer
    number = pa.int64() if kind == "bigint" else pa.float64()

    def given(values: np.ndarray, none, kind) -> pa.Array:
        return pa.array(values, kind, mask=values == none)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(list(batches))
        of_vertex = pc.is_valid(table["awake"])
        vertices, arcs = table.filter(of_vertex).sort_by("a"), table.filter(pc.invert(of_vertex))
        costs = arcs["v"].to_numpy() if arcs["v"].null_count == 0 and len(arcs) else None
        ids = vertices["a"].to_numpy()
        race = Race(ids, pc.fill_null(vertices["v"], last).to_numpy(), pc.fill_null(vertices["b"], MOST_ID).to_numpy() if named else None, arcs["a"].to_numpy(), arcs["b"].to_numpy(), costs, last)
        frontier = np.flatnonzero(vertices["awake"].to_numpy())
        del table, vertices, arcs, costs
        trace: list[tuple] = []
        while (max_steps is None or len(trace) < max_steps) and not (trace and not len(frontier)):
            began = time.perf_counter()
            frontier, raw, got = race.step(frontier)
            trace.append((len(trace) + 1, len(frontier), raw, got, time.perf_counter() - began))
        names = ["id", "value", "sender", "step", "active", "raw", "got", "seconds"]
        kinds = [pa.int64(), number, pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.float64()]
        for at in range(0, len(ids), BATCH_ROWS):
            part = slice(at, at + BATCH_ROWS)
            n = len(ids[part])
            yield pa.RecordBatch.from_arrays([pa.array(ids[part]), given(race.value[part], last, number), given(race.sender[part], MOST_ID, pa.int64()) if named else pa.nulls(n, pa.int64()), *[pa.nulls(n, k) for k in kinds[3:]]], names)
        for at in range(0, len(trace), BATCH_ROWS):
            part = list(zip(*trace[at : at + BATCH_ROWS], strict=True))
            n = len(part[0])
            yield pa.RecordBatch.from_arrays([*[pa.nulls(n, k) for k in kinds[:3]], *[pa.array(c, k) for c, k in zip(part, kinds[3:], strict=True)]], names)

    return run


class Race:
    """Vertices by place in the sorted ids, arcs by source; arcs whose ends are no vertices are left out."""

    def __init__(self, ids, value, sender, src, dst, cost, last):
        small = np.int32 if len(ids) < 2**31 else np.int64
        ends, there = [], np.full(len(src), len(ids) > 0)
        for end in (src, dst):
            place = np.minimum(np.searchsorted(ids, end), max(len(ids) - 1, 0)).astype(small)
            there &= ids[place] == end if len(ids) else False
            ends.append(place)
        order = np.flatnonzero(there)
        order = order[np.argsort(ends[0][order], kind="stable")]
        self.ids, self.value, self.sender, self.last = ids, value.copy(), None if sender is None else sender.copy(), last
        self.to, self.cost = ends[1][order], None if cost is None else cost[order]
        self.ptr = np.searchsorted(ends[0][order], np.arange(len(ids) + 1))
        self.heard, self.by = np.full(len(ids), last, self.value.dtype), None if sender is None else np.full(len(ids), MOST_ID)

    def step(self, frontier: np.ndarray) -> tuple[np.ndarray, int, int]:
        """The next frontier, messages sent, vertices that got some."""
        frontier = frontier[self.value[frontier] != self.last]
        first, many = self.ptr[frontier], self.ptr[frontier + 1] - self.ptr[frontier]
        total = int(many.sum())
        if not total:
            return frontier[:0], 0, 0
        arc = np.repeat(first - (np.cumsum(many) - many), many) + np.arange(total)
        to, offer = self.to[arc], np.repeat(self.value[frontier], many)
        if self.cost is not None:
            offer += self.cost[arc]
        np.minimum.at(self.heard, to, offer)
        if total * 8 < len(self.ids):
            reached = np.unique(to)
        else:
            reached = np.zeros(len(self.ids), bool)
            reached[to] = True
            reached = np.flatnonzero(reached)
        best = self.heard[reached]
        better = best < self.value[reached]
        took = reached[better]
        if self.sender is not None:
            equal = offer == self.heard[to]
            np.minimum.at(self.by, to[equal], np.repeat(self.ids[frontier], many)[equal])
            self.sender[took] = self.by[took]
            self.by[reached] = MOST_ID
        self.value[took] = best[better]
        self.heard[reached] = self.last
        return took, total, len(reached)
