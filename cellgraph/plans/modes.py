"""The choice between vertex mode and block or hybrid mode by cost; ``mode="auto"`` of the operators asks it.

Catalyst sees one step at a time; how many steps there will be is decided here.
"""

from __future__ import annotations

import math

from cellgraph.model import Graph

#: Seconds that a step costs before it does any work, and arcs that one core handles in a second.
STEP_SECONDS, ARCS_A_SECOND = 0.4, 2_000_000


def choose_mode(graph: Graph, stored_blocks: bool, block_share: float = 0.01) -> tuple[str, float, float]:
    """(mode, seconds in vertex mode, seconds in block mode) by steps times what a step costs.

    Steps are guessed from the average degree: a graph of degree below 4 is taken for a lattice, whose diameter
    grows as the root of its vertices, others for one whose diameter grows as the logarithm.
    """
    n, m = graph.vertices.count(), graph.edges.count()
    steps = lambda size: 2 * math.sqrt(size) if m < 4 * n else 2 + math.log2(size + 1) / 2
    cores = graph.edges.sparkSession.sparkContext.defaultParallelism
    vertex = steps(n) * (STEP_SECONDS + m / ARCS_A_SECOND / cores)
    blocks = max(1.0, block_share * n)
    block = steps(blocks) * STEP_SECONDS + m / ARCS_A_SECOND / cores
    if not stored_blocks:
        block += steps(1 / block_share) * (STEP_SECONDS + m / ARCS_A_SECOND / cores)
    return ("block" if block < vertex else "vertex"), round(vertex, 3), round(block, 3)
