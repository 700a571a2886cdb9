"""Choice of the search strategy from measured sizes, made before the logical plan is built."""

from __future__ import annotations

from pyspark.sql import DataFrame

BYTES_PER_GAP = 400  # of a gap in the adjacency arrays of one Python worker
BYTES_IN_ARRAYS = 64  # of a gap where only array searches use it
BYTES_PER_OFFER = 48  # of an offer in the arrays of one Python worker, with room for their copies on the way there
REPLICATED_LIMIT = 256 << 20  # bytes of a gap graph that every worker may hold


def fits(gaps: DataFrame, limit: int = REPLICATED_LIMIT, each: int = BYTES_PER_GAP) -> bool:
    """Whether the gap graph, or other rows of ``each`` bytes, may be sent to every worker; a count of rows, never the rows themselves."""
    return gaps.count() * each <= limit


def listed(arcs: int) -> bool:
    """Whether a worker may hold the arcs, two of each gap, as lists beside the arrays, as searches with a heap need them."""
    return arcs // 2 * BYTES_PER_GAP <= REPLICATED_LIMIT


def choose_strategy(gaps: DataFrame, *, hops: int | None = None, limit: int = REPLICATED_LIMIT) -> str:
    """"replicated" if the graph fits a worker, else "frontier" for few hops and "tiled" for many."""
    if fits(gaps, limit):
        return "replicated"
    return "frontier" if hops is not None and hops <= 30 else "tiled"
