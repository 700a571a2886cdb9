"""Relations of the engine and the two records that bundle them.

All ids, weights, offsets and distances are whole numbers, so sums are exact.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import types as T


def _struct(text: str) -> T.StructType:
    kinds = {"long": T.LongType(), "int": T.IntegerType(), "double": T.DoubleType(), "string": T.StringType(), "boolean": T.BooleanType(), "timestamp": T.TimestampType()}
    return T.StructType([T.StructField(name, kinds[kind]) for name, kind in (part.split() for part in text.split(", "))])


NODES = _struct("node_id long, x double, y double")
EDGES = _struct("edge_id long, u long, v long, w long")
POIS = _struct("poi_id long, edge_id long, off long, category int")
QUERIES = _struct("query_id long, edge_id long, off long, k int, ts timestamp")
CHECKINS = _struct("event_id long, user_id long, x double, y double, ts timestamp, home int")
CLUSTERS = _struct("cluster_id int, pi double, mu_x double, mu_y double, sigma double")
BEACON_TUPLES = _struct("anchor_id long, rank int, poi_id long, dist long")


@dataclass
class Network:
    """Undirected weighted multigraph: ``nodes(node_id, x, y)``, ``edges(edge_id, u, v, w)`` with u <= v and w > 0."""

    nodes: DataFrame
    edges: DataFrame


@dataclass
class AnchorGraph:
    """Anchors of a network at most ``spacing`` apart, and the gaps between neighbours.

    ``anchors(anchor_id, kind, node_id, seg_id, seg_pos)``, ``gaps(gap_id, a, b, len)``,
    ``segments(seg_id, a, b, length)``, ``edge_in_segment(edge_id, seg_id, start_pos, reversed, w)``.
    """

    network: Network
    spacing: int
    anchors: DataFrame
    segments: DataFrame
    edge_in_segment: DataFrame
    gaps: DataFrame


@dataclass
class BeaconIndex:
    """Beacon tuples over an anchor graph, with what a query needs to know of how they were built.

    ``tuples(anchor_id, rank, poi_id, dist)``; ``ends(anchor_id, poi_id, dist, gap_id, goff)`` are the POIs as
    seen from the ends of their gaps; ``flags(gap_id, hot_a, hot_b, hot_any)`` is None for a uniform plan.
    ``by_category``: tuples have ``category``, and each beacon a list of ``cap`` entries for each.
    ``tuples`` is None where they are made on demand, for the pairs of a POI and an anchor that are asked for.
    With ``reach`` lists hold nothing farther, which is enough for range search up to it and for nothing else.
    """

    graph: AnchorGraph
    tuples: DataFrame | None
    ends: DataFrame
    stride_hot: int
    stride_cold: int
    cap: int | None
    border: str = "uniform"
    flags: DataFrame | None = None
    reach: int | None = None
    by_category: bool = False
