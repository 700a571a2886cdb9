"""Anchors: junctions, spacers at most ``spacing`` apart, and the gap graph between neighbours."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from netknn.operators import network as nw
from netknn.plans.session import cut
from netknn.schema import AnchorGraph, Network

KEY = nw.KEY


def junction_id(node: Column) -> Column:
    return node * 2


def spacer_id(seg: Column, k: Column) -> Column:
    return (seg * KEY + k) * 2 + 1


def junction_anchors(ends: DataFrame, net: Network) -> DataFrame:
    """Rule one, with ring starts and nodes without edges: an anchor on every segment end."""
    d = nw.degrees(net)
    kind = F.when(F.col("degree") == 2, "ring").when(F.col("degree") == 0, "isolated").otherwise("junction")
    return ends.join(d, "node_id").select(junction_id(F.col("node_id")).alias("anchor_id"), kind.alias("kind"), "node_id", F.lit(None).cast("long").alias("seg_id"), F.lit(None).cast("long").alias("seg_pos"))


def spacer_anchors(segments: DataFrame, spacing: int) -> DataFrame:
    """Rule two: every ``spacing`` along a longer segment, from its start; none falls on the far end."""
    k = F.explode(F.sequence(F.lit(1).cast("long"), F.ceil(F.col("length") / spacing) - 1))
    return segments.where(F.col("length") > spacing).select("seg_id", k.alias("k")).select(
        spacer_id(F.col("seg_id"), F.col("k")).alias("anchor_id"), F.lit("spacer").alias("kind"), F.lit(None).cast("long").alias("node_id"), "seg_id", (F.col("k") * spacing).alias("seg_pos")
    )


def gap_graph(segments: DataFrame, spacing: int) -> DataFrame:
    """(gap_id, a, b, len): neighbouring anchors along each segment."""
    gaps = F.ceil(F.col("length") / spacing)
    k = F.explode(F.sequence(F.lit(0).cast("long"), gaps - 1))
    each = segments.select("seg_id", "a", "b", "length", gaps.alias("n"), k.alias("k"))
    return each.select(
        (F.col("seg_id") * KEY + F.col("k")).alias("gap_id"),
        F.when(F.col("k") == 0, junction_id(F.col("a"))).otherwise(spacer_id(F.col("seg_id"), F.col("k"))).alias("a"),
        F.when(F.col("k") == F.col("n") - 1, junction_id(F.col("b"))).otherwise(spacer_id(F.col("seg_id"), F.col("k") + 1)).alias("b"),
        F.least(F.lit(spacing), F.col("length") - F.col("k") * spacing).cast("long").alias("len"),
    )


def check_positions(segments: DataFrame, spacing: int) -> None:
    """Refuse a spacing at which a segment has more gaps than a composed id can number, before two of them share one."""
    most = segments.agg(F.max(F.ceil(F.col("length") / spacing))).first()[0]
    if most is not None and most >= KEY:
        raise ValueError(f"a segment of {most} gaps is too long for this spacing; at most {KEY - 1} can be told apart")


def deploy(net: Network, spacing: int) -> AnchorGraph:
    """All anchors and gaps of a network."""
    if spacing < 1:
        raise ValueError("the spacing must be a whole number of at least 1")
    ends, segs, lying = nw.segment_network(net)
    check_positions(segs, spacing)
    anchors = junction_anchors(ends, net).unionByName(spacer_anchors(segs, spacing))
    return AnchorGraph(net, spacing, cut(anchors), segs, lying, cut(gap_graph(segs, spacing)))


def respace(graph: AnchorGraph, spacing: int) -> AnchorGraph:
    """The same network with another spacing; the segments are kept."""
    check_positions(graph.segments, spacing)
    anchors = graph.anchors.where("kind <> 'spacer'").unionByName(spacer_anchors(graph.segments, spacing))
    return AnchorGraph(graph.network, spacing, anchors, graph.segments, graph.edge_in_segment, cut(gap_graph(graph.segments, spacing)))


def to_gap(points: DataFrame, graph: AnchorGraph) -> DataFrame:
    """``points(edge_id, off, ...)`` with gap_id and goff, the offset from the gap's end a.

    The gap's number is arithmetic on the position along the segment, so equi-joins are enough.
    """
    lying = graph.edge_in_segment.select("edge_id", "seg_id", "start_pos", "reversed", F.col("w").alias("_w"))
    seg = graph.segments.select("seg_id", F.col("length").alias("_length"))
    at = points.join(lying, "edge_id").join(seg, "seg_id")
    pos = F.col("start_pos") + F.when(F.col("reversed"), F.col("_w") - F.col("off")).otherwise(F.col("off"))
    k = F.least(F.floor(pos / graph.spacing), F.ceil(F.col("_length") / graph.spacing) - 1)
    return at.withColumn("gap_id", F.col("seg_id") * KEY + k).withColumn("goff", pos - k * graph.spacing).drop("seg_id", "start_pos", "reversed", "_w", "_length")


def ends_of(points: DataFrame, graph: AnchorGraph) -> DataFrame:
    """Rows of ``points`` (with gap_id, goff) for each end of their gap: anchor_id, end_dist, end ("a" or "b").

    A point on an anchor has this one end with distance 0; both ends of a loop are one anchor, of which the nearer counts.
    """
    at = points.join(graph.gaps, "gap_id")
    far = F.col("len") - F.col("goff")
    a = F.struct(F.col("a").alias("anchor_id"), F.col("goff").alias("end_dist"), F.lit("a").alias("end"))
    b = F.struct(F.col("b").alias("anchor_id"), far.alias("end_dist"), F.lit("b").alias("end"))
    loop = F.when(F.col("goff") <= far, F.array(a)).otherwise(F.array(b))
    which = F.when(F.col("goff") == 0, F.array(a)).when(far == 0, F.array(b)).when(F.col("a") == F.col("b"), loop).otherwise(F.array(a, b))
    return at.withColumn("_e", F.explode(which)).select(*points.columns, "_e.anchor_id", "_e.end_dist", "_e.end")


def nearest_anchor(points: DataFrame, graph: AnchorGraph, id_col: str) -> DataFrame:
    """(id, anchor_id, dist): the nearer end of the point's gap, never farther than half the spacing."""
    ends = ends_of(to_gap(points, graph).select(id_col, "gap_id", "goff"), graph)
    return ends.groupBy(id_col).agg(F.min(F.struct("end_dist", "anchor_id")).alias("m")).select(id_col, "m.anchor_id", F.col("m.end_dist").alias("dist"))


def max_gap(graph: AnchorGraph) -> DataFrame:
    return graph.gaps.agg(F.max("len").alias("max_gap"), F.lit(graph.spacing).cast("long").alias("spacing"))
