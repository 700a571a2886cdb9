"""Hot zones on the network and their flags on the gap graph.

Two rules say which anchors inside a zone get the small stride.  "edge" goes by the edge on which an anchor
is reached, and needs the large radius everywhere to be exact (the guarded radius), because anchors just outside a zone
may have been counted by the large stride.  "halo" gives the small stride to every anchor with any hot gap at
it, after which the small radius is exact for every query inside a zone.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netknn.operators import anchors as an
from netknn.operators import ball as bl
from netknn.operators import network as nw
from netknn.operators.mixture import Mixture
from netknn.plans.session import cut
from netknn.schema import AnchorGraph, Network

KEY = an.KEY


def centres(model: Mixture, net: Network) -> DataFrame:
    """(cluster_id, node_id, snap_dist): each cluster's centre on the nearest node."""
    spark = net.nodes.sparkSession
    at = spark.createDataFrame([(i, c.mu_x, c.mu_y) for i, c in enumerate(model.clusters)], "cluster_id long, x double, y double")
    return nw.snap(at, net, id_col="cluster_id")


def node_graph(net: Network) -> AnchorGraph:
    """The network itself as a gap graph: every node an anchor (with its node id doubled), every edge a gap."""
    gaps = net.edges.select(F.col("edge_id").alias("gap_id"), an.junction_id(F.col("u")).alias("a"), an.junction_id(F.col("v")).alias("b"), F.col("w").alias("len"))
    nodes = net.nodes.select(an.junction_id(F.col("node_id")).alias("anchor_id"), F.lit("junction").alias("kind"), "node_id", F.lit(None).cast("long").alias("seg_id"), F.lit(None).cast("long").alias("seg_pos"))
    return AnchorGraph(net, 0, nodes, None, None, gaps)


def zone_nodes(at: DataFrame, net: Network, radius: float, *, strategy: str | None = None, graph: AnchorGraph | None = None) -> DataFrame:
    """(node_id, cluster_id, dist): nodes within the radius, inclusive, of a cluster's centre by road.

    With the network's anchor ``graph`` the balls are those of its anchors, and the nodes in between follow from the ends of their gaps.
    """
    if graph is not None:
        return _zone_on_anchors(at, graph, radius, strategy)
    seeds = at.select(F.col("cluster_id").cast("long").alias("source_id"), an.junction_id(F.col("node_id")).alias("anchor_id"), F.lit(0).cast("long").alias("dist"), F.lit(float(radius)).alias("radius"))
    found = bl.ball(seeds, node_graph(net), strategy=strategy)
    return found.select((F.col("anchor_id") / 2).cast("long").alias("node_id"), F.col("source_id").cast("int").alias("cluster_id"), "dist")


def _zone_on_anchors(at: DataFrame, graph: AnchorGraph, radius: float, strategy: str | None) -> DataFrame:
    own = at.select(F.col("node_id").cast("long").alias("node_id"), F.col("cluster_id").cast("int").alias("cluster_id"))
    placed = cut(an.to_gap(nw.node_positions(graph.network), graph).select("node_id", "gap_id", "goff"))
    centre = own.join(placed, "node_id").select("cluster_id", "gap_id", "goff")
    seeds = an.ends_of(centre, graph).select(F.col("cluster_id").cast("long").alias("source_id"), "anchor_id", F.col("end_dist").alias("dist"), F.lit(float(radius)).alias("radius"))
    balls = bl.ball(seeds, graph, strategy=strategy).withColumnRenamed("dist", "more")
    far = an.ends_of(placed, graph).join(balls, "anchor_id").select("node_id", F.col("source_id").cast("int").alias("cluster_id"), (F.col("end_dist") + F.col("more")).alias("dist"))
    same = placed.join(centre.withColumnRenamed("goff", "_c"), "gap_id").select("node_id", "cluster_id", F.abs(F.col("goff") - F.col("_c")).alias("dist"))
    found = far.unionByName(same).unionByName(own.withColumn("dist", F.lit(0).cast("long"))).where(F.col("dist") <= radius)
    return found.groupBy("node_id", "cluster_id").agg(F.min("dist").alias("dist"))


def hot_subgraph(hot_nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """(edge_id): edges with both ends in some zone."""
    v = hot_nodes.select("node_id").distinct()
    return edges.join(v.withColumnRenamed("node_id", "u"), "u", "left_semi").join(v.withColumnRenamed("node_id", "v"), "v", "left_semi").select("edge_id")


def flag_gaps(graph: AnchorGraph, hot_edges: DataFrame) -> DataFrame:
    """(gap_id, hot_a, hot_b, hot_any): whether the edge next to either end, or any edge, of a gap is hot.

    An edge's stretch of its segment names the gaps that it overlaps by arithmetic.
    """
    hot = hot_edges.select("edge_id", F.lit(True).alias("hot"))
    lying = graph.edge_in_segment.join(hot, "edge_id", "left").withColumn("hot", F.coalesce("hot", F.lit(False)))
    seg = graph.segments.select("seg_id", F.col("length").alias("_length"))
    last = F.ceil(F.col("_length") / graph.spacing) - 1
    first = F.least(F.floor(F.col("start_pos") / graph.spacing), last)
    to = F.least(F.floor((F.col("start_pos") + F.col("w") - 1) / graph.spacing), last)
    over = lying.join(seg, "seg_id").select("seg_id", "start_pos", "hot", F.explode(F.sequence(first, to)).alias("k"))
    # Neighbours along the gap by position: the first stretch is next to a, the last next to b.
    return over.groupBy((F.col("seg_id") * KEY + F.col("k")).alias("gap_id")).agg(
        F.min_by("hot", "start_pos").alias("hot_a"), F.max_by("hot", "start_pos").alias("hot_b"), F.max("hot").alias("hot_any")
    )


def zones_from_counts(points: DataFrame, net: Network, *, tile: float, least: int) -> DataFrame:
    """(node_id, cluster_id, dist) without a mixture: nodes in tiles with at least ``least`` check-ins.  One aggregate."""
    busy = points.groupBy(F.floor(F.col("x") / tile).alias("tx"), F.floor(F.col("y") / tile).alias("ty")).count().where(F.col("count") >= least)
    n = net.nodes.select("node_id", F.floor(F.col("x") / tile).alias("tx"), F.floor(F.col("y") / tile).alias("ty"))
    return n.join(busy, ["tx", "ty"]).select("node_id", F.lit(0).alias("cluster_id"), F.lit(0).cast("long").alias("dist"))


def zone_share(points_on_nodes: DataFrame, hot_nodes: DataFrame) -> DataFrame:
    """One row: points and the share of them on nodes of a zone."""
    hot = hot_nodes.select("node_id").distinct().withColumn("hot", F.lit(1))
    joined = points_on_nodes.join(hot, "node_id", "left")
    return joined.agg(F.count("*").alias("points"), F.avg(F.coalesce("hot", F.lit(0))).alias("share"))


def alpha_beta(net: Network, hot_edges: DataFrame, stride_hot: int, stride_cold: int) -> DataFrame:
    """One row: whole and hot weight, alpha (their ratio) and beta (the ratio of strides)."""
    whole = net.edges.join(hot_edges.select("edge_id", F.lit(1).alias("hot")), "edge_id", "left")
    sums = whole.agg(F.sum("w").alias("weight"), F.coalesce(F.sum(F.when(F.col("hot") == 1, F.col("w"))), F.lit(0)).alias("hot_weight"))
    return sums.select("weight", "hot_weight", (F.col("weight") / F.nullif("hot_weight", F.lit(0))).alias("alpha"), F.lit(stride_cold / stride_hot).alias("beta"))


def snap_checkins(points: DataFrame, net: Network) -> DataFrame:
    """(event_id, node_id, snap_dist): check-ins on their nearest nodes; those at one place are snapped once."""
    known = points.select("event_id", "x", "y").where("x is not null and y is not null")
    spots = cut(known.groupBy("x", "y").agg(F.min("event_id").alias("spot")))
    found = nw.snap(spots, net, id_col="spot").join(spots, "spot")
    return cut(known.join(found.drop("spot"), ["x", "y"]).select("event_id", "node_id", "snap_dist"))
