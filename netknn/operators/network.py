"""Network preparation: checks, degrees, chains of degree-2 nodes as segments, components, snapping."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from netknn.operators.components import components as link_components
from netknn.plans.session import cut
from netknn.schema import Network

KEY = 1 << 21  # positions that a segment can have in a composed id


def validate(net: Network) -> DataFrame:
    """(rule, violations): weights above zero, ends that exist, ends in order, edge ids that are unique."""
    e = net.edges
    ends = e.select(F.explode(F.array("u", "v")).alias("node_id"))
    counted = [
        ("positive_weight", e.where("w is null or w <= 0")),
        ("ends_in_order", e.where("u > v")),
        ("ends_exist", ends.join(net.nodes, "node_id", "left_anti")),
        ("unique_edge_id", e.groupBy("edge_id").count().where("count > 1")),
    ]
    out = None
    for rule, rows in counted:
        one = rows.agg(F.count("*").alias("violations")).select(F.lit(rule).alias("rule"), "violations")
        out = one if out is None else out.unionAll(one)
    return out


def degrees(net: Network) -> DataFrame:
    """(node_id, degree); a loop counts twice and nodes without edges count zero."""
    ends = net.edges.select(F.explode(F.array("u", "v")).alias("node_id")).groupBy("node_id").count()
    return net.nodes.select("node_id").join(ends, "node_id", "left").select("node_id", F.coalesce("count", F.lit(0)).cast("int").alias("degree"))


def total_weight(edges: DataFrame) -> DataFrame:
    return edges.agg(F.coalesce(F.sum("w"), F.lit(0)).alias("total_weight"))


def components(net: Network) -> DataFrame:
    """(node_id, comp): comp is the smallest node id of the node's component."""
    linked = link_components(net.edges.select(F.col("u").alias("a"), F.col("v").alias("b")))
    return net.nodes.select("node_id").join(linked, F.col("node_id") == F.col("node"), "left").select("node_id", F.coalesce("component", "node_id").alias("comp"))


def segment_network(net: Network) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(ends, segments, edge_in_segment): where segments end, and how edges make them up.

    Segments end at nodes of degree other than 2.  Edges that no such node leads to form rings of degree-2 nodes;
    a ring starts and ends at its smallest node.
    """
    d = cut(degrees(net))
    ends = d.where("degree <> 2").select("node_id")
    segs, lying, rings = _segments(net.edges, ends)
    if rings is None:
        return ends, segs, lying
    around = rings.join(net.edges, "edge_id")
    linked = link_components(around.select(F.col("u").alias("a"), F.col("v").alias("b")))
    # A ring of one loop has no link between two nodes.
    loops = around.where("u = v").select(F.col("u").alias("node_id"))
    starts = cut(linked.select(F.col("component").alias("node_id")).unionAll(loops).distinct())
    ring_segs, ring_lying, _ = _segments(around.select("edge_id", "u", "v", "w"), starts)
    return cut(ends.unionAll(starts)), segs.unionByName(ring_segs), lying.unionByName(ring_lying)


def _segments(edges: DataFrame, ends: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame | None]:
    """(segments, edge_in_segment, edges of rings or None) by pointer doubling over directed edges.

    An arc's predecessor is the other edge at its tail, directed at it, unless the tail is one of ``ends``.
    Every round replaces an arc's ancestor by the ancestor's own, so a chain of L edges takes log2 L rounds, each of
    which brings some arc to its root; arcs left over once a round brings none lie on rings.
    Of a segment's two directions the one that starts at the smaller node (then smaller edge id) is kept, and its first edge
    names the segment.
    """
    both = edges.select(
        F.explode(
            F.array(
                F.struct((F.col("edge_id") * 2).alias("arc"), F.col("u").alias("tail"), F.col("v").alias("head"), "w"),
                F.struct((F.col("edge_id") * 2 + 1).alias("arc"), F.col("v").alias("tail"), F.col("u").alias("head"), "w"),
            )
        ).alias("a")
    ).select("a.*")
    arcs = cut(both.join(ends.select(F.col("node_id").alias("tail"), F.lit(True).alias("stop")), "tail", "left").withColumn("stop", F.coalesce("stop", F.lit(False))))
    before = arcs.select(F.col("arc").alias("p_arc"), F.col("head").alias("p_head"), F.col("w").alias("p_w"))
    other = (F.col("tail") == F.col("p_head")) & (F.shiftright("arc", 1) != F.shiftright("p_arc", 1))
    start = arcs.where("stop").select("arc", F.col("arc").alias("anc"), F.lit(0).cast("long").alias("pos"), F.lit(True).alias("root"))
    rest = arcs.where("not stop").join(before, other).select("arc", F.col("p_arc").alias("anc"), F.col("p_w").alias("pos"), F.lit(False).alias("root"))
    # A loop at a degree-2 node has no other edge: its arcs are left over as well.
    alone = arcs.where("not stop").join(before, other, "left_anti").select("arc", F.col("arc").alias("anc"), F.lit(0).cast("long").alias("pos"), F.lit(False).alias("root"))
    now = cut(start.unionAll(rest).unionAll(alone))
    open_before, rings = None, None
    while open_now := now.where("not root").count():
        if open_now == open_before:
            rings = cut(now.where("not root").select(F.shiftright("arc", 1).alias("edge_id")).distinct())
            now = now.where("root")
            break
        open_before = open_now
        up = now.select(F.col("arc").alias("anc"), F.col("anc").alias("anc2"), F.col("pos").alias("pos2"), F.col("root").alias("root2"))
        moved = now.where("not root").join(up, "anc").select("arc", F.col("anc2").alias("anc"), (F.col("pos") + F.col("pos2")).alias("pos"), F.col("root2").alias("root"))
        now = cut(now.where("root").unionAll(moved))
    heads = arcs.select(F.col("arc").alias("anc"), F.col("tail").alias("a"))
    rooted = now.join(heads, "anc").join(arcs.select("arc", "head", "w"), "arc")
    # Each edge lies in both directions of its segment; the smaller start wins.
    rank = F.struct("a", F.shiftright("anc", 1), "anc")
    picked = rooted.groupBy(F.shiftright("arc", 1).alias("edge_id")).agg(F.min(F.struct(rank.alias("r"), "arc", "pos", "a", "anc", "head", "w")).alias("m"))
    lying = cut(
        picked.select(
            "edge_id", F.shiftright("m.anc", 1).alias("seg_id"), F.col("m.pos").alias("start_pos"), (F.col("m.arc") % 2 == 1).alias("reversed"), F.col("m.w").alias("w"), F.col("m.a").alias("a"), F.col("m.head").alias("head")
        )
    )
    segs = lying.groupBy("seg_id").agg(F.first("a").alias("a"), F.max_by("head", "start_pos").alias("b"), F.sum("w").alias("length"))
    return cut(segs), lying.drop("a", "head"), rings


def same_edge_distance(edge_a: Column, off_a: Column, edge_b: Column, off_b: Column) -> Column:
    """Distance along the road of two positions on one edge; null for different edges."""
    return F.when(edge_a == edge_b, F.abs(off_a - off_b))


def snap(points: DataFrame, net: Network, *, id_col: str, tile: float | None = None) -> DataFrame:
    """(id, node_id, snap_dist): the nearest node in the plane, ties to the smaller id.

    Points look in the 3 x 3 tiles around them; a find no farther than one tile's width is
    certain.  The others widen the tiles fourfold and look again, so that no two tables are ever crossed.
    """
    box = net.nodes.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y"), F.count("*")).first()
    if box[4] == 0:
        return points.select(id_col).where(F.lit(False)).withColumns({"node_id": F.lit(None).cast("long"), "snap_dist": F.lit(None).cast("double")})
    span = max(box[1] - box[0], box[3] - box[2], 1e-9)
    tile = tile or span / max(1.0, box[4] ** 0.5 / 2)
    left, found = points.select(id_col, "x", "y").where("x is not null and y is not null"), None
    reach = points.agg(F.max(F.abs("x")), F.max(F.abs("y"))).first()
    limit = 4 * (span + max(abs(v or 0.0) for v in (*reach, *box[:4])))
    while True:
        at = net.nodes.select("node_id", F.col("x").alias("nx"), F.col("y").alias("ny"), F.floor(F.col("x") / tile).alias("tx"), F.floor(F.col("y") / tile).alias("ty"))
        near = F.array(*[F.struct((F.floor(F.col("x") / tile) + i).alias("tx"), (F.floor(F.col("y") / tile) + j).alias("ty")) for i in (-1, 0, 1) for j in (-1, 0, 1)])
        tiles = left.withColumn("t", F.explode(near)).select(id_col, "x", "y", "t.tx", "t.ty")
        d = F.sqrt((F.col("x") - F.col("nx")) ** 2 + (F.col("y") - F.col("ny")) ** 2)
        best = tiles.join(at, ["tx", "ty"]).groupBy(id_col).agg(F.min(F.struct(d.alias("d"), "node_id")).alias("m"))
        sure = cut(best.where(F.col("m.d") <= tile) if tile <= limit else best).select(id_col, F.col("m.node_id").alias("node_id"), F.col("m.d").alias("snap_dist"))
        found = sure if found is None else found.unionAll(sure)
        left = cut(left.join(sure, id_col, "left_anti"))
        if tile > limit or not left.take(1):
            return found
        tile *= 4


def node_positions(net: Network) -> DataFrame:
    """(node_id, edge_id, off): each node that has an edge as a position on its smallest one."""
    e = net.edges.select(
        F.explode(F.array(F.struct(F.col("u").alias("node_id"), "edge_id", F.lit(0).cast("long").alias("off")), F.struct(F.col("v").alias("node_id"), "edge_id", F.col("w").alias("off")))).alias("p")
    ).select("p.*")
    return e.groupBy("node_id").agg(F.min(F.struct("edge_id", "off")).alias("m")).select("node_id", "m.edge_id", "m.off")
