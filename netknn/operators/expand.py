"""Expansion from every POI over the gap graph, with the stride counter that selects beacons.

Three strategies give the same labels (poi_id, anchor_id, dist, c, parent):

* replicated: the gap graph, checked to fit, goes to every worker.  Without a cap POIs are dealt out and searched one by one; with
  one the tiles of the network are dealt out, and each searches jointly among the POIs around it (``_regional``);
* frontier: relational rounds of relaxing changed labels until none changes;
* tiled: each tile of the network is searched to its end in one task, and improved labels cross
  its borders between rounds.

A label is a beacon exactly if its counter is 0 at a distance above 0.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from heapq import heapify, heappop, heappush

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from netknn.operators import anchors as an
from netknn.operators.graphkernel import Compact, capped_labels, label_search, reached
from netknn.operators.sweeps import Chains, batches
from netknn.plans import planner
from netknn.plans.session import cut, drop, local
from netknn.schema import AnchorGraph

LABELS = "poi_id long, anchor_id long, dist long, c int, parent long"
REGION = 2048  # anchors that one task of a capped search settles, on average


def poi_ends(pois: DataFrame, graph: AnchorGraph) -> DataFrame:
    """(poi_id, category, anchor_id, dist, gap_id, goff, end): each POI seen from the ends of its gap."""
    placed = an.to_gap(pois.select("poi_id", "category", "edge_id", "off"), graph).select("poi_id", "category", "gap_id", "goff")
    return an.ends_of(placed, graph).withColumnRenamed("end_dist", "dist")


def poi_tiles(ends: DataFrame, graph: AnchorGraph, many: int) -> DataFrame:
    """(poi_id, tile): POIs near each other, somewhat less than ``many`` on average, together."""
    count = ends.select("poi_id").distinct().count()
    tiles = default_tiles(graph, max(1, 3 * many * graph.anchors.count() // (4 * max(count, 1))))
    own = ends.join(tiles.select("anchor_id", F.col("tile").cast("string").alias("tile")), "anchor_id", "left")
    return own.groupBy("poi_id").agg(F.coalesce(F.min("tile"), F.lit("")).alias("tile"))


def flagged_gaps(graph: AnchorGraph, flags: DataFrame | None) -> DataFrame:
    """Gaps with the flags of zones, all false without any."""
    if flags is None:
        return graph.gaps
    joined = graph.gaps.join(flags, "gap_id", "left")
    return joined.select("gap_id", "a", "b", "len", *[F.coalesce(c, F.lit(False)).alias(c) for c in ("hot_a", "hot_b", "hot_any")])


def hot_anchors(gaps: DataFrame) -> DataFrame:
    """(anchor_id) incident to a gap with any hot edge."""
    return gaps.where("hot_any").select(F.explode(F.array("a", "b")).alias("anchor_id")).distinct()


def _thresholds(border: str, g: Compact | None, hot_stride: int, cold_stride: int):
    if border == "halo":
        return lambda node, hot: hot_stride if g.near_hot[node] else cold_stride
    return lambda node, hot: hot_stride if hot else cold_stride


def expand(
    ends: DataFrame,
    graph: AnchorGraph,
    *,
    stride_hot: int,
    stride_cold: int,
    border: str = "edge",
    flags: DataFrame | None = None,
    cap: int | None = None,
    strategy: str | None = None,
    tiles: DataFrame | None = None,
    reach: int | None = None,
    beacons: int | None = None,
    by_category: bool = False,
    wanted: DataFrame | None = None,
) -> DataFrame:
    """Labels of all POIs.  ``cap``: an anchor keeps and passes on only so many POIs.  ``border``: see ``zones``.

    ``reach``: labels farther than that aren't wanted.  ``beacons``: of each anchor only the so many nearest labels that make it a beacon
    must be there; some more may be.  ``by_category``: the cap is that of each category.  ``wanted(poi_id, anchor_id)``: all POIs are expanded, and of their
    labels those of these pairs are handed on, without the parent but with what else ``wanted`` has.
    """
    gaps = flagged_gaps(graph, flags)
    uniform = flags is None and stride_hot == stride_cold and cap is None and beacons is None
    if wanted is not None:
        if strategy is None and uniform and planner.fits(graph.gaps):
            return _looked_up(ends, graph, stride_hot, reach, wanted)
        labels = expand(ends, graph, stride_hot=stride_hot, stride_cold=stride_cold, border=border, flags=flags, cap=cap, strategy=strategy, tiles=tiles, reach=reach, beacons=beacons, by_category=by_category)
        others = [c for c in wanted.columns if c not in ("poi_id", "anchor_id")]
        return labels.drop("parent").join(wanted, ["poi_id", "anchor_id"]).select("poi_id", "anchor_id", "dist", "c", *others)
    joint = cap is not None or beacons is not None
    if strategy is None and joint and planner.fits(graph.gaps, each=planner.BYTES_IN_ARRAYS) and planner.fits(ends):
        strategy = "replicated"
    strategy = strategy or planner.choose_strategy(graph.gaps)
    group = [F.col("category").alias("grp")] if by_category else []
    if by_category and cap is None:
        raise ValueError("lists by category need a cap")
    seeds = ends.select("poi_id", "anchor_id", "dist", "gap_id", "end", *group)
    if flags is not None:
        hot = gaps.select("gap_id", "hot_a", "hot_b")
        seeds = seeds.join(hot, "gap_id").withColumn("hot", F.when(F.col("end") == "a", F.col("hot_a")).otherwise(F.col("hot_b")))
    else:
        seeds = seeds.withColumn("hot", F.lit(False))
    seeds = seeds.select("poi_id", "anchor_id", "dist", "hot", *[c for c in seeds.columns if c == "grp"])
    options = (stride_hot, stride_cold, border if flags is not None else "edge", cap)
    whole = (*options[:3], None) if by_category else options  # other strategies cut lists by category after the search
    if strategy == "replicated":
        if joint and planner.fits(graph.gaps, each=planner.BYTES_IN_ARRAYS) and planner.fits(seeds):
            return _regional(seeds, gaps, tiles if tiles is not None else default_tiles(graph, REGION), *options, beacons)
        if not planner.fits(graph.gaps):
            raise ValueError("the gap graph is too large for every worker; use the frontier or tiled strategy")
        labels = _replicated(seeds.drop("grp"), gaps, *whole, reach)
    elif strategy == "frontier":
        labels = _frontier(seeds.drop("grp"), gaps, *whole)
    elif strategy == "tiled":
        labels = _tiled(seeds.drop("grp"), gaps, tiles if tiles is not None else default_tiles(graph), *whole)
    else:
        raise ValueError(f"no strategy {strategy!r}")
    if cap is not None:
        of = ends.select("poi_id", "category").distinct() if by_category else None
        labels = best_of_anchor(labels, cap, of)
    return labels if reach is None else labels.where(F.col("dist") <= reach)


def best_of_anchor(labels: DataFrame, cap: int, categories: DataFrame | None = None) -> DataFrame:
    if categories is not None:
        rank = F.row_number().over(Window.partitionBy("anchor_id", "category").orderBy("dist", "poi_id"))
        return labels.join(categories, "poi_id").withColumn("_r", rank).where(F.col("_r") <= cap).select(labels.columns)
    rank = F.row_number().over(Window.partitionBy("anchor_id").orderBy("dist", "poi_id"))
    return labels.withColumn("_r", rank).where(F.col("_r") <= cap).drop("_r")


def _replicated(seeds: DataFrame, gaps: DataFrame, hot_stride: int, cold_stride: int, border: str, cap: int | None, reach: int | None = None) -> DataFrame:
    spark = seeds.sparkSession
    compact = spark.sparkContext.broadcast(Compact.of(local(gaps.drop("gap_id"))))  # of a checked size
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))

    def run(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        g: Compact = compact.value
        rows = pd.concat(list(batches) or [pd.DataFrame(columns=["poi_id", "anchor_id", "dist", "hot"])])
        node = g.index(rows["anchor_id"])
        lone = rows[node < 0]
        known = rows[node >= 0]
        start = list(zip(known["poi_id"].tolist(), node[node >= 0].tolist(), known["dist"].tolist(), known["hot"].tolist(), strict=True))
        threshold = _thresholds(border, g, hot_stride, cold_stride)
        # Without a cap POIs don't meet, so one after another keeps the queue short.
        if cap is None:
            groups: dict[int, list] = {}
            for s in start:
                groups.setdefault(s[0], []).append(s)
            found = (label_search(g, one, threshold, None, reach=reach) for one in groups.values())
        else:
            found = [label_search(g, start, threshold, cap, reach=reach)]
        for labels in found:
            out = pd.DataFrame(labels, columns=["poi_id", "anchor_id", "dist", "c", "parent"])
            out["anchor_id"] = g.ids[out["anchor_id"].to_numpy(dtype=int)] if len(out) else out["anchor_id"]
            yield out.astype("int64").astype({"c": "int32"})
        if len(lone):
            yield lone[["poi_id", "anchor_id", "dist"]].assign(c=0, parent=-1)

    return seeds.repartition(parts, "poi_id").mapInPandas(run, LABELS)


#: POIs near each other whose labels are made at a time.
TOGETHER = 128


def _looked_up(ends: DataFrame, graph: AnchorGraph, stride: int, reach: int | None, wanted: DataFrame) -> DataFrame:
    """(poi_id, anchor_id, dist, c) of wanted pairs and their other columns, from the labels that sweeps make of the POIs of a tile at every anchor, or every one within ``reach`` of them."""
    spark = ends.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    shared = spark.sparkContext.broadcast(Compact.of(local(graph.gaps.drop("gap_id"))))  # of a checked size
    others = [c for c in wanted.columns if c not in ("poi_id", "anchor_id")]
    of = cut(poi_tiles(ends, graph, TOGETHER))

    def look(own: pd.DataFrame, asked: pd.DataFrame) -> pd.DataFrame:
        g: Compact = shared.value
        own, asked = own.assign(node=g.index(own["anchor_id"])), asked.assign(node=g.index(asked["anchor_id"]))
        found = [asked[asked["node"] < 0].merge(own, on=["poi_id", "anchor_id"])[["poi_id", "anchor_id", "dist", *others]].assign(c=0)]
        own, asked = own[own["node"] >= 0], asked[asked["node"] >= 0]
        for ids, mine in batches(own["poi_id"].to_numpy(), own["tile"].to_numpy(), TOGETHER):
            seeds, pairs = own.iloc[mine], asked[asked["poi_id"].isin(ids)]
            row, node, at = np.searchsorted(ids, seeds["poi_id"]), seeds["node"].to_numpy(), pairs["node"].to_numpy()
            if reach is None:
                chains = Chains.of(g)
            else:
                # A way within the reach doesn't leave what is within it of any of the POIs.
                inside = reached(g, node, seeds["dist"].to_numpy(), reach)
                start, to, arc = g.within(inside)
                chains = Chains(start, to, g.arrays["length"][arc])
                near, known = np.isin(at, inside), np.isin(node, inside)
                pairs, at = pairs[near], np.searchsorted(inside, at[near])
                row, node, seeds = row[known], np.searchsorted(inside, node[known]), seeds[known]
            dist, c = chains.batch(row, node, seeds["dist"].to_numpy(), len(ids)).of_pairs(np.searchsorted(ids, pairs["poi_id"]), at, stride if stride > 1 else None)
            new = pd.DataFrame({"poi_id": pairs["poi_id"], "anchor_id": pairs["anchor_id"], "dist": dist, "c": c, **{x: pairs[x] for x in others}})
            found.append(new[(dist < chains.far) & ((dist <= reach) if reach is not None else True)])
        return pd.concat(found).astype({"poi_id": "int64", "anchor_id": "int64", "dist": "int64", "c": "int32"})[["poi_id", "anchor_id", "dist", "c", *others]]

    own = ends.select("poi_id", "anchor_id", "dist").join(of, "poi_id").repartition(parts, "tile")
    asked = wanted.select("poi_id", "anchor_id", *others).join(of.withColumnRenamed("tile", "own_tile"), "poi_id").repartition(parts, "own_tile")
    return own.groupBy("tile").cogroup(asked.groupBy("own_tile")).applyInPandas(look, ", ".join(["poi_id long, anchor_id long, dist long, c int", *[f"{x} {wanted.schema[x].dataType.simpleString()}" for x in others]]))


def _regional(seeds: DataFrame, gaps: DataFrame, tiles: DataFrame, hot_stride: int, cold_stride: int, border: str, cap: int | None, beacons: int | None) -> DataFrame:
    """The ``cap`` nearest labels of every anchor, or its ``beacons`` nearest beacon labels, tile by tile.

    A tile searches jointly from the POIs at all anchors within a radius of its own.  Whatever lies within the radius of an own anchor has its
    whole shortest paths in there, so labels no farther than that are final; the radius grows until each own anchor has enough of them,
    or all that can be reached.  POIs of different groups don't meet, and each group has a cap of its own.  For beacons the number of POIs that an anchor passes on grows likewise.  Each label is thus settled in its own tile and
    some around it, instead of once for every partition of POIs.
    """
    spark = seeds.sparkSession
    g = Compact.of(local(gaps.drop("gap_id")))  # of a checked size, as are the seeds
    rows = local(seeds)
    rows["grp"] = pd.factorize(rows["grp"], use_na_sentinel=False)[0] if "grp" in rows else 0
    node = g.index(rows["anchor_id"])
    known = rows[node >= 0]
    order = np.argsort(node[node >= 0], kind="stable")
    at = [node[node >= 0][order], *(known[c].to_numpy()[order] for c in ("poi_id", "grp", "dist", "hot"))]
    totals = rows.groupby("grp")["poi_id"].nunique().sort_index().to_numpy()
    many = float(totals.mean()) if len(totals) else 1.0
    # Where to begin: as many hops as a ball in the plane with twice the POIs would have.
    hop, around = (float(g.arrays["length"].mean()) if len(g.arrays["length"]) else 1.0), 2 * len(g.ids) / max(many, 1)
    shared = spark.sparkContext.broadcast((g, at, totals))
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))

    def settle(tile: pd.DataFrame) -> pd.DataFrame:
        g, at, totals = shared.value
        own = np.unique(g.index(tile["anchor_id"]))
        own = own[own >= 0]
        most = cap if cap is not None else 4 * beacons
        radius = hop * (1 + (most * around) ** 0.5)
        left = np.arange(len(totals)) if len(own) else np.zeros(0, dtype=np.int64)
        done = []
        while len(left):
            inside = reached(g, own, np.zeros(len(own), dtype=np.int64), radius)
            start = g.arrays["start"]
            closed = len(g.within(inside)[1]) == int((start[inside + 1] - start[inside]).sum())
            labels = _joint(g, at, inside, left, most, radius, closed, hot_stride, cold_stride, border)
            poi, grp, n, dist, c, _ = labels
            mine = np.isin(n, own) & (closed | (dist <= radius))
            labels = [x[mine] for x in labels]
            poi, grp, n, dist, c, _ = labels
            cell = grp * len(own) + np.searchsorted(own, n)
            held = np.bincount(cell, minlength=len(left) * len(own)).reshape(len(left), -1)
            good = held if cap is not None else np.bincount(cell, (c == 0) & (dist > 0), len(left) * len(own)).reshape(len(left), -1)
            short = (good < (cap if cap is not None else beacons)) & (held < totals[left][:, None])
            if closed:
                short &= (held >= most) & (cap is None)
            ready = ~short.any(axis=1)
            done.append([x[ready[grp]] for x in labels])
            full = closed or (held >= most)[short].all()
            left = left[~ready]
            if full:
                most *= 2
                radius = max(radius, hop * (1 + (most * around) ** 0.5)) if not closed else radius
            else:
                radius *= 1.5
        poi, _, n, dist, c, parent = (np.concatenate(x) for x in zip(*done)) if done else (np.zeros(0, dtype=np.int64),) * 6
        return pd.DataFrame({"poi_id": poi, "anchor_id": g.ids[n] if len(n) else n, "dist": dist, "c": c.astype(np.int32), "parent": parent})

    found = tiles.select("anchor_id", "tile").repartition(parts, "tile").groupBy("tile").applyInPandas(settle, LABELS)
    lone = rows[node < 0]
    if not len(lone):
        return found
    alone = spark.createDataFrame([(int(p), int(a), int(d), 0, -1) for p, a, d in zip(lone["poi_id"], lone["anchor_id"], lone["dist"])], LABELS)
    return found.unionByName(alone if cap is None or "grp" in seeds.columns else best_of_anchor(alone, cap))


#: Distances that a joint search by arrays may have for each label; with more of them a heap is faster.
DAYS = 0.25


def _joint(g: Compact, at: list[np.ndarray], inside: np.ndarray, groups: np.ndarray, most: int, radius: float, closed: bool, hot_stride: int, cold_stride: int, border: str) -> tuple[np.ndarray, ...]:
    """(poi, place of the group, node, dist, counter, parent) of the labels that seeds ``at`` nodes ``inside`` settle."""
    mine = np.isin(at[0], inside) & np.isin(at[2], groups)
    node, poi, grp, dist, hot = (x[mine] for x in at)
    grp = np.searchsorted(groups, grp)
    a = g.arrays
    if radius <= DAYS * len(inside) * min(most, max(len(poi), 1)) or not planner.listed(len(a["to"])):
        near, at_seed = (a["near_hot"][a["to"]], a["near_hot"][node]) if border == "halo" else (a["hot"], hot.astype(bool))
        counter = ((dist > 0) & (np.where(at_seed, hot_stride, cold_stride) > 1)).astype(np.int64)
        limits = np.where(near, hot_stride, cold_stride)
        return capped_labels(g, (poi, grp, node, dist, counter), limits, most, inside, len(groups), float("inf") if closed else radius)
    threshold, within, out = _thresholds(border, g, hot_stride, cold_stride), set(inside.tolist()), []
    for k in range(len(groups)):
        seeds = [tuple(x) for x in zip(*(x[grp == k].tolist() for x in (poi, node, dist, hot)))]
        out += [(p, k, *rest) for p, *rest in label_search(g, seeds, threshold, most, within)]
    return tuple(np.array(out, dtype=np.int64).reshape(-1, 6).T)


def threshold_column(border: str, hot_stride: int, cold_stride: int) -> Column:
    return F.when(F.col("near_hot") if border == "halo" else F.col("hot"), F.lit(hot_stride)).otherwise(F.lit(cold_stride))


def directed(gaps: DataFrame) -> DataFrame:
    """(src, to, len, hot, near_hot): each gap in both directions; hot is that of the edge next to the far end."""
    flagged = "hot_any" in gaps.columns
    hot_a, hot_b = (F.col("hot_a"), F.col("hot_b")) if flagged else (F.lit(False), F.lit(False))
    forth = gaps.select(F.col("a").alias("src"), F.col("b").alias("to"), "len", hot_b.alias("hot"))
    back = gaps.select(F.col("b").alias("src"), F.col("a").alias("to"), "len", hot_a.alias("hot"))
    both = forth.unionAll(back)
    if not flagged:
        return both.withColumn("near_hot", F.lit(False))
    near = hot_anchors(gaps).select(F.col("anchor_id").alias("to"), F.lit(True).alias("near_hot"))
    return both.join(near, "to", "left").withColumn("near_hot", F.coalesce("near_hot", F.lit(False)))


def _first_labels(seeds: DataFrame, arcs: DataFrame, hot_stride: int, cold_stride: int, border: str) -> DataFrame:
    near = arcs.where("near_hot").select(F.col("to").alias("anchor_id"), F.lit(True).alias("near_hot")).distinct()
    at = seeds.join(near, "anchor_id", "left").withColumn("near_hot", F.coalesce("near_hot", F.lit(False)))
    limit = threshold_column(border, hot_stride, cold_stride)
    c = F.when((F.col("dist") > 0) & (limit > 1), 1).otherwise(0).cast("int")
    return at.select("poi_id", "anchor_id", F.struct("dist", c.alias("c"), F.lit(-1).cast("long").alias("parent")).alias("m")).groupBy("poi_id", "anchor_id").agg(F.min("m").alias("m"))


def _frontier(seeds: DataFrame, gaps: DataFrame, hot_stride: int, cold_stride: int, border: str, cap: int | None) -> DataFrame:
    """Rounds of relaxation: labels that changed reach over one gap; the least of each (POI, anchor) stays.

    Distance, counter and parent are compared together, so a counter follows its parent even at equal distance.
    """
    arcs = cut(directed(gaps))
    limit = threshold_column(border, hot_stride, cold_stride)
    arrived = F.col("m.c") + 1
    held = cut(_capped(_first_labels(seeds, arcs, hot_stride, cold_stride, border), cap))
    best, changed = held, held
    while changed.take(1):
        step = changed.join(arcs, changed["anchor_id"] == arcs["src"]).select(
            "poi_id",
            F.col("to").alias("anchor_id"),
            F.struct((F.col("m.dist") + F.col("len")).alias("dist"), F.when(arrived >= limit, 0).otherwise(arrived).cast("int").alias("c"), F.col("src").alias("parent")).alias("m"),
        )
        merged = best.select("poi_id", "anchor_id", "m", F.col("m").alias("old")).unionByName(step.withColumn("old", F.lit(None).cast(best.schema["m"].dataType)))
        now = merged.groupBy("poi_id", "anchor_id").agg(F.min("m").alias("m"), F.min("old").alias("old"))
        now, spent = cut(_capped(now, cap)), held
        changed = now.where("old is null or old <> m").select("poi_id", "anchor_id", "m")
        best, held = now.select("poi_id", "anchor_id", "m"), now
        del step, merged, now
        drop(spent)  # no round reads those before the last
    return best.select("poi_id", "anchor_id", "m.dist", "m.c", "m.parent")


def _capped(labels: DataFrame, cap: int | None) -> DataFrame:
    if cap is None:
        return labels
    rank = F.row_number().over(Window.partitionBy("anchor_id").orderBy("m.dist", "poi_id"))
    return labels.withColumn("_r", rank).where(F.col("_r") <= cap).drop("_r")


def tiles_by_id(gaps: DataFrame, anchors_per_tile: int = 4096) -> DataFrame:
    """(anchor_id, tile) from ranges of ids, where no coordinates are at hand."""
    return gaps.select(F.explode(F.array("a", "b")).alias("anchor_id")).distinct().withColumn("tile", F.floor(F.col("anchor_id") / (2 * anchors_per_tile)))


def default_tiles(graph: AnchorGraph, anchors_per_tile: int = 4096) -> DataFrame:
    """Squares of the plane with about so many anchors on average; ranges of ids only for nodes without places."""
    box = graph.network.nodes.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y"), F.count(F.when(F.col("x").isNull() | F.col("y").isNull(), 1)).alias("lost")).first()
    if graph.segments is None or box[0] is None or box["lost"]:
        return tiles_by_id(graph.gaps, anchors_per_tile)
    side = max(box[1] - box[0], box[3] - box[2], 1e-9)
    cells = max(1.0, graph.anchors.count() / anchors_per_tile)
    return tiles_by_place(graph, side / cells**0.5 * (1 + 1e-9))


def tiles_by_place(graph: AnchorGraph, width: float) -> DataFrame:
    """(anchor_id, tile) by squares of the plane; a spacer lies in the square of its segment's start."""
    n = graph.network.nodes.select("node_id", F.concat_ws("/", F.floor(F.col("x") / width), F.floor(F.col("y") / width)).alias("tile"))
    own = graph.anchors.where("node_id is not null").join(n, "node_id").select("anchor_id", "tile")
    via = graph.anchors.where("node_id is null").join(graph.segments.select("seg_id", F.col("a").alias("node_id")), "seg_id").drop(graph.anchors["node_id"]).join(n, "node_id").select("anchor_id", "tile")
    return own.unionAll(via)


def _tiled(seeds: DataFrame, gaps: DataFrame, tiles: DataFrame, hot_stride: int, cold_stride: int, border: str, cap: int | None) -> DataFrame:
    """Every tile with news searches itself to the end; labels that improve cross the borders for the next round."""
    tiles = cut(tiles.select("anchor_id", F.col("tile").cast("string").alias("tile")))
    arcs = directed(gaps).join(tiles.select(F.col("anchor_id").alias("src"), "tile"), "src")
    arcs = cut(arcs.join(tiles.select(F.col("anchor_id").alias("to"), F.col("tile").alias("to_tile")), "to"))
    limit = threshold_column(border, hot_stride, cold_stride)
    schema = "tile string, poi_id long, anchor_id long, dist long, c int, parent long, changed boolean"

    def settle(labels: pd.DataFrame, inside: pd.DataFrame) -> pd.DataFrame:
        """Label correction within a tile from what is known and what has come in."""
        around: dict[int, list] = {}
        for src, to, n, stop in zip(inside["src"].tolist(), inside["to"].tolist(), inside["len"].tolist(), inside["stop"].tolist(), strict=True):
            around.setdefault(src, []).append((to, n, stop))
        best: dict[tuple[int, int], tuple[int, int, int]] = {}
        old: dict[tuple[int, int], tuple[int, int, int]] = {}
        rows = list(zip(labels["poi_id"].tolist(), labels["anchor_id"].tolist(), labels["dist"].tolist(), labels["c"].tolist(), labels["parent"].tolist(), labels["changed"].tolist(), strict=True))
        for poi, at, dist, c, parent, new in rows:
            m = (dist, c, parent)
            if not new:
                old[poi, at] = m
            if m < best.get((poi, at), (1 << 62,)):
                best[poi, at] = m
        heap = [(m[0], poi, at, m[1], m[2]) for (poi, at), m in best.items() if old.get((poi, at)) != m]
        heapify(heap)
        while heap:
            dist, poi, at, c, parent = heappop(heap)
            if best.get((poi, at)) != (dist, c, parent):
                continue
            for to, n, stop in around.get(at, ()):
                m = (dist + n, 0 if c + 1 >= stop else c + 1, at)
                if m < best.get((poi, to), (1 << 62,)):
                    best[poi, to] = m
                    heappush(heap, (m[0], poi, to, m[1], m[2]))
        if cap is not None:
            by_anchor: dict[int, list] = {}
            for (poi, at), m in best.items():
                by_anchor.setdefault(at, []).append((m[0], poi))
            best = {(poi, at): best[poi, at] for at, ms in by_anchor.items() for _, poi in sorted(ms)[:cap]}
        tile = (labels if len(labels) else inside)["tile"].iloc[0]
        return pd.DataFrame([(tile, poi, at, *m, old.get((poi, at)) != m) for (poi, at), m in best.items()], columns=["tile", "poi_id", "anchor_id", "dist", "c", "parent", "changed"])

    inside = cut(arcs.where("tile = to_tile").select(F.col("tile").alias("tile"), "src", "to", "len", limit.cast("int").alias("stop")))
    across = cut(arcs.where("tile <> to_tile"))
    first = _first_labels(seeds, arcs, hot_stride, cold_stride, border).join(tiles, "anchor_id")
    known = first.select("tile", "poi_id", "anchor_id", "m.dist", "m.c", "m.parent", F.lit(True).alias("changed"))
    parts = int(seeds.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    while True:
        known = cut(known.groupBy("tile").cogroup(inside.groupBy("tile")).applyInPandas(settle, schema))
        arrived = F.col("c") + 1
        out = known.where("changed").join(across.drop("tile"), known["anchor_id"] == across["src"]).select(
            F.col("to_tile").alias("tile"), "poi_id", F.col("to").alias("anchor_id"), (F.col("dist") + F.col("len")).alias("dist"),
            F.when(arrived >= limit, 0).otherwise(arrived).cast("int").alias("c"), F.col("src").alias("parent"),
        )
        held = known.select("poi_id", "anchor_id", F.struct("dist", "c", "parent").alias("held"))
        news = out.groupBy("tile", "poi_id", "anchor_id").agg(F.min(F.struct("dist", "c", "parent")).alias("m")).join(held, ["poi_id", "anchor_id"], "left")
        if cap is not None:
            kth = known.groupBy("anchor_id").agg(F.count("*").alias("n"), F.max(F.struct("dist", "poi_id")).alias("last"))
            news = news.join(kth, "anchor_id", "left").where(F.col("n").isNull() | (F.col("n") < cap) | (F.struct(F.col("m.dist").alias("dist"), "poi_id") < F.col("last")) | F.col("held").isNotNull())
        news = cut(news.where("held is null or m < held").select("tile", "poi_id", "anchor_id", "m.dist", "m.c", "m.parent", F.lit(True).alias("changed")))
        if not news.take(1):
            return known.select("poi_id", "anchor_id", "dist", "c", "parent")
        known = known.withColumn("changed", F.lit(False)).unionByName(news).repartition(parts, "tile")
