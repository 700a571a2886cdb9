"""Beacon indexes: selection, collation and cap of tuples; whole builds; saving, loading, changing."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from netknn.operators import anchors as an
from netknn.operators import expand as ex
from netknn.plans.session import cut
from netknn.schema import AnchorGraph, BeaconIndex


def select_beacons(labels: DataFrame) -> DataFrame:
    """(anchor_id, poi_id, dist): the labels whose anchor is a beacon for the POI."""
    return labels.where("c = 0 and dist > 0").select("anchor_id", "poi_id", "dist")


def collate(tuples: DataFrame) -> DataFrame:
    """(anchor_id, rank, poi_id, dist), each beacon's list in order of distance, ties by id."""
    rank = F.row_number().over(Window.partitionBy("anchor_id").orderBy("dist", "poi_id"))
    return tuples.select("anchor_id", rank.alias("rank"), "poi_id", "dist")


def cap_lists(tuples: DataFrame, cap: int | None) -> DataFrame:
    return tuples if cap is None else tuples.where(F.col("rank") <= cap)


def nested(tuples: DataFrame) -> DataFrame:
    """(anchor_id, entries): each beacon with its sorted list; meant for capped indexes, whose lists are short."""
    return tuples.groupBy("anchor_id").agg(F.array_sort(F.collect_list(F.struct("dist", "poi_id"))).alias("entries"))


def _build(graph, pois, hot, cold, border, flags, cap, propagation, strategy, tiles, reach=None, by_category=False) -> BeaconIndex:
    if propagation not in ("full", "capped"):
        raise ValueError("propagation is full or capped")
    if propagation == "capped" and cap is None:
        raise ValueError("capped propagation needs a cap")
    ends = cut(ex.poi_ends(pois, graph))
    capped = propagation == "capped"
    # Lists that are cut to ``cap`` entries after full propagation need no more than the nearest entries of each.
    limits = {"cap": cap if capped else None, "beacons": None if capped else cap, "reach": reach, "by_category": by_category}
    labels = ex.expand(ends, graph, stride_hot=hot, stride_cold=cold, border=border, flags=flags, strategy=strategy, tiles=tiles, **limits)
    if by_category:
        own = F.row_number().over(Window.partitionBy("anchor_id", "category").orderBy("dist", "poi_id"))
        listed = select_beacons(labels).join(ends.select("poi_id", "category").distinct(), "poi_id").select("anchor_id", own.alias("rank"), "poi_id", "dist", "category")
    else:
        listed = collate(select_beacons(labels))
    tuples = cut(cap_lists(listed, cap))
    return BeaconIndex(graph, tuples, ends, hot, cold, cap, border if flags is not None else "uniform", flags, reach, by_category)


def build_uniform(
    graph: AnchorGraph, pois: DataFrame, *, stride: int = 3, cap: int | None = None, propagation: str = "full", strategy: str | None = None, tiles: DataFrame | None = None, reach: int | None = None, on_demand: bool = False
) -> BeaconIndex:
    """Uniform plan: on every path from a POI each ``stride``-th anchor is a beacon.  Stride 1 is the naive index.

    ``reach``: distances above it aren't stored; for range search only.  ``on_demand``: an uncapped index, as large as all POIs times all anchors, isn't
    stored; ``poi_distance`` expands all POIs as the build does and keeps the entries of its own pairs.
    """
    if stride < 1:
        raise ValueError("the stride must be at least 1")
    if reach is not None and cap is not None:
        raise ValueError("an index for range search has no cap")
    if on_demand:
        if cap is not None or propagation != "full" or reach is not None:
            raise ValueError("entries on demand are those of a full index without a cap")
        return BeaconIndex(graph, None, cut(ex.poi_ends(pois, graph)), stride, stride, None)
    return _build(graph, pois, stride, stride, "edge", None, cap, propagation, strategy, tiles, reach)


def build_by_category(graph: AnchorGraph, pois: DataFrame, *, stride: int = 3, cap: int, strategy: str | None = None, tiles: DataFrame | None = None) -> BeaconIndex:
    """Uniform plan with capped propagation for the POIs of each category on their own: ``cap`` entries a category and beacon, for ``knn_category``."""
    if stride < 1:
        raise ValueError("the stride must be at least 1")
    return _build(graph, pois, stride, stride, "edge", None, cap, "capped", strategy, tiles, by_category=True)


def build_zoned(
    graph: AnchorGraph,
    pois: DataFrame,
    flags: DataFrame,
    *,
    stride_hot: int = 2,
    stride_cold: int = 8,
    border: str = "halo",
    cap: int | None = None,
    propagation: str = "full",
    strategy: str | None = None,
    tiles: DataFrame | None = None,
) -> BeaconIndex:
    """Zoned plan.  ``border``: "edge" counts by the edge an anchor is reached on, "halo" by whether any gap at it is hot."""
    if border not in ("edge", "halo"):
        raise ValueError("border is edge or halo")
    return _build(graph, pois, stride_hot, stride_cold, border, flags, cap, propagation, strategy, tiles)


def save(index: BeaconIndex, path: str, *, anchors_per_tile: int = 1 << 16) -> None:
    """Tuples by ranges of anchors, sorted so that a reader of the first k of each list skips the rest."""
    tiled = index.tuples.withColumn("tile", F.floor(F.col("anchor_id") / anchors_per_tile))
    parts = int(index.tuples.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    tiled.repartition(parts, "tile").sortWithinPartitions("tile", "anchor_id", "rank").write.mode("overwrite").partitionBy("tile").parquet(f"{path}/tuples")
    index.ends.write.mode("overwrite").parquet(f"{path}/ends")
    if index.flags is not None:
        index.flags.write.mode("overwrite").parquet(f"{path}/flags")
    facts = {k: getattr(index, k) for k in ("stride_hot", "stride_cold", "cap", "border", "reach", "by_category")} | {"flagged": index.flags is not None}
    spark = index.tuples.sparkSession
    spark.createDataFrame([(json.dumps(facts),)], "facts string").coalesce(1).write.mode("overwrite").text(f"{path}/facts")


def load(spark: SparkSession, path: str, graph: AnchorGraph) -> BeaconIndex:
    facts = json.loads(spark.read.text(f"{path}/facts").first()[0])
    flags = spark.read.parquet(f"{path}/flags") if facts.pop("flagged") else None
    return BeaconIndex(graph, spark.read.parquet(f"{path}/tuples").drop("tile"), spark.read.parquet(f"{path}/ends"), flags=flags, **facts)


def save_bucketed(index: BeaconIndex, name: str, buckets: int = 16) -> None:
    """Tuples as a table bucketed by anchor, so that repeated query batches join without a shuffle of the index."""
    index.tuples.write.mode("overwrite").bucketBy(buckets, "anchor_id").sortBy("anchor_id", "rank").saveAsTable(name)


def _again(index: BeaconIndex, tuples: DataFrame, ends: DataFrame) -> BeaconIndex:
    return BeaconIndex(index.graph, cut(tuples), ends, index.stride_hot, index.stride_cold, index.cap, index.border, index.flags, index.reach)


def add_pois(index: BeaconIndex, pois: DataFrame, strategy: str | None = None) -> BeaconIndex:
    """The index with more POIs: only these are expanded."""
    if index.by_category:
        raise ValueError("an index by category is built again")
    ends = cut(ex.poi_ends(pois, index.graph))
    border = "edge" if index.border == "uniform" else index.border
    labels = ex.expand(ends, index.graph, stride_hot=index.stride_hot, stride_cold=index.stride_cold, border=border, flags=index.flags, strategy=strategy, reach=index.reach)
    both = index.tuples.select("anchor_id", "poi_id", "dist").unionByName(select_beacons(labels))
    return _again(index, cap_lists(collate(both), index.cap), index.ends.unionByName(ends))


def drop_pois(index: BeaconIndex, gone: DataFrame) -> BeaconIndex:
    """The index without some POIs; only an uncapped one, whose lists hold what would move up."""
    if index.cap is not None:
        raise ValueError("a capped index has not kept the POIs that would move up; build it again")
    ids = gone.select("poi_id")
    left = index.tuples.join(ids, "poi_id", "left_anti").select("anchor_id", "poi_id", "dist")
    return _again(index, collate(left), index.ends.join(ids, "poi_id", "left_anti"))


def register(index: BeaconIndex, name: str) -> None:
    """Temporary views for SQL users: ``<name>_tuples``, ``<name>_gaps``, ``<name>_ends``."""
    index.tuples.createOrReplaceTempView(f"{name}_tuples")
    index.graph.gaps.createOrReplaceTempView(f"{name}_gaps")
    index.ends.createOrReplaceTempView(f"{name}_ends")


def nearest_anchor(index: BeaconIndex, points: DataFrame, id_col: str) -> DataFrame:
    return an.nearest_anchor(points, index.graph, id_col)
