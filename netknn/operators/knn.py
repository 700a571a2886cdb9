"""k nearest POIs through a beacon index: a short ball, the stored distances, and the POIs met on the way."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from netknn.operators import anchors as an
from netknn.operators import ball as bl
from netknn.operators import expand as ex
from netknn.operators.graphkernel import Compact, Lists, expand_query, nearest_offers
from netknn.plans import planner
from netknn.plans.session import cut, drop, local
from netknn.schema import AnchorGraph, BeaconIndex

ANSWERS = "query_id long, rank int, poi_id long, dist long"


def positions(queries: DataFrame, graph: AnchorGraph) -> DataFrame:
    """Queries with gap_id, goff and place, one number for each distinct position."""
    at = an.to_gap(queries.select("query_id", "edge_id", "off", "k"), graph).select("query_id", "k", "gap_id", "goff")
    return at.withColumn("place", F.col("gap_id") * (graph.spacing + 1) + F.col("goff"))


def query_zone(queries: DataFrame, index_flags: DataFrame, graph: AnchorGraph) -> DataFrame:
    """(query_id, hot): a position inside a gap is hot with any hot edge in it; one on an anchor with any hot gap at it."""
    at = an.to_gap(queries.select("query_id", "edge_id", "off"), graph)
    gaps = graph.gaps.join(index_flags.where("hot_any").select("gap_id", F.lit(True).alias("hot_any")), "gap_id", "left")
    hot_ends = gaps.where("hot_any").select(F.explode(F.array("a", "b")).alias("h")).distinct()
    seen = at.join(gaps, "gap_id")
    on = F.when(F.col("goff") == 0, F.col("a")).when(F.col("goff") == F.col("len"), F.col("b"))
    seen = seen.withColumn("on", on).join(hot_ends, F.col("on") == F.col("h"), "left")
    return seen.select("query_id", F.when(F.col("on").isNull(), F.coalesce("hot_any", F.lit(False))).otherwise(F.col("h").isNotNull()).alias("hot"))


def radii(index: BeaconIndex, queries: DataFrame, radius: str) -> DataFrame:
    """(query_id, radius): stride times spacing; by zone, or guarded by the larger stride everywhere."""
    hot, cold = index.stride_hot * index.graph.spacing, index.stride_cold * index.graph.spacing
    if index.flags is None or radius == "guarded":
        return queries.select("query_id", F.lit(max(hot, cold)).cast("long").alias("radius"))
    if radius != "zone":
        raise ValueError("radius is zone or guarded")
    zone = query_zone(queries, index.flags, index.graph)
    return zone.select("query_id", F.when(F.col("hot"), hot).otherwise(cold).cast("long").alias("radius"))


def check_whole(index: BeaconIndex) -> None:
    check_stored(index)
    if index.reach is not None:
        raise ValueError(f"the index holds distances up to {index.reach} alone, for range search")
    if index.by_category:
        raise ValueError("the lists of the index are cut by category, for search by category")


def check_stored(index: BeaconIndex) -> None:
    if index.tuples is None:
        raise ValueError("the index makes entries on demand, for the distances of pairs")


def check_k(index: BeaconIndex, queries: DataFrame) -> DataFrame:
    """Queries whose k the index can answer; a larger one is an error when the plan runs."""
    check_whole(index)
    if index.cap is None:
        return queries
    fine = F.col("k") <= index.cap
    return queries.withColumn("k", F.when(fine, F.col("k")).otherwise(F.raise_error(F.lit(f"k is larger than the cap {index.cap} of the index")).cast("int")))


def query_balls(index: BeaconIndex, queries: DataFrame, *, radius: str = "zone", strategy: str | None = None) -> tuple[DataFrame, DataFrame]:
    """(placed, balls): queries with their position, and (source_id, anchor_id, dist) for each distinct position."""
    return balls_around(index.graph, positions(queries, index.graph).join(radii(index, queries, radius), "query_id"), strategy=strategy)


def balls_around(graph: AnchorGraph, placed: DataFrame, *, strategy: str | None = None) -> tuple[DataFrame, DataFrame]:
    """The same of ``placed(query_id, k, place, gap_id, goff, radius)``, for which no index is needed."""
    placed = cut(placed)
    distinct = placed.groupBy("place").agg(F.first("gap_id").alias("gap_id"), F.first("goff").alias("goff"), F.max("radius").alias("radius"))
    seeds = an.ends_of(distinct.select("place", "gap_id", "goff", "radius"), graph)
    seeds = seeds.select(F.col("place").alias("source_id"), "anchor_id", F.col("end_dist").alias("dist"), "radius")
    return placed, bl.ball(seeds, graph, strategy=strategy)


def candidates(index: BeaconIndex, placed: DataFrame, balls: DataFrame, *, first: int | None = None) -> DataFrame:
    """(place, poi_id, dist): every bound that the ball's beacons, the POIs at its anchors and those in the same gap give.

    ``first`` reads only that many entries of each list; on a saved index the filter reaches the files.
    """
    lists = index.tuples if first is None else index.tuples.where(F.col("rank") <= first)
    stored = lists.select("anchor_id", "poi_id", F.col("dist").alias("more"))
    met = index.ends.select("anchor_id", "poi_id", F.col("dist").alias("more"))
    far = balls.join(stored.unionByName(met), "anchor_id").select(F.col("source_id").alias("place"), "poi_id", (F.col("dist") + F.col("more")).alias("dist"))
    return far.unionByName(same_gap(index, placed))


def same_gap(index: BeaconIndex, placed: DataFrame) -> DataFrame:
    """(place, poi_id, dist) of the POIs in each position's own gap."""
    here = index.ends.select("gap_id", "poi_id", F.col("goff").alias("poff")).distinct()
    return placed.select("place", "gap_id", "goff").distinct().join(here, "gap_id").select("place", "poi_id", F.abs(F.col("goff") - F.col("poff")).alias("dist"))


def rank_answers(found: DataFrame, placed: DataFrame) -> DataFrame:
    """The k best of each query by distance, ties by id, from candidate bounds of its position."""
    most = placed.groupBy("place").agg(F.max("k").alias("most"))
    least = found.groupBy("place", "poi_id").agg(F.min("dist").alias("dist"))
    rank = F.row_number().over(Window.partitionBy("place").orderBy("dist", "poi_id"))
    best = least.withColumn("rank", rank).join(most, "place").where(F.col("rank") <= F.col("most")).drop("most")
    return placed.select("query_id", "k", "place").join(best, "place").where(F.col("rank") <= F.col("k")).select("query_id", "rank", "poi_id", "dist")


def knn(index: BeaconIndex, queries: DataFrame, *, radius: str = "zone", early_stop: bool = False, strategy: str | None = None, top_k_read: bool = True) -> DataFrame:
    """(query_id, rank, poi_id, dist).  Fewer rows than k mean that no more POIs can be reached.

    Where answers are exact, queries share the searches of the anchors at the ends of their gaps.
    """
    queries = check_k(index, queries)
    if early_stop:
        return _early_stop(index, queries, radius)
    if index.flags is None or index.border == "halo" or radius == "guarded":
        return _shared(index, queries, radius, strategy, top_k_read)
    placed, balls = query_balls(index, queries, radius=radius, strategy=strategy)
    first = placed.agg(F.max("k")).first()[0] if top_k_read else None
    return rank_answers(candidates(index, placed, balls, first=first), placed)


def _shared(index: BeaconIndex, queries: DataFrame, radius: str, strategy: str | None, top_k_read: bool) -> DataFrame:
    """Exact answers from those of the ends of each query's gap.

    A way from inside a gap leaves over one of its ends, so whatever isn't in the gap itself and not among the k nearest of the
    end on its way, ties by id, isn't among those of the query.
    """
    placed = cut(positions(queries, index.graph))
    at = cut(an.ends_of(placed.groupBy("place", "gap_id", "goff").agg(F.max("k").alias("k")), index.graph))
    sources = cut(at.groupBy("anchor_id").agg(F.max("k").alias("k")))
    answers = anchor_answers(index, sources, radius=radius, strategy=strategy, top_k_read=top_k_read)
    far = at.select("place", "anchor_id", "end_dist").join(answers, "anchor_id").select("place", "poi_id", (F.col("end_dist") + F.col("dist")).alias("dist"))
    return rank_answers(far.unionByName(same_gap(index, placed)), placed)


def anchor_radii(index: BeaconIndex, anchors: DataFrame, radius: str) -> DataFrame:
    """``anchors`` with their radius, as ``radii`` has it for a query that lies on one."""
    hot, cold = index.stride_hot * index.graph.spacing, index.stride_cold * index.graph.spacing
    if index.flags is None or radius == "guarded":
        return anchors.withColumn("radius", F.lit(max(hot, cold)).cast("long"))
    if radius != "zone":
        raise ValueError("radius is zone or guarded")
    near = ex.hot_anchors(ex.flagged_gaps(index.graph, index.flags)).withColumn("_hot", F.lit(True))
    return anchors.join(near, "anchor_id", "left").withColumn("radius", F.when(F.col("_hot"), hot).otherwise(cold).cast("long")).drop("_hot")


def anchor_answers(index: BeaconIndex, sources: DataFrame, *, radius: str = "zone", strategy: str | None = None, top_k_read: bool = True) -> DataFrame:
    """(anchor_id, poi_id, dist): the k nearest of each of ``sources(anchor_id, k)``.

    Workers search in arrays if graph and offers fit them and no strategy is asked for; else balls are joined with the lists.
    """
    graph = index.graph
    first = sources.agg(F.max("k")).first()[0] if top_k_read else None
    lists = index.tuples if first is None else index.tuples.where(F.col("rank") <= first)
    offers = lists.select("anchor_id", "poi_id", "dist").unionByName(index.ends.select("anchor_id", "poi_id", "dist"))
    asked = anchor_radii(index, sources, radius)
    if strategy is None and _searched_in_arrays(index) and planner.fits(offers, each=planner.BYTES_PER_OFFER):
        return _anchor_kernel(graph, asked, offers)
    seeds = asked.select(F.col("anchor_id").alias("source_id"), "anchor_id", F.lit(0).cast("long").alias("dist"), "radius")
    frontier = strategy == "frontier" or (strategy is None and not planner.fits(graph.gaps))
    if not frontier:
        return cut(_ball_answers(bl.ball(seeds, graph, strategy=strategy), offers, asked))
    # Balls by rounds lie in files: those of one batch of sources at a time, of which only the answers stay.
    batches = -(-sources.count() // BATCH)
    arcs, offers, found = cut(bl.arcs_of(graph)), cut(offers), None
    for number in range(batches):
        mine = F.pmod(F.xxhash64("anchor_id"), F.lit(batches)) == number
        balls = bl.rounds(seeds.where(mine), arcs)
        answers = cut(_ball_answers(balls, offers, asked.where(mine)))
        drop(balls)
        found = answers if found is None else found.unionByName(answers)
    return found if found is not None else cut(_ball_answers(seeds, offers, asked))


#: Sources whose balls by rounds are there at one time.
BATCH = 32768


def _ball_answers(balls: DataFrame, offers: DataFrame, asked: DataFrame) -> DataFrame:
    found = balls.join(offers.withColumnRenamed("dist", "more"), "anchor_id").select(F.col("source_id").alias("place"), "poi_id", (F.col("dist") + F.col("more")).alias("dist"))
    own = asked.select(F.col("anchor_id").alias("query_id"), "k", F.col("anchor_id").alias("place"))
    return rank_answers(found, own).select(F.col("query_id").alias("anchor_id"), "poi_id", "dist")


#: Anchors whose balls are searched together, and the widest radius for which they are; beyond it each is searched alone.
TOGETHER, WIDE = 512, 4096


def _searched_in_arrays(index: BeaconIndex) -> bool:
    """Whether every worker may hold the graph for the joint searches, or with wide radii for single ones."""
    wide = max(index.stride_hot, index.stride_cold) * index.graph.spacing > WIDE
    return planner.fits(index.graph.gaps, each=planner.BYTES_PER_GAP if wide else planner.BYTES_IN_ARRAYS)


def _anchor_kernel(graph: AnchorGraph, asked: DataFrame, offers: DataFrame) -> DataFrame:
    """The k nearest of each anchor by a bounded search in workers that hold graph and offers, both of a checked size.

    With a column ``category`` in both, POIs are those of the category asked for, and answers have it too.
    """
    spark = asked.sparkSession
    shared = spark.sparkContext.broadcast(Offers(local(graph.gaps.drop("gap_id")), local(offers)))
    kind = ["category"] if "category" in asked.columns else []

    def run(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: Offers = shared.value
        for batch in batches:
            batch = batch[batch["category"].isin(held.groups.keys())] if kind else batch
            node = held.graph.index(batch["anchor_id"])
            for a, g, k in batch.loc[node < 0, ["anchor_id", *(kind or ["anchor_id"]), "k"]].itertuples(index=False):
                near = sorted((d, p) for p, d, of in held.lone.get(a, ()) if not kind or of == g)[:k]
                yield _answers([a] * len(near), [p for _, p in near], [d for d, _ in near], [g] * len(near) if kind else None)
            batch, node = batch[node >= 0], node[node >= 0]
            for lo in range(0, len(batch), TOGETHER):
                some, at = batch.iloc[lo : lo + TOGETHER], node[lo : lo + TOGETHER]
                group = some["category"].map(held.groups).to_numpy() if kind else np.zeros(len(some), dtype=np.int64)
                own, first, row = np.unique(at, return_index=True, return_inverse=True)
                radius, k = some["radius"].to_numpy(), some["k"].to_numpy()
                if radius.max() <= WIDE:
                    number, poi, dist = nearest_offers(held.graph, own, radius[first], (row, group, k), held.by_node, max(len(held.groups), 1))
                else:
                    found = []
                    for n, (one, g) in enumerate(zip(at.tolist(), group.tolist(), strict=True)):
                        found += [(n, p, d) for d, p in expand_query(held.graph, [(one, 0)], [], held.by_node.of(g), int(k[n]), float(radius[n]))[0]]
                    number, poi, dist = np.array(found, dtype=np.int64).reshape(-1, 3).T
                yield _answers(some["anchor_id"].to_numpy()[number], poi, dist, some["category"].to_numpy()[number] if kind else None)

    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    columns = [*kind, "anchor_id", "k", "radius"]
    near = asked.select(columns).repartitionByRange(parts, "anchor_id").sortWithinPartitions("anchor_id")  # neighbours share most of their balls
    return near.mapInPandas(run, f"anchor_id long, poi_id long, dist long{', category int' if kind else ''}")


def _answers(anchor, poi, dist, category=None) -> pd.DataFrame:
    out = pd.DataFrame({"anchor_id": anchor, "poi_id": poi, "dist": dist}).astype("int64")
    return out if category is None else out.assign(category=np.asarray(category, dtype=np.int32))


def knn_one(index: BeaconIndex, edge_id: int, off: int, k: int, **options) -> DataFrame:
    """One query by its position."""
    spark = index.tuples.sparkSession
    return knn(index, spark.createDataFrame([(0, edge_id, off, k)], "query_id long, edge_id long, off long, k int"), **options)


class Offers:
    """Gap graph and what its nodes offer, as one worker holds them."""

    def __init__(self, gaps: pd.DataFrame, offers: pd.DataFrame):
        self.graph = Compact.of(gaps)
        node = self.graph.index(offers["anchor_id"])
        self.groups: dict[int, int] = {}
        group = None
        if "category" in offers:
            group, names = pd.factorize(offers["category"])
            self.groups = {int(name): at for at, name in enumerate(names)}
        self.by_node = Lists(node, offers["poi_id"].to_numpy(), offers["dist"].to_numpy(), len(self.graph.ids), group)
        self.lone: dict[int, list[tuple]] = {}
        lone = offers[node < 0]
        for a, p, d, *of in lone[["anchor_id", "poi_id", "dist", *(["category"] if self.groups else [])]].itertuples(index=False):
            self.lone.setdefault(int(a), []).append((int(p), int(d), *(of or [0])))


def search_kernel(graph: AnchorGraph, placed: DataFrame, offers: DataFrame, ends: DataFrame, *, slack: int = 0, on_reach: bool = False, visits: bool = False) -> DataFrame:
    """Answers by one incremental search for each distinct position, in workers that hold graph and offers.

    ``placed(query_id, k, place, gap_id, goff, radius)``; both broadcast tables are of a checked size.
    With ``visits`` the rows are (query_id, visited) instead.
    """
    spark = placed.sparkSession
    if not planner.fits(graph.gaps) or not planner.fits(offers, each=planner.BYTES_PER_OFFER):
        raise ValueError("graph or index is too large for every worker; use the ball join")
    shared = spark.sparkContext.broadcast(Offers(local(graph.gaps.drop("gap_id")), local(offers.select("anchor_id", "poi_id", "dist"))))
    distinct = placed.groupBy("place").agg(F.first("gap_id").alias("gap_id"), F.first("goff").alias("goff"), F.max("k").alias("k"), F.max("radius").alias("radius"))
    at = an.ends_of(distinct, graph).groupBy("place", "k", "radius", "gap_id", "goff").agg(F.collect_list(F.struct("anchor_id", "end_dist")).alias("seeds"))
    here = ends.select("gap_id", "poi_id", F.col("goff").alias("poff")).distinct()
    direct = at.join(here, "gap_id").groupBy("place").agg(F.collect_list(F.struct("poi_id", F.abs(F.col("goff") - F.col("poff")).alias("dist"))).alias("direct"))
    jobs = at.join(direct, "place", "left").select(
        "place", "k", F.col("radius").cast("double").alias("radius"),
        F.transform("seeds", lambda s: s["anchor_id"]).alias("anchor"), F.transform("seeds", lambda s: s["end_dist"]).alias("at"),
        F.coalesce(F.transform("direct", lambda s: s["poi_id"]), F.array().cast("array<bigint>")).alias("poi"), F.coalesce(F.transform("direct", lambda s: s["dist"]), F.array().cast("array<bigint>")).alias("off"),
    )

    def run(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: Offers = shared.value
        for batch in batches:
            out = []
            for place, k, radius, anchor, at, poi, off in batch.itertuples(index=False):
                node = held.graph.index(anchor).tolist()
                seeds = [(n, int(d)) for n, d in zip(node, at, strict=True) if n >= 0]
                near = list(zip(map(int, poi), map(int, off), strict=True))
                for n, a, d in zip(node, anchor, at, strict=True):
                    if n < 0:
                        near += [(p, more + int(d)) for p, more, _ in held.lone.get(int(a), ())]
                answer, seen = expand_query(held.graph, seeds, near, held.by_node, int(k), radius, slack, on_reach)
                if visits:
                    out.append((place, seen))
                else:
                    out += [(place, rank, p, d) for rank, (d, p) in enumerate(answer, 1)]
            yield pd.DataFrame(out, columns=["place", "visited"] if visits else ["place", "rank", "poi_id", "dist"])

    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    schema = "place long, visited long" if visits else "place long, rank int, poi_id long, dist long"
    found = jobs.repartition(parts, "place").mapInPandas(run, schema)
    if visits:
        return placed.select("query_id", "place").join(found, "place").select("query_id", "visited")
    return placed.select("query_id", "k", "place").join(found, "place").where("rank <= k").select("query_id", "rank", "poi_id", "dist")


def _early_stop(index: BeaconIndex, queries: DataFrame, radius: str) -> DataFrame:
    placed = cut(positions(queries, index.graph).join(radii(index, queries, radius), "query_id"))
    offers = index.tuples.select("anchor_id", "poi_id", "dist").unionByName(index.ends.select("anchor_id", "poi_id", "dist"))
    return search_kernel(index.graph, placed, offers, index.ends)


def poi_distance(index: BeaconIndex, pairs: DataFrame, *, radius: str = "zone") -> DataFrame:
    """(query_id, poi_id, dist) of given pairs; the index must be uncapped.  Unreachable pairs have no row.

    Of an index on demand the entries of the asked POIs at the anchors of their queries' balls are made here, by an expansion from every POI.
    """
    if index.cap is not None:
        raise ValueError("distances of any pair need an uncapped index")
    if index.tuples is not None:
        check_whole(index)
    queries = pairs.select("query_id", "edge_id", "off").distinct().withColumn("k", F.lit(1))
    placed, balls = query_balls(index, queries, radius=radius)
    wanted = cut(pairs.select("query_id", "poi_id").join(placed.select("query_id", "place"), "query_id"))
    asked = wanted.select("place", "poi_id").distinct()
    near = balls.join(asked, F.col("source_id") == F.col("place")).select("place", "poi_id", "anchor_id", F.col("dist").alias("near"))
    ends = index.ends.select("anchor_id", "poi_id", F.col("dist").alias("more"))
    if index.tuples is None:
        labels = ex.expand(index.ends, index.graph, stride_hot=index.stride_hot, stride_cold=index.stride_cold, wanted=near)
        few = planner.fits(index.ends, each=planner.BYTES_PER_OFFER)
        met = labels.withColumn("entry", F.when((F.col("c") == 0) & (F.col("dist") > 0), F.col("dist"))).join(F.broadcast(ends) if few else ends, ["anchor_id", "poi_id"], "left")
        met = met.withColumn("more", F.least("entry", "more")).where("more is not null")
    else:
        lists = index.tuples.select("anchor_id", "poi_id", F.col("dist").alias("more")).unionByName(ends)
        met = near.join(lists, ["anchor_id", "poi_id"])
    far = met.select("place", "poi_id", (F.col("near") + F.col("more")).alias("dist"))
    same = same_gap(index, placed).join(asked, ["place", "poi_id"], "left_semi")
    least = far.unionByName(same).groupBy("place", "poi_id").agg(F.min("dist").alias("dist"))
    return wanted.join(least, ["place", "poi_id"]).select("query_id", "poi_id", "dist")


def within(index: BeaconIndex, queries: DataFrame, distance: int, *, radius: str = "zone") -> DataFrame:
    """(query_id, poi_id, dist) of all POIs within a distance; the index must be uncapped."""
    if index.cap is not None:
        raise ValueError("range search needs an uncapped index")
    check_stored(index)
    if index.reach is not None and distance > index.reach:
        raise ValueError(f"the index holds distances up to {index.reach} alone")
    placed, balls = query_balls(index, queries.withColumn("k", F.lit(1)), radius=radius)
    near = candidates(index, placed, balls).where(F.col("dist") <= distance)  # before anything is shuffled by place
    least = near.groupBy("place", "poi_id").agg(F.min("dist").alias("dist"))
    return placed.select("query_id", "place").join(least, "place").select("query_id", "poi_id", "dist")


def knn_category(index: BeaconIndex, categories: DataFrame, queries: DataFrame, *, radius: str = "zone") -> DataFrame:
    """k nearest POIs of each query's own category: ``queries`` has ``category``, ``categories(poi_id, category)``.

    An index by category has a short list of each for every beacon, and queries share the searches of the ends of their gaps; the lists of an uncapped index
    are ranked by category, so one serves all of them, also of other POIs' categories than those it was built with.
    """
    if index.by_category:
        return _shared_by_category(index, categories, queries, radius)
    if index.cap is not None:
        raise ValueError("a cap over all categories may hide POIs of one; build without it or by category")
    check_whole(index)
    placed, balls = query_balls(index, queries, radius=radius)
    wanted = queries.select("query_id", "category")
    least = candidates(index, placed, balls).groupBy("place", "poi_id").agg(F.min("dist").alias("dist")).join(categories.select("poi_id", F.col("category").alias("of")), "poi_id")
    found = placed.select("query_id", "k", "place").join(wanted, "query_id").join(least, "place").where("category = of")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy("dist", "poi_id"))
    return found.withColumn("rank", rank).where("rank <= k").select("query_id", "rank", "poi_id", "dist")


def _shared_by_category(index: BeaconIndex, categories: DataFrame, queries: DataFrame, radius: str) -> DataFrame:
    """As ``_shared``, for pairs of an anchor and a category."""
    if index.flags is not None and index.border != "halo" and radius != "guarded":
        raise ValueError("answers by category need a uniform plan, the halo rule or the guarded radius")
    graph, spare = index.graph, index.cap
    k = F.when(F.col("k") <= spare, F.col("k")).otherwise(F.raise_error(F.lit(f"k is larger than the cap {spare} of the index")).cast("int"))
    placed = cut(positions(queries.withColumn("k", k), graph).join(queries.select("query_id", "category"), "query_id").where("category is not null"))
    at = cut(an.ends_of(placed.groupBy("place", "gap_id", "goff", "category").agg(F.max("k").alias("k")), graph))
    sources = cut(at.groupBy("anchor_id", "category").agg(F.max("k").alias("k")))
    ends = index.ends.join(categories.select("poi_id", F.col("category").alias("of")), "poi_id").withColumn("category", F.col("of").cast("int")).where("category is not null")
    offers = cut(index.tuples.select("anchor_id", "poi_id", "dist", "category").unionByName(ends.select("anchor_id", "poi_id", "dist", "category")))
    asked = anchor_radii(index, sources, radius)
    if _searched_in_arrays(index) and planner.fits(offers, each=planner.BYTES_PER_OFFER):
        answers = _anchor_kernel(graph, asked, offers)
    else:
        seeds = asked.groupBy("anchor_id").agg(F.max("radius").alias("radius")).select(F.col("anchor_id").alias("source_id"), "anchor_id", F.lit(0).cast("long").alias("dist"), "radius")
        balls = bl.ball(seeds, graph).join(asked.select(F.col("anchor_id").alias("source_id"), "category", "k"), "source_id")
        met = balls.join(offers.withColumnRenamed("dist", "more"), ["anchor_id", "category"])
        least = met.groupBy("source_id", "category", "k", "poi_id").agg(F.min(F.col("dist") + F.col("more")).alias("dist"))
        nth = F.row_number().over(Window.partitionBy("source_id", "category").orderBy("dist", "poi_id"))
        answers = least.withColumn("nth", nth).where("nth <= k").select(F.col("source_id").alias("anchor_id"), "poi_id", "dist", "category")
    far = at.select("place", "anchor_id", "end_dist", "category").join(answers, ["anchor_id", "category"]).select("place", "category", "poi_id", (F.col("end_dist") + F.col("dist")).alias("dist"))
    here = ends.select("gap_id", "poi_id", "category", F.col("goff").alias("poff")).distinct()
    same = placed.select("place", "gap_id", "goff", "category").distinct().join(here, ["gap_id", "category"]).select("place", "category", "poi_id", F.abs(F.col("goff") - F.col("poff")).alias("dist"))
    least = far.unionByName(same).groupBy("place", "category", "poi_id").agg(F.min("dist").alias("dist"))
    best = least.withColumn("rank", F.row_number().over(Window.partitionBy("place", "category").orderBy("dist", "poi_id"))).where(F.col("rank") <= spare)
    return placed.select("query_id", "k", "place", "category").join(best, ["place", "category"]).where("rank <= k").select("query_id", "rank", "poi_id", "dist")
