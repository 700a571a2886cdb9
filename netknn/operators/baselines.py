"""Methods to compare with; all are exact and differ in cost only.

* brute force: distances from every POI to every anchor;
* plain incremental expansion without an index;
* two-sided search for single distances;
* region shortcuts: POI-free tiles are crossed by precomputed border-to-border distances;
* POI neighbourhoods: each POI's distance is stored at all anchors within a radius.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from heapq import heappop, heappush

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netknn.operators import anchors as an
from netknn.operators import ball as bl
from netknn.operators import expand as ex
from netknn.operators import knn as kn
from netknn.operators.graphkernel import Best, Compact, landmarks, two_sided
from netknn.operators.graphkernel import ball as ball_of
from netknn.operators.sweeps import Chains, batches
from netknn.plans import planner
from netknn.plans.session import cut, local
from netknn.schema import AnchorGraph

FAR = 1 << 60  # no bound on the radius


def _placed(queries: DataFrame, graph: AnchorGraph) -> DataFrame:
    return cut(kn.positions(queries, graph).withColumn("radius", F.lit(FAR)))


def _same_gap(placed: DataFrame, ends: DataFrame) -> DataFrame:
    here = ends.select("gap_id", "poi_id", F.col("goff").alias("poff")).distinct()
    return placed.select("place", "gap_id", "goff").distinct().join(here, "gap_id").select("place", "poi_id", F.abs(F.col("goff") - F.col("poff")).alias("dist"))


def brute_knn(graph: AnchorGraph, pois: DataFrame, queries: DataFrame, *, strategy: str | None = None) -> DataFrame:
    """All distances, then the k least.

    Where the graph and the queries' positions fit the workers, each takes some POIs at a time, from these to every anchor and on to every query, and hands
    on the k least of its own for each position; else all labels are rows.
    """
    ends = cut(ex.poi_ends(pois, graph))
    placed = _placed(queries, graph)
    at = an.ends_of(placed.groupBy("place", "gap_id", "goff").agg(F.max("k").alias("k")), graph).select("place", "k", "anchor_id", "end_dist")
    at = cut(at)
    if strategy is None and planner.fits(graph.gaps) and planner.fits(at, each=planner.BYTES_PER_OFFER):
        return kn.rank_answers(_brute_blocks(graph, ends, at).unionByName(_same_gap(placed, ends)), placed)
    labels = ex.expand(ends, graph, stride_hot=1, stride_cold=1, strategy=strategy)
    far = at.join(labels.select("anchor_id", "poi_id", F.col("dist").alias("more")), "anchor_id").select("place", "poi_id", (F.col("end_dist") + F.col("more")).alias("dist"))
    return kn.rank_answers(far.unionByName(_same_gap(placed, ends)), placed)


def _brute_blocks(graph: AnchorGraph, ends: DataFrame, at: DataFrame, cells: int = 1 << 25) -> DataFrame:
    """(place, poi_id, dist): the k nearest POIs to each position, by distances of them all.  ``cells``: distances from anchors held at a time.

    A task takes POIs of one tile after another, to every anchor and on to every position, and keeps the k least of its own for each; these are
    joined slab by slab of the positions.
    """
    spark = ends.sparkSession
    g = Compact.of(local(graph.gaps.drop("gap_id")))  # of a checked size, as are the positions
    rows = local(at).sort_values("place", kind="stable")
    place, first = np.unique(rows["place"].to_numpy(), return_index=True)
    node, off = g.index(rows["anchor_id"]).astype(np.int32), rows["end_dist"].to_numpy().astype(np.int32)
    # One end or two; a single one counts twice.
    last = np.concatenate([first[1:], [len(rows)]]).astype(int) - 1
    most = int(rows["k"].max()) if len(rows) else 0
    block = max(1, cells // max(len(g.ids), 1))
    shared = spark.sparkContext.broadcast((g, place, node[first], off[first], node[last], off[last]))
    del rows, node, off

    def run(frames: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        g, place, n1, o1, n2, o2 = shared.value
        held = pd.concat(list(frames) or [pd.DataFrame(columns=["poi_id", "anchor_id", "dist", "tile"])])
        held = held.assign(node=g.index(held["anchor_id"])).query("node >= 0")
        chains = Chains.of(g)
        none = chains.far - 1  # farther than any distance
        best = np.full((len(place), most), none, dtype=chains.kind)
        whose = np.full((len(place), most), -1, dtype=np.int64)
        for ids, mine in batches(held["poi_id"].to_numpy().astype(np.int64), held["tile"].to_numpy(), block) if most else ():
            own = held.iloc[mine]
            dist = chains.batch(np.searchsorted(ids, own["poi_id"].to_numpy().astype(np.int64)), own["node"].to_numpy(), own["dist"].to_numpy(), len(ids)).everywhere()
            for p in range(0, len(place), SLAB):
                s = slice(p, p + SLAB)
                d = dist[n1[s]]
                d += o1[s, None]
                other = dist[n2[s]]
                other += o2[s, None]
                np.minimum(d, other, out=d)
                near = d <= np.minimum(best[s, -1:], none - 1)
                if most <= len(ids) and near.sum() > 4 * len(d) * most:
                    near &= d <= np.partition(d, most - 1, axis=1)[:, most - 1 : most]
                r, c = np.nonzero(near)
                if len(r):
                    some = np.unique(r)
                    merged = _k_least(
                        np.concatenate([np.repeat(some, most), r]), np.concatenate([best[s][some].ravel(), d[r, c]]), np.concatenate([whose[s][some].ravel(), ids[c]]), most
                    )
                    best[s][some], whose[s][some] = (x.reshape(-1, most) for x in merged[1:])
        for p in range(0, len(place) if most else 0, SLAB):
            s = slice(p, p + SLAB)
            yield pd.DataFrame({"slab": [p], "best": [best[s].astype(np.int64).tobytes()], "whose": [whose[s].tobytes()]})

    def join(parts: pd.DataFrame) -> pd.DataFrame:
        at = int(parts["slab"].iloc[0])
        own = shared.value[1][at : at + SLAB]
        best, whose = (np.concatenate([np.frombuffer(x, dtype=np.int64) for x in parts[c]]) for c in ("best", "whose"))
        row = np.tile(np.repeat(np.arange(len(own)), most), len(parts))
        known = whose >= 0
        row, best, whose = _k_least(row[known], best[known], whose[known], most)
        return pd.DataFrame({"place": own[row], "poi_id": whose, "dist": best})

    # As many tasks as run at a time: each hands on k for every position.
    tasks = spark.sparkContext.defaultParallelism
    dealt = ends.select("poi_id", "anchor_id", "dist").join(ex.poi_tiles(ends, graph, block), "poi_id").repartition(tasks, "tile")
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    found = dealt.mapInPandas(run, "slab long, best binary, whose binary").repartition(parts, "slab")
    return found.groupBy("slab").applyInPandas(join, "place long, poi_id long, dist long")


#: Positions whose distances from a block of POIs are made at a time.
SLAB = 4096


def _k_least(row: np.ndarray, dist: np.ndarray, poi: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of each row the ``k`` least by distance, ties by id."""
    order = np.lexsort((poi, dist, row))
    row, dist, poi = row[order], dist[order], poi[order]
    first = np.arange(len(row)) - np.searchsorted(row, row) < k
    return row[first], dist[first], poi[first]


def expansion_knn(graph: AnchorGraph, pois: DataFrame, queries: DataFrame, *, visits: bool = False) -> DataFrame:
    """Incremental expansion until the frontier reaches the k-th POI."""
    ends = cut(ex.poi_ends(pois, graph))
    return kn.search_kernel(graph, _placed(queries, graph), ends.select("anchor_id", "poi_id", "dist"), ends, visits=visits)


def build_neighbourhoods(graph: AnchorGraph, pois: DataFrame, rho: int) -> tuple[DataFrame, DataFrame]:
    """(records, ends): (anchor_id, poi_id, dist) of all anchors within ``rho`` of a POI."""
    ends = cut(ex.poi_ends(pois, graph))
    seeds = ends.select(F.col("poi_id").alias("source_id"), "anchor_id", "dist", F.lit(rho).alias("radius"))
    return cut(bl.ball(seeds, graph).select("anchor_id", F.col("source_id").alias("poi_id"), "dist")), ends


def neighbourhood_knn(graph: AnchorGraph, records: DataFrame, ends: DataFrame, rho: int, queries: DataFrame, *, visits: bool = False) -> DataFrame:
    """Expansion that takes a record when its anchor is first reached and ends ``rho`` before the k-th bound."""
    offers = records.unionByName(ends.select("anchor_id", "poi_id", "dist"))
    return kn.search_kernel(graph, _placed(queries, graph), offers, ends, slack=rho, on_reach=True, visits=visits)


def bidirectional_distance(graph: AnchorGraph, pois: DataFrame, pairs: DataFrame) -> DataFrame:
    """(query_id, poi_id, dist, visited) of given pairs (query_id, edge_id, off, poi_id); dist is null if unreachable."""
    if not planner.fits(graph.gaps):
        raise ValueError("the gap graph is too large for every worker")
    spark = graph.gaps.sparkSession
    whole = Compact.of(local(graph.gaps.drop("gap_id")))  # of a checked size
    shared = spark.sparkContext.broadcast((whole, landmarks(whole)))
    q = an.ends_of(an.to_gap(pairs, graph).select("query_id", "poi_id", "gap_id", "goff"), graph)
    key = ["query_id", "poi_id", "gap_id", "goff"]
    left = q.groupBy(*key).agg(F.collect_list("anchor_id").alias("la"), F.collect_list("end_dist").alias("ld"))
    ends = ex.poi_ends(pois, graph)
    right = ends.groupBy("poi_id", F.col("gap_id").alias("pgap"), F.col("goff").alias("poff")).agg(F.collect_list("anchor_id").alias("ra"), F.collect_list("dist").alias("rd"))
    jobs = left.join(right, "poi_id").select(
        "query_id", "poi_id", "la", "ld", "ra", "rd", F.when(F.col("gap_id") == F.col("pgap"), F.abs(F.col("goff") - F.col("poff"))).otherwise(F.lit(-1)).cast("long").alias("direct")
    )

    def run(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        g, marks = shared.value
        for batch in batches:
            out = []
            for row in batch.itertuples(index=False):
                sides = []
                for a, d in ((row.la, row.ld), (row.ra, row.rd)):
                    sides.append([(n, int(x)) for n, x in zip(g.index(a).tolist(), d, strict=True) if n >= 0])
                dist, seen = two_sided(g, *sides, row.direct if row.direct >= 0 else None, marks)
                out.append((row.query_id, row.poi_id, dist, seen))
            made = pd.DataFrame(out, columns=["query_id", "poi_id", "dist", "visited"])
            yield made.astype({"dist": "Int64"})

    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    return jobs.repartition(parts, "query_id").mapInPandas(run, "query_id long, poi_id long, dist long, visited long")


class Regions:
    """Gap graph with nested tiles, their POI-free regions, and shortcuts between the borders of these."""

    def __init__(self, g: Compact, tile_of: list[dict[int, str]], busy: list[set], shortcuts: list[dict[int, list[tuple[int, int]]]], offers: dict[int, list[tuple[int, int]]]):
        self.g, self.tile_of, self.busy, self.shortcuts, self.offers = g, tile_of, busy, shortcuts, offers

    def around(self, node: int, home: list[set]) -> list[tuple[int, int]]:
        """Neighbours of a node: over the largest POI-free region that isn't the query's, else over its gaps."""
        g = self.g
        own = [(g.to[k], g.length[k]) for k in range(g.start[node], g.start[node + 1])]
        for level in range(len(self.tile_of) - 1, -1, -1):
            tile_of = self.tile_of[level]
            region = tile_of[node]
            if region not in self.busy[level] and region not in home[level]:
                return self.shortcuts[level].get(node, []) + [(to, n) for to, n in own if tile_of[to] != region]
        return own

    def search(self, seeds, direct, k: int) -> tuple[list[tuple[int, int]], int]:
        home = [{t[n] for n, _ in seeds} for t in self.tile_of]
        best = Best(k)
        for poi, d in direct:
            best.offer(poi, d)
        heap, done = sorted((d, n) for n, d in seeds), set()
        while heap:
            d, n = heappop(heap)
            if n in done:
                continue
            if d > best.kth():
                break
            done.add(n)
            for poi, more in self.offers.get(n, ()):
                best.offer(poi, d + more)
            for to, length in self.around(n, home):
                if to not in done:
                    heappush(heap, (d + length, to))
        return best.answer(), len(done)


def build_region_shortcuts(graph: AnchorGraph, pois: DataFrame, widths: list[float]) -> dict[str, DataFrame]:
    """Per level (a width of square tiles, growing): tiles of anchors, tiles with POIs, and border-to-border distances.

    Each tile is searched in a task of its own over the gaps inside it.
    """
    ends = cut(ex.poi_ends(pois, graph))
    tiles = shortcuts = busy = None
    for level, width in enumerate(widths):
        own = cut(ex.tiles_by_place(graph, width).withColumn("level", F.lit(level)))
        arcs = ex.directed(graph.gaps).select("src", "to", "len")
        arcs = arcs.join(own.select(F.col("anchor_id").alias("src"), "tile"), "src").join(own.select(F.col("anchor_id").alias("to"), F.col("tile").alias("to_tile")), "to")
        border = arcs.where("tile <> to_tile").select(F.col("src").alias("border"), "tile").distinct()
        rows = arcs.where("tile = to_tile").select("tile", "src", "to", "len").unionByName(border.select("tile", F.col("border").alias("src"), F.lit(-1).cast("long").alias("to"), F.lit(0).cast("long").alias("len")))

        def across(tile: pd.DataFrame) -> pd.DataFrame:
            inside = tile[tile["to"] >= 0]
            g = Compact.of(inside.rename(columns={"src": "a", "to": "b"})[["a", "b", "len"]])
            doors = tile[tile["to"] < 0]["src"].tolist()
            node = g.index(doors).tolist()
            known = {n: door for n, door in zip(node, doors, strict=True) if n >= 0}
            out = []
            for n, door in known.items():
                out += [(door, known[m], d) for m, d in ball_of(g, [(n, 0)], float("inf")).items() if m in known and m != n]
            return pd.DataFrame(out, columns=["src", "to", "len"])

        found = rows.groupBy("tile").applyInPandas(across, "src long, to long, len long").withColumn("level", F.lit(level))
        with_poi = ends.join(own, "anchor_id").select("tile", "level").distinct()
        tiles = own if tiles is None else tiles.unionByName(own)
        shortcuts = found if shortcuts is None else shortcuts.unionByName(found)
        busy = with_poi if busy is None else busy.unionByName(with_poi)
    return {"tiles": cut(tiles), "shortcuts": cut(shortcuts), "busy": cut(busy), "ends": ends}


def region_knn(graph: AnchorGraph, built: dict[str, DataFrame], queries: DataFrame, *, visits: bool = False) -> DataFrame:
    """Incremental expansion that crosses POI-free regions by their shortcuts."""
    if not planner.fits(graph.gaps) or not planner.fits(built["shortcuts"]):
        raise ValueError("graph or shortcuts are too large for every worker")
    g = Compact.of(local(graph.gaps.drop("gap_id")))
    tiles, cuts, busy, ends = (local(built[x]) for x in ("tiles", "shortcuts", "busy", "ends"))
    levels = range(int(tiles["level"].max()) + 1)

    def nodes(ids) -> list[int]:
        return g.index(ids).tolist()

    tile_of = [{n: t for n, t in zip(nodes(x["anchor_id"]), x["tile"], strict=True) if n >= 0} for x in (tiles[tiles["level"] == v] for v in levels)]
    doors: list[dict[int, list[tuple[int, int]]]] = []
    for v in levels:
        x, one = cuts[cuts["level"] == v], {}
        for a, b, n in zip(nodes(x["src"]), nodes(x["to"]), x["len"].tolist(), strict=True):
            one.setdefault(a, []).append((b, n))
        doors.append(one)
    offers: dict[int, list[tuple[int, int]]] = {}
    for n, p, d in zip(nodes(ends["anchor_id"]), ends["poi_id"].tolist(), ends["dist"].tolist(), strict=True):
        if n >= 0:
            offers.setdefault(n, []).append((p, d))
    shared = graph.gaps.sparkSession.sparkContext.broadcast(Regions(g, tile_of, [set(busy[busy["level"] == v]["tile"]) for v in levels], doors, offers))
    placed = _placed(queries, graph)
    at = an.ends_of(placed.groupBy("place").agg(F.first("gap_id").alias("gap_id"), F.first("goff").alias("goff"), F.max("k").alias("k")), graph)
    at = at.groupBy("place", "k").agg(F.collect_list("anchor_id").alias("anchor"), F.collect_list("end_dist").alias("dist"))
    same = _same_gap(placed, built["ends"]).groupBy("place").agg(F.collect_list("poi_id").alias("poi"), F.collect_list("dist").alias("off"))
    jobs = at.join(same, "place", "left").select("place", "k", "anchor", "dist", *[F.coalesce(c, F.array().cast("array<bigint>")).alias(c) for c in ("poi", "off")])

    def run(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: Regions = shared.value
        for batch in batches:
            out = []
            for place, k, anchor, dist, poi, off in batch.itertuples(index=False):
                seeds = [(n, int(d)) for n, d in zip(held.g.index(anchor).tolist(), dist, strict=True) if n >= 0]
                answer, seen = held.search(seeds, list(zip(map(int, poi), map(int, off), strict=True)), int(k))
                out += [(place, seen)] if visits else [(place, rank, p, d) for rank, (d, p) in enumerate(answer, 1)]
            yield pd.DataFrame(out, columns=["place", "visited"] if visits else ["place", "rank", "poi_id", "dist"])

    found = jobs.mapInPandas(run, "place long, visited long" if visits else "place long, rank int, poi_id long, dist long")
    if visits:
        return placed.select("query_id", "place").join(found, "place").select("query_id", "visited")
    return placed.select("query_id", "k", "place").join(found, "place").where("rank <= k").select("query_id", "rank", "poi_id", "dist")
