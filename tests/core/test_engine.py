"""Worked examples, strategies against each other, and properties on small networks."""

import heapq
import random

import pytest
from pyspark.sql import functions as F

from netknn.operators import anchors as an
from netknn.operators import baselines as bs
from netknn.operators import beacons as bc
from netknn.operators import expand as ex
from netknn.operators import knn as kn
from netknn.operators import network as nw
from netknn.operators import zones as zn
from netknn.sources import fixtures as fx

POI = "poi_id long, edge_id long, off long, category int"
QUERY = "query_id long, edge_id long, off long, k int"


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def plain_knn(edges, pois, queries):
    """Dijkstra on the network with every point as a node of its own."""
    points = {}
    for kind, items in (("p", pois), ("q", queries)):
        for item in items:
            points.setdefault(item[1], []).append((item[2], (kind, item[0])))
    around = {}

    def link(a, b, w):
        around.setdefault(a, []).append((b, w))
        around.setdefault(b, []).append((a, w))

    for e, (u, v, w) in enumerate(edges):
        u, v = min(u, v), max(u, v)
        last, at = ("n", u), 0
        for off, node in sorted(points.get(e, [])):
            link(last, node, off - at)
            last, at = node, off
        link(last, ("n", v), w - at)
    out = []
    for q, _, _, k in queries:
        best, heap = {}, [(0, ("q", q))]
        while heap:
            d, n = heapq.heappop(heap)
            if n in best:
                continue
            best[n] = d
            for m, w in around.get(n, ()):
                if m not in best:
                    heapq.heappush(heap, (d + w, m))
        found = sorted((d, n[1]) for n, d in best.items() if n[0] == "p")[:k]
        out += [(q, r, p, d) for r, (d, p) in enumerate(found, 1)]
    return sorted(out)


def random_case(seed):
    """A multigraph with chains, loops, parallel roads, rings and lone parts; points on nodes, in gaps, on each other."""
    rnd = random.Random(seed)
    edges = []
    for _ in range(14):
        edges.append((rnd.randrange(10), rnd.randrange(10), rnd.randint(1, 30)))
    edges += [(0, 1, 7), (0, 1, 9), (3, 3, 11), (20, 21, 5), (21, 22, 4), (20, 22, 6), (30, 31, 3), (40, 40, 13)]
    edges += [(k, k + 1, rnd.randint(1, 9)) for k in range(50, 58)] + [(5, 50, 4)]
    pois = [(i, e, rnd.randrange(edges[e][2] + 1), i % 2) for i, e in enumerate(rnd.choices(range(len(edges)), k=12))]
    pois += [(20, *pois[0][1:]), (21, 0, 0, 0)]
    queries = [(i, e, rnd.randrange(edges[e][2] + 1), rnd.randint(1, 4)) for i, e in enumerate(rnd.choices(range(len(edges)), k=25))]
    queries += [(90, pois[0][1], pois[0][2], 3)]
    return edges, pois, queries


def made(spark, edges, pois, queries):
    return fx.inline(spark, edges), spark.createDataFrame(pois, POI), spark.createDataFrame(queries, QUERY)


@pytest.mark.parametrize(("seed", "spacing", "stride", "cap"), [(1, 4, 3, None), (2, 1, 2, 4), (3, 1000, 2, 5), (4, 7, 1, 4)])
def test_exact_on_multigraphs(spark, seed, spacing, stride, cap):
    edges, pois, queries = random_case(seed)
    net, p, q = made(spark, edges, pois, queries)
    g = an.deploy(net, spacing)
    want = plain_knn(edges, pois, queries)
    total, longest = g.gaps.agg(F.sum("len"), F.max("len")).first()
    assert total == sum(e[2] for e in edges) and longest <= spacing
    index = bc.build_uniform(g, p, stride=stride, cap=cap, propagation="capped" if cap else "full")
    assert rows(kn.knn(index, q)) == want
    assert rows(kn.knn(index, q, early_stop=True)) == want
    if seed == 1:
        assert rows(bs.brute_knn(g, p, q)) == want
        assert rows(bs.expansion_knn(g, p, q)) == want
        records, ends = bs.build_neighbourhoods(g, p, 9)
        assert rows(bs.neighbourhood_knn(g, records, ends, 9, q)) == want
        assert rows(bs.region_knn(g, bs.build_region_shortcuts(g, p, [3.0, 12.0]), q)) == want


def test_strategies_give_the_same_labels(spark):
    edges, pois, _ = random_case(7)
    net, p, _ = made(spark, edges, pois, [(0, 0, 0, 1)])
    g = an.deploy(net, 5)
    ends = ex.poi_ends(p, g)
    hot = zn.flag_gaps(g, net.edges.where("u < 5").select("edge_id"))
    for border, cap in (("edge", None), ("halo", 3)):
        options = {"stride_hot": 2, "stride_cold": 4, "border": border, "flags": hot, "cap": cap}
        labels = {s: rows(ex.expand(ends, g, strategy=s, tiles=ex.tiles_by_place(g, 4.0), **options)) for s in ("replicated", "frontier", "tiled")}
        assert labels["replicated"] == labels["frontier"] == labels["tiled"]


def test_toy_roads(spark):
    net = fx.inline(spark, fx.TOY_ROADS)
    g = an.deploy(net, 14)
    kinds = {r["kind"]: r["n"] for r in g.anchors.groupBy("kind").agg(F.count("*").alias("n")).collect()}
    assert kinds == {"junction": 4, "spacer": 4} and g.gaps.count() == 10
    assert {r["node_id"] for r in g.anchors.where("kind = 'junction'").collect()} == {1, 2, 3, 6}
    assert {r["degree"] for r in nw.degrees(net).where("node_id in (4, 5)").collect()} == {2}


def test_toy_line(spark):
    """Three POIs at 6, 2.5 and 6 from one beacon, in half units, with every third anchor a beacon."""
    net = fx.inline(spark, fx.TOY_LINE)
    p = spark.createDataFrame([(1, 0, 0, 0), (2, 8, 1, 0), (3, 11, 2, 0)], POI)
    g = an.deploy(net, 2)
    index = bc.build_uniform(g, p, stride=3)
    at = g.anchors.where("seg_pos = 12").first()["anchor_id"]
    assert [(r["poi_id"], r["dist"]) for r in index.tuples.where(F.col("anchor_id") == at).orderBy("rank").collect()] == [(2, 5), (1, 12), (3, 12)]


def test_border_of_a_zone(spark):
    """The edge-wise rule with the small radius misses the shortest way back over the border; the halo rule and the guarded radius don't."""
    net = fx.inline(spark, fx.BORDER_LINE)
    p, q = spark.createDataFrame([(1, 0, 0, 0)], POI), spark.createDataFrame([(1, 3, 1, 1)], QUERY)
    g = an.deploy(net, 2)
    flags = zn.flag_gaps(g, net.edges.where("u >= 3").select("edge_id"))
    edge = bc.build_zoned(g, p, flags, stride_hot=2, stride_cold=4, border="edge")
    halo = bc.build_zoned(g, p, flags, stride_hot=2, stride_cold=4, border="halo")
    assert rows(kn.knn(edge, q, radius="zone")) == [(1, 1, 1, 9)]  # by way of the beacon beyond the query
    assert rows(kn.knn(edge, q, radius="guarded")) == [(1, 1, 1, 7)]
    assert rows(kn.knn(halo, q, radius="zone")) == [(1, 1, 1, 7)]


@pytest.mark.parametrize("border", ["edge", "halo"])
def test_zoned_plans_are_exact(spark, border):
    edges, pois, queries = random_case(11)
    net, p, q = made(spark, edges, pois, queries)
    g = an.deploy(net, 4)
    want = plain_knn(edges, pois, queries)
    for hot in ("u < 5", "false", "true"):
        flags = zn.flag_gaps(g, net.edges.where(hot).select("edge_id"))
        index = bc.build_zoned(g, p, flags, stride_hot=2, stride_cold=5, border=border, cap=5, propagation="capped")
        assert rows(kn.knn(index, q, radius="zone" if border == "halo" else "guarded")) == want


def test_refusals_and_empty_inputs(spark, tmp_path):
    edges, pois, queries = random_case(1)
    net, p, q = made(spark, edges, pois, queries)
    g = an.deploy(net, 6)
    index = bc.build_uniform(g, p, stride=2, cap=2)
    with pytest.raises(Exception, match="larger than the cap"):
        kn.knn(index, q.withColumn("k", F.lit(9))).collect()
    with pytest.raises(ValueError, match="uncapped"):
        kn.within(index, q, 5)
    whole = bc.build_uniform(g, p.limit(0), stride=2)
    assert rows(kn.knn(whole, q)) == [] and rows(kn.knn(index, q.limit(0))) == []
    assert rows(kn.knn(bc.add_pois(whole, p), q)) == plain_knn(edges, pois, queries)
    less = bc.drop_pois(bc.add_pois(whole, p), p.where("poi_id < 6"))
    assert rows(kn.knn(less, q)) == plain_knn(edges, [x for x in pois if x[0] >= 6], queries)
    bc.save(less, str(tmp_path / "index"))
    again = bc.load(spark, str(tmp_path / "index"), g)
    assert rows(kn.knn(again, q)) == rows(kn.knn(less, q))
    assert {r["violations"] for r in nw.validate(net).collect()} == {0}
