import random

import pytest

from netknn.operators import anchors as an
from netknn.operators import beacons as bc
from netknn.operators import expand as ex
from netknn.operators import knn as kn
from netknn.operators import measures as ms
from netknn.plans import planner
from netknn.sources import fixtures as fx


def city(spark, rnd, side=7):
    at = [(r, c) for r in range(side) for c in range(side)]
    roads = [(r * side + c, r * side + c + step, rnd.randint(1, 9)) for r, c in at for step, fits in ((1, c < side - 1), (side, r < side - 1)) if fits and rnd.random() < 0.85]
    net = fx.inline(spark, [*roads, (60, 61, 4)])
    pois = [(i, rnd.randrange(len(roads) + 1), 0, i % 3) for i in range(25)]
    return an.deploy(net, 3), spark.createDataFrame(pois, "poi_id long, edge_id long, off long, category int")


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize("stride", [1, 3])
def test_tiles_settle_the_nearest_of_all_labels(spark, monkeypatch, stride):
    """Capped builds and cut lists by small tiles, components without enough POIs included, against labels of every POI at every anchor."""
    monkeypatch.setattr(ex, "REGION", 2)
    graph, pois = city(spark, random.Random(stride))
    assert ex.default_tiles(graph, ex.REGION).select("tile").distinct().count() > 3
    labels = ex.expand(ex.poi_ends(pois, graph), graph, stride_hot=stride, stride_cold=stride).cache()
    full = rows(bc.collate(bc.select_beacons(labels)))
    for cap in (2, 40):
        built = bc.build_uniform(graph, pois, stride=stride, cap=cap, propagation="capped")
        assert rows(built.tuples) == rows(bc.collate(bc.select_beacons(ex.best_of_anchor(labels, cap)))) != []
    cut = rows(bc.build_uniform(graph, pois, stride=stride, cap=2, propagation="full").tuples)
    assert cut == [x for x in full if x[1] <= 2]


def test_a_cut_list_settles_few_labels(spark, monkeypatch):
    """A list cut after full propagation was made from the labels of all POIs at all anchors, and a capped one from a cap for each partition."""
    monkeypatch.setattr(ex, "REGION", 2)
    graph, pois = city(spark, random.Random(5))
    ends = ex.poi_ends(pois, graph)
    anchors = graph.anchors.count()
    assert ex.expand(ends, graph, stride_hot=1, stride_cold=1, cap=2, strategy="replicated").count() <= 2 * anchors
    assert ex.expand(ends, graph, stride_hot=1, stride_cold=1, beacons=1, strategy="replicated").count() <= 4 * anchors


def test_early_stop_with_a_large_index(spark, monkeypatch):
    """More offers than rows of a gap graph may go to every worker: they are arrays of a few bytes each."""
    graph, pois = city(spark, random.Random(9))
    index = bc.build_uniform(graph, pois, stride=2, cap=6, propagation="capped")
    offers = index.tuples.count() + index.ends.count()
    queries = spark.createDataFrame([(i, i % 40, 0, 1 + i % 4) for i in range(60)], "query_id long, edge_id long, off long, k int")
    monkeypatch.setattr(planner.fits, "__defaults__", (offers * 400 - 1, planner.BYTES_PER_GAP))
    assert planner.fits(graph.gaps) and not planner.fits(index.tuples.unionByName(index.tuples))
    got = rows(kn.knn(index, queries, early_stop=True))
    assert got == rows(kn.knn(index, queries)) != []


def test_range_search_stores_no_more_than_its_reach(spark):
    graph, pois = city(spark, random.Random(2))
    whole, near = bc.build_uniform(graph, pois, stride=2), bc.build_uniform(graph, pois, stride=2, reach=15)
    assert rows(near.tuples.drop("rank")) == [x for x in rows(whole.tuples.drop("rank")) if x[2] <= 15]
    queries = spark.createDataFrame([(i, i % 40, 0) for i in range(60)], "query_id long, edge_id long, off long")
    assert rows(kn.within(near, queries, 15)) == rows(kn.within(whole, queries, 15)) != []
    for wrong in (lambda: kn.within(near, queries, 16), lambda: kn.knn(near, queries.selectExpr("*", "1 AS k")), lambda: kn.poi_distance(near, queries.selectExpr("*", "1L AS poi_id"))):
        with pytest.raises(ValueError, match="up to 15"):
            wrong()


def test_wrong_distances_are_found_by_a_bounded_expansion(spark, monkeypatch):
    graph, pois = city(spark, random.Random(6))
    index = bc.build_uniform(graph, pois, stride=2, cap=3, propagation="capped")
    most = index.tuples.agg({"dist": "max"}).first()[0]
    farthest = []
    expand = ex.expand
    monkeypatch.setattr(ms.ex, "expand", lambda *a, **b: farthest.append(expand(*a, **b)) or farthest[-1])
    assert ms.sound_tuples(index, pois).first()["mismatches"] == 0
    assert farthest[0].agg({"dist": "max"}).first()[0] <= most
    for change in ("dist + 1", "CASE WHEN dist > 1 THEN 1 ELSE 2 END"):
        index.tuples = index.tuples.selectExpr("anchor_id", "rank", "poi_id", f"CAST({change} AS BIGINT) AS dist")
        found = ms.sound_tuples(index, pois).first()
        assert found["mismatches"] > found["tuples"] // 2
