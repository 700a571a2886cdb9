import pytest

from netknn.operators import anchors as an
from netknn.operators import beacons as bc
from netknn.operators import knn as kn
from tests.core.test_engine import made, plain_knn, random_case, rows


def test_pairs_meet_their_own_entries_only(spark, monkeypatch):
    monkeypatch.setattr(kn, "candidates", lambda *args, **options: pytest.fail("bounds of all POIs"))
    edges, pois, queries = random_case(6)
    net, p, q = made(spark, edges, pois, queries)
    index = bc.build_uniform(an.deploy(net, 5), p, stride=2)
    whole = {(a, b): d for a, _, b, d in plain_knn(edges, pois, [(i, e, o, 99) for i, e, o, _ in queries])}
    asked = [(i, e, o, j) for i, e, o, _ in queries for j in (0, 3, 20)]
    pairs = spark.createDataFrame(asked, "query_id long, edge_id long, off long, poi_id long")
    assert rows(kn.poi_distance(index, pairs)) == sorted((i, j, whole[i, j]) for i, _, _, j in asked if (i, j) in whole)


def test_an_index_on_demand_stores_nothing_and_gives_the_same(spark, monkeypatch):
    edges, pois, queries = random_case(6)
    net, p, q = made(spark, edges, pois, queries)
    graph = an.deploy(net, 5)
    whole = {(a, b): d for a, _, b, d in plain_knn(edges, pois, [(i, e, o, 99) for i, e, o, _ in queries])}
    asked = [(i, e, o, j) for i, e, o, _ in queries for j in (0, 3, 20)]
    pairs = spark.createDataFrame(asked, "query_id long, edge_id long, off long, poi_id long")
    for stride in (1, 2, 3):
        monkeypatch.setattr(bc, "collate", lambda tuples: pytest.fail("all lists are made"))
        index = bc.build_uniform(graph, p, stride=stride, on_demand=True)
        assert rows(kn.poi_distance(index, pairs)) == sorted((i, j, whole[i, j]) for i, _, _, j in asked if (i, j) in whole)
    with pytest.raises(ValueError, match="on demand"):
        kn.knn(index, q)
    with pytest.raises(ValueError, match="without a cap"):
        bc.build_uniform(graph, p, cap=3, on_demand=True)
