import random

import pytest

from netknn.operators import beacons as bc
from netknn.operators import expand as ex
from netknn.operators import knn as kn
from tests.core.test_regions import city, rows


@pytest.mark.parametrize("wide", [4096, -1])
def test_lists_by_category_answer_as_the_whole_index(spark, monkeypatch, wide):
    """The search by category built the labels of every POI at every anchor."""
    monkeypatch.setattr(kn, "WIDE", wide)
    monkeypatch.setattr(ex, "REGION", 4)
    graph, pois = city(spark, random.Random(4))
    pois = pois.selectExpr("poi_id", "edge_id", "off", "CASE WHEN poi_id = 7 THEN 9 ELSE category END AS category")  # one of its own kind
    queries = spark.createDataFrame([(i, i % 40, 0, 1 + i % 3, (0, 1, 2, 9, 5)[i % 5]) for i in range(80)], "query_id long, edge_id long, off long, k int, category int")
    whole = bc.build_uniform(graph, pois, stride=2)
    short = bc.build_by_category(graph, pois, stride=2, cap=3)
    assert rows(kn.knn_category(short, pois, queries)) == rows(kn.knn_category(whole, pois, queries)) != []
    most = short.tuples.groupBy("anchor_id", "category").count().agg({"count": "max"}).first()[0]
    assert most <= 3 and short.tuples.count() < whole.tuples.count()
    assert rows(bc.build_by_category(graph, pois, stride=2, cap=3, strategy="frontier").tuples) == rows(short.tuples)
    if wide < 0:
        monkeypatch.setattr(kn.planner, "fits", lambda *a, **b: False)
        assert rows(kn.knn_category(short, pois, queries)) == rows(kn.knn_category(whole, pois, queries))
    with pytest.raises(ValueError, match="by category"):
        kn.knn(short, queries)
