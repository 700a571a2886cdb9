import pytest

from netknn.operators import anchors as an
from netknn.operators import beacons as bc
from netknn.operators import knn as kn
from tests.core.test_engine import made, plain_knn, random_case, rows


@pytest.mark.parametrize("strategy", [None, "frontier"])
def test_queries_share_the_searches_of_their_ends(spark, monkeypatch, strategy):
    edges, pois, _ = random_case(5)
    queries = [(10 * i + j, e, min(j, edges[e][2]), 3) for i, e in enumerate((0, 1, 2)) for j in range(10)]
    net, p, q = made(spark, edges, pois, queries)
    index = bc.build_uniform(an.deploy(net, 1000), p, stride=2, cap=4, propagation="capped")
    seen, answers = [], kn.anchor_answers

    def spied(index, sources, **options):
        seen.append(sources.count())
        return answers(index, sources, **options)

    monkeypatch.setattr(kn, "anchor_answers", spied)
    assert rows(kn.knn(index, q, strategy=strategy)) == plain_knn(edges, pois, queries)
    assert seen and seen[0] <= 6  # three gaps, thirty positions
