import random

import numpy as np
import pandas as pd

from netknn.operators import anchors as an
from netknn.operators import baselines as bs
from netknn.operators import expand as ex
from netknn.operators.graphkernel import Compact, dense_labels, label_search
from tests.core.test_engine import made, plain_knn, random_case, rows


def test_dense_labels_are_those_of_single_searches():
    rnd = random.Random(9)
    gaps = [(rnd.randrange(30), rnd.randrange(30), rnd.randint(1, 5)) for _ in range(60)] + [(100, 101, 4)]
    g = Compact.of(pd.DataFrame(gaps, columns=["a", "b", "len"]))
    seeds = [(p, rnd.randrange(len(g.ids)), rnd.randrange(4), False) for p in range(12) for _ in range(2)]
    for stride in (1, 3):
        dist, count = dense_labels(g, seeds, np.full(len(g.to) + 2 * len(g.ids), stride), 12)
        want = {(p, n): (d, c) for p in range(12) for _, n, d, c, _ in label_search(g, [s for s in seeds if s[0] == p], lambda node, hot: stride, None)}
        assert {(int(p), int(n)): (int(dist[p, n]), int(count[p, n])) for p, n in zip(*np.nonzero(dist >= 0), strict=True)} == want


def test_brute_force_makes_no_row_a_label(spark, monkeypatch):
    edges, pois, queries = random_case(8)
    net, p, q = made(spark, edges, pois, queries)
    monkeypatch.setattr(ex, "expand", None)
    g = an.deploy(net, 6)
    assert rows(bs.brute_knn(g, p, q)) == plain_knn(edges, pois, queries)
    monkeypatch.setattr(bs._brute_blocks, "__defaults__", (1,))  # a POI at a time
    assert rows(bs.brute_knn(g, p, q)) == plain_knn(edges, pois, queries)


def test_slabs_of_positions_are_joined_and_report_exactness(spark, monkeypatch):
    from netknn.operators import beacons as bc
    from netknn.operators import knn as kn
    from netknn.operators import measures as ms

    edges, pois, queries = random_case(4)
    net, p, q = made(spark, edges, pois, queries)
    g = an.deploy(net, 6)
    monkeypatch.setattr(bs, "SLAB", 3)
    monkeypatch.setattr(bs._brute_blocks, "__defaults__", (200,))
    truth = bs.brute_knn(g, p, q)
    assert rows(truth) == plain_knn(edges, pois, queries)
    found = kn.knn(bc.build_uniform(g, p, stride=3, cap=20, propagation="capped"), q)
    assert {(r["recall"], r["max_abs_error"]) for r in ms.exactness(found, truth).collect()} == {(1.0, 0)}
    assert ms.exactness(found.selectExpr("query_id", "rank", "poi_id", "dist + 1 AS dist"), truth).agg({"recall": "max"}).first()[0] == 0.0
