"""Searches by arrays against those by heaps."""

import random

import numpy as np
import pandas as pd
import pytest

from netknn.operators import expand as ex
from netknn.operators import graphkernel as gk


def grid(rnd, side=9):
    at = [(r * side + c, r * side + c + step, rnd.randint(1, 4)) for r in range(side) for c in range(side) for step, fits in ((1, c < side - 1), (side, r < side - 1)) if fits]
    return gk.Compact.of(pd.DataFrame(at, columns=["a", "b", "len"]))


@pytest.mark.parametrize("cap", [1, 3, 50])
def test_joint_labels_are_those_of_one_heap(monkeypatch, cap):
    rnd = random.Random(cap)
    g = grid(rnd)
    seeds = sorted((rnd.randrange(len(g.ids)), poi, 0, rnd.randint(0, 3), False) for poi in range(30) for _ in range(2))
    at = [np.array(x) for x in zip(*seeds)]
    inside = np.array(sorted(rnd.sample(range(len(g.ids)), 70)))
    found = []
    for days in (1e9, 0):
        monkeypatch.setattr(ex, "DAYS", days)
        found.append(sorted(zip(*(x.tolist() for x in ex._joint(g, at, inside, np.array([0]), cap, 1e6, True, 3, 3, "edge")))))
    assert found[0] == found[1] != []


@pytest.mark.parametrize("k", [1, 4])
def test_balls_together_give_the_answers_of_each(k):
    rnd = random.Random(k)
    g = grid(rnd)
    n = np.array([rnd.randrange(len(g.ids)) for _ in range(200)])
    offers = gk.Lists(n, np.array([rnd.randrange(40) for _ in n]), np.array([rnd.randint(0, 9) for _ in n]), len(g.ids))
    nodes, radius = np.arange(len(g.ids)), np.array([rnd.randint(0, 12) for _ in g.ids])
    ask, poi, dist = gk.nearest_offers(g, nodes, radius, (nodes, np.zeros(len(nodes), dtype=int), np.full(len(nodes), k)), offers)
    got = {}
    for a, p, d in zip(ask.tolist(), poi.tolist(), dist.tolist()):
        got.setdefault(a, []).append((d, p))
    assert got == {a: x for a in nodes.tolist() if (x := gk.expand_query(g, [(a, 0)], [], offers, k, int(radius[a]))[0])}


def test_a_graph_that_fits_as_arrays_alone_is_searched_in_them(spark, monkeypatch):
    from netknn.operators import anchors as an
    from netknn.operators import beacons as bc
    from netknn.operators import expand as ex
    from netknn.operators import knn as kn
    from netknn.plans import planner
    from tests.core.test_engine import made, plain_knn, random_case, rows

    edges, pois, queries = random_case(5)
    net, p, q = made(spark, edges, pois, queries)
    graph = an.deploy(net, 6)
    limit = planner.BYTES_PER_GAP * (graph.gaps.count() - 1)
    monkeypatch.setattr(planner.fits, "__defaults__", (limit, planner.BYTES_PER_GAP))
    monkeypatch.setattr(planner.choose_strategy, "__kwdefaults__", {"hops": None, "limit": limit})
    assert not planner.fits(graph.gaps) and planner.fits(graph.gaps, each=planner.BYTES_IN_ARRAYS)
    monkeypatch.setattr(ex, "_tiled", None)
    monkeypatch.setattr(kn.bl, "rounds", None)
    index = bc.build_uniform(graph, p, stride=3, cap=20, propagation="capped")
    assert rows(kn.knn(index, q)) == plain_knn(edges, pois, queries)
