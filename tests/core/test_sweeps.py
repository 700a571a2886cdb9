import random

import numpy as np
import pandas as pd
import pytest

from netknn.operators.graphkernel import Compact, label_search
from netknn.operators.sweeps import Chains, batches


def graphs():
    rnd = random.Random(4)
    for _ in range(60):
        n = rnd.randint(2, 40)
        yield rnd, [(rnd.randrange(n), rnd.randrange(n), rnd.randint(1, 4)) for _ in range(rnd.randint(1, 60))]
    yield rnd, [(k, (k + 1) % 9, 2) for k in range(9)] + [(20 + k, 21 + k, 1 + k % 3) for k in range(15)] + [(50, 50, 3), (60, 61, 2), (60, 61, 2)]


@pytest.mark.parametrize("stride", [1, 2, 3, 7])
def test_sweeps_give_the_labels_of_single_searches(stride):
    for rnd, gaps in graphs():
        g = Compact.of(pd.DataFrame(gaps, columns=["a", "b", "len"]))
        chains = Chains.of(g)
        for pois in (1, 5):  # batches one after another share the order
            seeds = [(p, rnd.randrange(len(g.ids)), rnd.randrange(4), False) for p in range(pois) for _ in range(2)]
            want = {(p, n): (d, c) for p in range(pois) for _, n, d, c, _ in label_search(g, [s for s in seeds if s[0] == p], lambda node, hot: stride, None)}
            batch = chains.batch(*(np.array(x) for x in zip(*[s[:3] for s in seeds])), pois)
            rows, nodes = (x.ravel() for x in np.mgrid[0:pois, 0 : len(g.ids)])
            dist, count = batch.of_pairs(rows, nodes, stride)
            got = {(int(r), int(n)): (int(d), int(c)) for r, n, d, c in zip(rows, nodes, dist, count) if d < chains.far}
            assert got == want
            whole = batch.everywhere()
            assert [int(whole[n, r]) for r, n in zip(rows, nodes)] == [int(min(d, chains.far)) for d in dist]


def test_batches_have_every_poi_once_and_keep_to_a_tile():
    poi, tile = np.array([3, 0, 0, 2, 5, 1, 4, 4]), np.array(["a", "b", "b", "a", "a", "b", "b", "b"])
    runs = sorted((ids.tolist(), sorted(poi[rows].tolist())) for ids, rows in batches(poi, tile, 2))
    assert runs == [([0], [0, 0]), ([1, 4], [1, 4, 4]), ([2], [2]), ([3, 5], [3, 5])]
    assert list(batches(poi[:0], tile[:0], 2)) == []


def test_looked_up_labels_are_those_of_whole_expansions(spark, monkeypatch):
    from netknn.operators import anchors as an
    from netknn.operators import expand as ex
    from tests.core.test_engine import made, random_case, rows

    net, p, _ = made(spark, *random_case(7))
    graph = an.deploy(net, 4)
    ends = ex.poi_ends(p, graph).localCheckpoint()
    for stride, reach in ((3, None), (1, 9)):
        labels = ex.expand(ends, graph, stride_hot=stride, stride_cold=stride, reach=reach).drop("parent").localCheckpoint()
        wanted = labels.select("poi_id", "anchor_id").where("(poi_id + anchor_id) % 3 > 0").unionByName(spark.createDataFrame([(0, 999_999), (77_777, 2)], "poi_id long, anchor_id long"))
        want = rows(labels.join(wanted, ["poi_id", "anchor_id"], "left_semi"))
        for together in (96, 1):
            monkeypatch.setattr(ex, "TOGETHER", together)
            with monkeypatch.context() as m:
                m.setattr(ex, "label_search", None)  # no search of each POI on its own
                assert rows(ex.expand(ends, graph, stride_hot=stride, stride_cold=stride, reach=reach, wanted=wanted)) == want != []
        one = ex.expand(ends, graph, stride_hot=stride, stride_cold=stride, reach=reach, wanted=wanted, strategy="replicated")
        assert rows(one) == want


def test_the_driver_takes_rows_as_columns(spark, monkeypatch):
    from netknn.operators import anchors as an
    from netknn.operators import beacons as bc
    from netknn.operators import measures as ms
    from tests.core.test_engine import made, random_case

    monkeypatch.setattr(type(spark.range(1)), "toPandas", lambda df: pytest.fail("rows as objects on the driver"))
    net, p, _ = made(spark, *random_case(3))
    index = bc.build_uniform(an.deploy(net, 6), p, stride=3, cap=4, propagation="capped")
    assert ms.sound_tuples(index, p).first()["mismatches"] == 0
