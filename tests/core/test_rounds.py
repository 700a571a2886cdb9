import os
import random

from netknn.operators import anchors as an
from netknn.operators import beacons as bc
from netknn.operators import knn as kn
from netknn.plans.session import ensure_checkpoint_dir
from tests.core.test_engine import made, plain_knn, random_case, rows


def files(spark):
    root = spark.sparkContext.getCheckpointDir().removeprefix("file:")
    return {name for name in os.listdir(root) if os.listdir(os.path.join(root, name))}


def test_rounds_leave_no_files_but_the_last(spark, monkeypatch):
    """Every round kept its checkpoint, and the balls of all sources were there at once."""
    ensure_checkpoint_dir(spark)
    monkeypatch.setattr(kn, "BATCH", 8)
    dropped, drop = [], kn.drop
    monkeypatch.setattr(kn, "drop", lambda *frames: dropped.append([f.count() for f in frames]) or drop(*frames))
    edges, pois, queries = random_case(3)
    net, p, q = made(spark, edges, pois, queries)
    graph = an.deploy(net, 1000)
    kept = files(spark)
    index = bc.build_uniform(graph, p, stride=2, cap=4, propagation="capped", strategy="frontier")
    assert len(files(spark) - kept) <= 4  # ends, arcs, labels, tuples
    kept = files(spark)
    assert rows(kn.knn(index, q, strategy="frontier")) == plain_knn(edges, pois, queries)
    assert len(dropped) > 1
    assert len(files(spark) - kept) <= 5 + len(dropped)  # places, ends, sources, arcs, offers, answers
