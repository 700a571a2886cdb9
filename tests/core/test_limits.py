import pytest
from pyspark.sql import functions as F

from netknn.operators import anchors as an
from netknn.operators import expand as ex
from netknn.operators import mixture as mx
from netknn.schema import Network


def line(spark, weights):
    nodes = spark.createDataFrame([(i, float(i), 0.0) for i in range(len(weights) + 1)], "node_id long, x double, y double")
    edges = spark.createDataFrame([(i, i, i + 1, w) for i, w in enumerate(weights)], "edge_id long, u long, v long, w long")
    return Network(nodes, edges)


def test_one_checkin_and_missing_places(spark):
    one = spark.createDataFrame([(1, 2.0, 3.0)], "event_id long, x double, y double")
    model = mx.fit_mixture(one, 1)
    assert model.k == 1 and model.n == 1 and (model.clusters[0].mu_x, model.clusters[0].mu_y) == (2.0, 3.0)
    rows = [(i, float(i % 5), float(i % 3)) for i in range(20)]
    with_lost = spark.createDataFrame([*rows, (99, None, 1.0), (100, 1.0, None)], "event_id long, x double, y double")
    model, plain = mx.fit_mixture(with_lost, 1), mx.fit_mixture(spark.createDataFrame(rows, "event_id long, x double, y double"), 1)
    assert model.n == 20 and abs(mx.bic(model) - mx.bic(plain)) < 1e-9


def test_segment_with_too_many_gaps_is_refused(spark):
    net = line(spark, [1 << 22])
    with pytest.raises(ValueError, match="too long"):
        an.deploy(net, 1)
    assert an.deploy(net, 1 << 10).gaps.count() == 1 << 12


def test_default_tiles_keep_a_segment_by_its_start(spark):
    graph = an.deploy(line(spark, [100] * 6), 10)
    tiles = ex.default_tiles(graph, anchors_per_tile=1000)
    assert tiles.select("tile").distinct().count() == 1 and tiles.count() == graph.anchors.count()
    assert ex.default_tiles(an.deploy(Network(line(spark, [5]).nodes.withColumn("x", F.lit(None).cast("double")), line(spark, [5]).edges), 10)).count() == 2
