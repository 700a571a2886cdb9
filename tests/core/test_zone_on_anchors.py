from pyspark.sql import functions as F

from netknn.operators import anchors as an
from netknn.operators import mixture as mx
from netknn.operators import zones as zn
from tests.core.test_engine import made, random_case, rows


def test_zone_from_anchors_is_that_of_nodes(spark):
    edges, pois, queries = random_case(3)
    net, _, _ = made(spark, edges, pois, queries)
    at = spark.createDataFrame([(0, 5, 0.0), (1, 53, 0.0), (2, 40, 0.0)], "cluster_id long, node_id long, snap_dist double")
    want = rows(zn.zone_nodes(at, net, 25))
    assert rows(zn.zone_nodes(at, net, 25, graph=an.deploy(net, 6)).select("node_id", "cluster_id", "dist")) == sorted((n, c, d) for n, c, d in want)


def test_weighted_places_fit_as_their_checkins(spark):
    points = spark.createDataFrame([(i, float(i % 7 + 40 * (i % 2)), float(i % 5)) for i in range(300)], "event_id long, x double, y double")
    once = mx.places(points)
    assert once.count() == 70
    whole = mx.choose_k(points, 3, tol=1e-5, max_iter=8).model
    fitted = mx.choose_k(once, 3, tol=1e-5, max_iter=8, weight=F.col("weight")).model
    assert fitted.n == whole.n == 300 and fitted.k == whole.k
    assert all(abs(a.mu_x - b.mu_x) < 1e-6 and abs(a.sxx - b.sxx) < 1e-6 for a, b in zip(fitted.clusters, whole.clusters, strict=True))


def test_checkins_at_one_place_are_snapped_once(spark):
    edges, pois, queries = random_case(3)
    net, _, _ = made(spark, edges, pois, queries)
    points = spark.createDataFrame([(1, 5.2, 0.0), (2, 5.2, 0.0), (3, 31.4, 1.0), (4, None, 0.0)], "event_id long, x double, y double")
    assert [(e, n) for e, n, _ in rows(zn.snap_checkins(points, net))] == [(1, 5), (2, 5), (3, 31)]
