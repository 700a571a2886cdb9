import datetime as dt
import math

from pyspark.sql import functions as F

from netknn.operators import anchors as an
from netknn.operators import beacons as bc
from netknn.operators import knn as kn
from netknn.operators import mixture as mx
from netknn.operators import network as nw
from netknn.operators import sql as sq
from netknn.sources import fixtures as fx
from netknn.sources import networks as ns
from netknn.streaming import streams as st


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def test_files_and_generated_lattice(spark, tmp_path):
    net = ns.generated_lattice(spark, 5, 3)
    assert net.edges.count() == 40 and net.nodes.count() == 25
    assert nw.degrees(net).groupBy("degree").count().where("degree = 2").first()["count"] == 4
    for fmt in ("parquet", "orc", "json", "csv"):
        ns.write_network(net, f"{tmp_path}/{fmt}", fmt)
        again = ns.read_network(spark, f"{tmp_path}/{fmt}/nodes", f"{tmp_path}/{fmt}/edges", fmt)
        assert rows(again.edges) == rows(net.edges) and again.nodes.count() == 25
    assert {r["w"] for r in ns.read_network(spark, f"{tmp_path}/csv/nodes", f"{tmp_path}/csv/edges", "csv", scale=10).edges.collect()} == {30}


def test_snap_finds_the_nearest_node(spark):
    net = ns.generated_lattice(spark, 6)
    points = spark.createDataFrame([(1, 0.2, 0.1), (2, 4.6, 2.4), (3, 100.0, -50.0), (4, 0.5, 0.0)], "event_id long, x double, y double")
    got = {r["event_id"]: (r["node_id"], round(r["snap_dist"], 6)) for r in nw.snap(points, net, id_col="event_id").collect()}
    assert got == {1: (0, round(math.hypot(0.2, 0.1), 6)), 2: (17, round(math.hypot(0.4, 0.4), 6)), 3: (5, round(math.hypot(95, 50), 6)), 4: (0, 0.5)}


def test_mixture_finds_two_clusters_and_likelihood_never_falls(spark):
    import random

    rnd = random.Random(3)
    points = [(i, rnd.gauss(0, 1), rnd.gauss(0, 1)) for i in range(300)] + [(1000 + i, rnd.gauss(12, 2), rnd.gauss(5, 2)) for i in range(200)]
    df = spark.createDataFrame(points, "event_id long, x double, y double").cache()
    for search in ("grow", "split"):
        choice = mx.choose_k(df, 5, search=search, max_iter=40)
        assert choice.model.k == 2
        assert all(b >= a - 1e-6 for a, b in zip(choice.model.trace, choice.model.trace[1:]))
        assert abs(sum(c.pi for c in choice.model.clusters) - 1) < 1e-9
    for family, model in mx.choose_family(df, 2, max_iter=20).items():
        assert model.k == 2 and model.family == family


def test_streams(spark, tmp_path):
    net = fx.inline(spark, fx.TOY_ROADS)
    pois = spark.createDataFrame([(1, 0, 3, 0), (2, 6, 5, 0)], "poi_id long, edge_id long, off long, category int")
    index = bc.build_uniform(an.deploy(net, 14), pois, stride=2)
    queries = [(i, i % 8, 2, 2) for i in range(12)]
    q = spark.createDataFrame(queries, "query_id long, edge_id long, off long, k int")
    q.write.parquet(f"{tmp_path}/q")
    want = rows(kn.knn(index, q))
    stream = spark.readStream.schema(q.schema).parquet(f"{tmp_path}/q")
    assert rows(st.run_to_end(st.knn_stream(stream, index), "test_knn_stream")) == want
    held = []
    started = st.knn_batches(stream, lambda: index, lambda df, n: held.extend(rows(df))).trigger(availableNow=True).start()
    started.awaitTermination()
    assert sorted(held) == want
    sq.register_knn(spark, index, "toy_lookup")
    sq.place_queries(index, q).createOrReplaceTempView("toy_queries")
    assert rows(spark.sql("SELECT * FROM toy_lookup(TABLE(toy_queries) PARTITION BY gap_id)")) == want


def test_windows_sessions_joins_and_duplicates(spark, tmp_path):
    t0 = dt.datetime(2024, 1, 1)
    events = [(i, i % 2, t0 + dt.timedelta(minutes=10 * i), float(i), 1.0) for i in range(24)]
    df = spark.createDataFrame(events, "event_id long, user_id long, ts timestamp, x double, y double")
    df.write.parquet(f"{tmp_path}/e")

    def stream():
        return spark.readStream.schema(df.schema).parquet(f"{tmp_path}/e")

    assert {r["checkins"] for r in st.run_to_end(st.checkin_windows(stream(), "1 hour"), "test_windows", "complete").collect()} == {3}
    assert st.run_to_end(st.checkin_windows(stream(), "1 hour", "30 minutes"), "test_sliding", "complete").count() == 18
    sessions = st.run_to_end(st.checkin_sessions(stream(), "25 minutes"), "test_sessions", "complete")
    assert sorted(r["checkins"] for r in sessions.collect()) == [12, 12]
    asked = stream().select("user_id", "ts", F.col("event_id").alias("query_id"))
    near = st.run_to_end(st.activity_join(asked, stream(), 20), "test_near")
    assert near.count() == 24 + 2 * 22
    twice = asked.withColumn("query_id", F.col("query_id") % 5)
    assert st.run_to_end(st.dedupe_queries(twice), "test_twice").count() == 5
    model = mx.Mixture((mx.Cluster(1.0, 12.0, 1.0, 25.0, 25.0),))
    assert st.run_to_end(st.zone_drift(stream(), model, "2 hours"), "test_drift", "complete").count() == 2
