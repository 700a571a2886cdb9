"""Headline timings on the tables of $BENCH_SF_DIR; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "12g")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from netknn import catalog as c
    from netknn.operators import anchors as an
    from netknn.operators import baselines as bs
    from netknn.operators import beacons as bc
    from netknn.operators import knn as kn

    lab = c.Lab(spark, SF_DIR)
    took: dict[str, float] = {}

    def timed(name, make):
        began = time.perf_counter()
        made = make()
        took[name] = round(time.perf_counter() - began, 3)
        print(f"{name}: {took[name]} s", file=sys.stderr, flush=True)
        return made

    def drain(df):
        df.write.format("noop").mode("overwrite").save()

    net = timed("network", lab.network)
    pois, queries = lab.pois(), lab.queries()
    graph = timed("anchors", lambda: an.deploy(net, c.SPACING))
    index = timed("build_uniform_capped", lambda: bc.build_uniform(graph, pois, stride=c.STRIDE, cap=c.CAP, propagation="capped"))
    timed("build_uniform_full", lambda: bc.build_uniform(graph, pois, stride=c.STRIDE, cap=c.CAP, propagation="full"))
    timed("knn_ball_join", lambda: drain(kn.knn(index, queries)))
    timed("knn_early_stop", lambda: drain(kn.knn(index, queries, early_stop=True)))
    timed("knn_expansion", lambda: drain(bs.expansion_knn(graph, pois, queries)))
    regions = timed("build_region_shortcuts", lambda: bs.build_region_shortcuts(graph, pois, [60.0]))
    timed("knn_region_shortcut", lambda: drain(bs.region_knn(graph, regions, queries)))
    records, ends = timed("build_neighbourhoods", lambda: bs.build_neighbourhoods(graph, pois, c.RHO))
    timed("knn_neighbourhood", lambda: drain(bs.neighbourhood_knn(graph, records, ends, c.RHO, queries)))
    flags = timed("zones", lambda: c._flags(lab).count() and c._flags(lab))
    zoned = timed("build_zoned_halo", lambda: bc.build_zoned(graph, pois, flags, cap=c.CAP, propagation="capped"))
    timed("knn_zoned_halo", lambda: drain(kn.knn(zoned, queries)))
    from netknn.sources import fixtures as fx

    wide = timed("continental_network", lambda: fx.generated_streets(spark, 1569, 28))
    points = fx.place(spark.range(100_000).withColumnRenamed("id", "poi_id"), wide, "poi_id", 7919, 13, 31).selectExpr("poi_id", "edge_id", "off", "0 AS category").cache()
    wide_graph = timed("continental_anchors", lambda: an.deploy(wide, c.SPACING))
    wide_index = timed("continental_build_100k_pois", lambda: bc.build_uniform(wide_graph, points, stride=c.STRIDE, cap=c.CAP, propagation="capped"))
    asked = fx.place(spark.range(15_000).withColumnRenamed("id", "query_id"), wide, "query_id", 104729, 7, 17).selectExpr("query_id", "edge_id", "off", "5 AS k")
    timed("continental_knn_15k_queries", lambda: drain(kn.knn(wide_index, asked)))
    sizes = {"continental_edges": wide.edges.count(), "continental_nodes": wide.nodes.count(), "continental_tuples": wide_index.tuples.count(), "uniform": index.tuples.count(), "zoned": zoned.tuples.count(), "region_shortcuts": regions["shortcuts"].count(), "neighbourhoods": records.count()}
    total = round(sum(took.values()), 3)
    print(json.dumps({"metric": "road_knn_total", "value": total, "unit": "sec", "queries": took, "tuples": sizes, "sf": os.path.basename(SF_DIR.rstrip("/"))}))
    spark.stop()


if __name__ == "__main__":
    main()
