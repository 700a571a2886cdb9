"""What an index costs to build and store, what a query visits, and whether answers are right."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from netknn.operators import ball as bl  # noqa: F401
from netknn.operators import expand as ex
from netknn.operators import knn as kn
from netknn.operators.mixture import Choice
from netknn.plans.session import cut
from netknn.schema import BeaconIndex, Network

TUPLE_BYTES = 8 + 4 + 8 + 8


def timed_build(name: str, build: Callable[[], BeaconIndex]) -> tuple[BeaconIndex, dict]:
    """An index and its set-up time; counting the tuples makes the build run."""
    began = time.perf_counter()
    index = build()
    tuples = index.tuples.count()
    return index, {"method": name, "seconds": time.perf_counter() - began, "tuples": tuples}


def storage_report(index: BeaconIndex) -> DataFrame:
    """One row: tuples, beacons, anchors, longest list, and bytes of the plain relation."""
    t = index.tuples.agg(F.count("*").alias("tuples"), F.countDistinct("anchor_id").alias("beacons"), F.coalesce(F.max("rank"), F.lit(0)).alias("longest"))
    anchors = index.graph.anchors.agg(F.count("*").alias("anchors"))
    return t.join(F.broadcast(anchors)).withColumn("bytes", F.col("tuples") * TUPLE_BYTES)  # two single rows


def storage_estimate(net: Network, spacing: int, cap: int) -> DataFrame:
    """One row: cap times whole weight over spacing, the bound on tuples."""
    return net.edges.agg(F.round(F.sum("w") * cap / spacing, 6).alias("tuples_estimate"))


def visited(index: BeaconIndex, queries: DataFrame, *, radius: str = "zone") -> DataFrame:
    """(query_id, visited_nodes, visited_weight, beacons, tuples, beacons_est, tuples_est) of a whole ball."""
    placed, balls = kn.query_balls(index, queries, radius=radius)
    balls = cut(balls)
    spot = placed.groupBy(F.col("place").alias("source_id")).agg(F.max("radius").alias("radius"), F.first("gap_id").alias("own"), F.first("goff").alias("goff"))
    nodes = balls.groupBy("source_id").agg(F.count("*").alias("visited_nodes"))
    arcs = index.graph.gaps.select("gap_id", "len", F.explode(F.array("a", "b")).alias("anchor_id"))
    inside = balls.join(spot, "source_id").join(arcs, "anchor_id").where(F.col("gap_id") != F.col("own"))
    covered = inside.groupBy("source_id", "gap_id").agg(F.least(F.max("len"), F.sum(F.least(F.col("len"), F.col("radius") - F.col("dist")))).alias("part"))
    own = spot.join(index.graph.gaps.select(F.col("gap_id").alias("own"), "len"), "own").select(
        "source_id", F.col("own").alias("gap_id"), (F.least("goff", "radius") + F.least(F.col("len") - F.col("goff"), F.col("radius"))).alias("part")
    )
    weight = covered.unionByName(own).groupBy("source_id").agg(F.sum("part").alias("visited_weight"))
    lists = index.tuples.groupBy("anchor_id").agg(F.count("*").alias("n"))
    met = balls.join(lists, "anchor_id").groupBy("source_id").agg(F.count("*").alias("beacons"), F.sum("n").alias("tuples"))
    per_place = weight.join(nodes, "source_id", "left").join(met, "source_id", "left").na.fill(0)
    most = index.cap or 0
    estimate = F.col("visited_weight") / index.graph.spacing
    return placed.select("query_id", F.col("place").alias("source_id")).join(per_place, "source_id").select(
        "query_id", "visited_nodes", "visited_weight", "beacons", "tuples", F.round(estimate, 6).alias("beacons_est"), F.round(estimate * most, 6).alias("tuples_est")
    )


def modelled_cost(costs: DataFrame, spacing: int, cap: int) -> DataFrame:
    """(query_id, cost): V' log V' plus the cap times the visited weight over the spacing."""
    v = F.col("visited_nodes")
    return costs.select("query_id", F.round(v * F.log(F.greatest(v, F.lit(1))) + cap * F.col("visited_weight") / spacing, 6).alias("cost"))


def beacon_multiplicity(index: BeaconIndex, queries: DataFrame) -> DataFrame:
    """(query_id, poi_id, n): how many beacons within the radius know each POI."""
    placed, balls = kn.query_balls(index, queries)
    met = balls.join(index.tuples, "anchor_id").groupBy(F.col("source_id").alias("place"), "poi_id").agg(F.count("*").alias("n"))
    return placed.select("query_id", "place").join(met, "place").select("query_id", "poi_id", "n")


def response_time(run: Callable[[], DataFrame], repeats: int, spark: SparkSession) -> DataFrame:
    """(run, seconds) of materialising a batch of answers."""
    rows = []
    for k in range(repeats):
        began = time.perf_counter()
        run().write.format("noop").mode("overwrite").save()
        rows.append((k, time.perf_counter() - began))
    return spark.createDataFrame(rows, "run int, seconds double")


def exactness(answers: DataFrame, truth: DataFrame) -> DataFrame:
    """(query_id, recall, max_abs_error) by distance at each rank, so that ties aren't errors."""
    t = truth.select("query_id", "rank", F.col("dist").alias("true_dist"))
    both = t.join(answers.select("query_id", "rank", "dist"), ["query_id", "rank"], "left")
    hit = F.when(F.col("dist") == F.col("true_dist"), 1.0).otherwise(0.0)
    return both.groupBy("query_id").agg(F.avg(hit).alias("recall"), F.max(F.abs(F.coalesce("dist", F.lit(1 << 40)) - F.col("true_dist"))).alias("max_abs_error"))


def sound_tuples(index: BeaconIndex, pois: DataFrame) -> DataFrame:
    """(mismatches, tuples): stored distances that differ from those of an expansion from every POI.

    Only labels of stored pairs are handed on.  It goes as far as the largest stored distance: a tuple whose true distance is beyond that has no label and differs as well.
    """
    most = index.tuples.agg(F.coalesce(F.max("dist"), F.lit(0))).first()[0]
    labels = ex.expand(cut(ex.poi_ends(pois, index.graph)), index.graph, stride_hot=1, stride_cold=1, reach=most, wanted=index.tuples.select("poi_id", "anchor_id"))
    both = index.tuples.join(labels.select("anchor_id", "poi_id", F.col("dist").alias("true_dist")), ["anchor_id", "poi_id"], "left")
    return both.agg(F.count(F.when(F.col("dist").eqNullSafe(F.col("true_dist")), None).otherwise(1)).alias("mismatches"), F.count("*").alias("tuples"))


def plan_gain(uniform: DataFrame, zoned: DataFrame, zone: DataFrame) -> DataFrame:
    """(hot, queries, gain_nodes, gain_weight, gain_tuples): mean cost of the uniform over that of the zoned plan, by zone."""
    u = uniform.select("query_id", *[F.col(c).alias(f"u_{c}") for c in ("visited_nodes", "visited_weight", "tuples")])
    both = u.join(zoned, "query_id").join(zone, "query_id")
    return both.groupBy("hot").agg(
        F.count("*").alias("queries"),
        *[F.round(F.avg(f"u_{c}") / F.avg(c), 6).alias(g) for c, g in (("visited_nodes", "gain_nodes"), ("visited_weight", "gain_weight"), ("tuples", "gain_tuples"))],
    )


def cost_percentiles(costs: DataFrame) -> DataFrame:
    """(measure, p50, p90, p99) of visited nodes, weight and tuples."""
    long = costs.select(F.explode(F.map_from_arrays(F.array(*[F.lit(c) for c in ("visited_nodes", "visited_weight", "tuples")]), F.array("visited_nodes", "visited_weight", "tuples"))).alias("measure", "value"))
    p = F.percentile_approx("value", F.array(*[F.lit(x) for x in (0.5, 0.9, 0.99)]))
    return long.groupBy("measure").agg(p.alias("p")).select("measure", F.col("p")[0].alias("p50"), F.col("p")[1].alias("p90"), F.col("p")[2].alias("p99"))


def model_report(spark: SparkSession, choices: dict[int, Choice]) -> DataFrame:
    """(k_max, k, loglik, bic, iterations) of what was chosen under each ceiling."""
    from netknn.operators.mixture import bic

    rows = [(ceiling, c.model.k, c.model.loglik, bic(c.model), c.model.iterations) for ceiling, c in choices.items()]
    return spark.createDataFrame(rows, "k_max int, k int, loglik double, bic double, iterations int")
