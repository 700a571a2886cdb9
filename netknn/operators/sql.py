"""What SQL users call: a table function for kNN and scalar functions that Catalyst inlines."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from netknn.operators import knn as kn
from netknn.operators.graphkernel import expand_query
from netknn.plans import planner
from netknn.plans.session import local
from netknn.schema import BeaconIndex


def register_functions(spark: SparkSession) -> None:
    """``zone_density(x, y, mu_x, mu_y, sigma)`` and ``speedup_bound(alpha, beta)``."""
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION zone_density(x DOUBLE, y DOUBLE, mu_x DOUBLE, mu_y DOUBLE, sigma DOUBLE) RETURNS DOUBLE "
        "RETURN exp(-(pow(x - mu_x, 2) + pow(y - mu_y, 2)) / (2 * sigma * sigma)) / (2 * pi() * sigma * sigma)"
    )
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION speedup_bound(alpha DOUBLE, beta DOUBLE) RETURNS DOUBLE RETURN pow(least(alpha, beta), 2) / 4")


def register_knn(spark: SparkSession, index: BeaconIndex, name: str = "knn_lookup") -> None:
    """``SELECT * FROM knn_lookup(TABLE(q) PARTITION BY gap_id)`` over rows (query_id, k, gap_id, goff).

    ``place_queries`` gives the two position columns.  Graph and index, of a checked size, are sent to the workers.
    """
    if not planner.fits(index.graph.gaps) or not planner.fits(index.tuples, each=planner.BYTES_PER_OFFER):
        raise ValueError("graph or index is too large for every worker; use knn()")
    offers = index.tuples.select("anchor_id", "poi_id", "dist").unionByName(index.ends.select("anchor_id", "poi_id", "dist"))
    gaps = local(index.graph.gaps)
    held = kn.Offers(gaps.drop(columns="gap_id"), local(offers))
    sides = {g: (a, b, n) for g, a, b, n in zip(*(gaps[c].tolist() for c in ("gap_id", "a", "b", "len")), strict=True)}
    direct: dict[int, list[tuple[int, int]]] = {}
    for g, p, off in local(index.ends.select("gap_id", "poi_id", "goff").distinct()).itertuples(index=False):
        direct.setdefault(int(g), []).append((int(p), int(off)))
    shared = spark.sparkContext.broadcast((held, sides, direct))
    radius = max(index.stride_hot, index.stride_cold) * index.graph.spacing

    @F.udtf(returnType="query_id: bigint, rank: int, poi_id: bigint, dist: bigint")
    class Lookup:
        def eval(self, row):
            known, ends, here = shared.value
            gap, goff = row["gap_id"], row["goff"]
            a, b, size = ends[gap]
            seeds, near = [], [(p, abs(off - goff)) for p, off in here.get(gap, ())]
            for anchor, d in ((a, goff), (b, size - goff)):
                node = int(known.graph.index([anchor])[0])
                if node >= 0:
                    seeds.append((node, d))
            answer, _ = expand_query(known.graph, seeds, near, known.by_node, row["k"], radius)
            for rank, (d, p) in enumerate(answer, 1):
                yield row["query_id"], rank, p, d

    spark.udtf.register(name, Lookup)


def place_queries(index: BeaconIndex, queries):
    """(query_id, k, gap_id, goff) for the table function."""
    return kn.positions(queries, index.graph).select("query_id", "k", "gap_id", "goff")
