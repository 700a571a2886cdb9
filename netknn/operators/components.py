"""Connected components of a link table by alternating star contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netknn.plans.session import cut, drop


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """One contraction: each node's larger (or smaller) neighbours are linked to its least neighbour instead.

    The least neighbour is an aggregate, so a hub's neighbours never meet in one task;
    the join with it is one that adaptive execution may split.
    """
    if large:
        both = edges.unionAll(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    else:
        both = edges  # a > b: the neighbours that are smaller than a
    least = both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("m"))
    least = least.select("node", F.least("node", "m").alias("m"))
    joined = both.join(least, both["a"] == least["node"])
    if large:
        out = joined.where(F.col("b") > F.col("a")).select(F.col("b").alias("a"), F.col("m").alias("b"))
    else:
        out = joined.select(F.col("b").alias("a"), F.col("m").alias("b")).unionAll(
            least.select(F.col("node").alias("a"), F.col("m").alias("b"))
        )
    return out.where(F.col("a") != F.col("b")).select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()


def components(edges: DataFrame) -> DataFrame:
    """(node, component) for every node of ``edges(a, b)``; component is the least node reachable.

    Rounds of large and small stars go on until nothing changes; every round is written to
    the shared checkpoint folder, and only its row count and digest reach the driver.  A round drops the
    files of that before and has the driver collect what its plan and tasks left.
    Loops and repeated edges are allowed; a node whose only edge is a loop has no row.
    """
    now = cut(
        edges.where(F.col("a") != F.col("b")).select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    )
    before = None
    while True:
        digest = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if digest[0] == 0 or digest == before:
            break
        before = digest
        last, now = now, cut(_star(_star(now, large=True), large=False))
        drop(last)
    return now.select(F.col("a").alias("node"), F.col("b").alias("component")).unionAll(
        now.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct()
    )
