"""Bounded shortest-path balls around sources on a gap graph."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netknn.operators.expand import directed
from netknn.operators.graphkernel import Compact
from netknn.operators.graphkernel import ball as ball_of
from netknn.plans import planner
from netknn.plans.session import cut, drop, local
from netknn.schema import AnchorGraph


def ball(seeds: DataFrame, graph: AnchorGraph, *, strategy: str | None = None) -> DataFrame:
    """(source_id, anchor_id, dist) of all anchors within each source's radius, which counts as inside.

    ``seeds(source_id, anchor_id, dist, radius)`` are the ends of the source's gap with their distances.
    """
    strategy = strategy or ("replicated" if planner.fits(graph.gaps) else "frontier")
    seeds = seeds.select(F.col("source_id").cast("long").alias("source_id"), "anchor_id", "dist", F.col("radius").cast("double").alias("radius"))
    if strategy == "replicated":
        if not planner.fits(graph.gaps):
            raise ValueError("the gap graph is too large for every worker")
        return _replicated(seeds, graph)
    if strategy == "frontier":
        return _frontier(seeds, graph)
    raise ValueError(f"no strategy {strategy!r}")


def _replicated(seeds: DataFrame, graph: AnchorGraph) -> DataFrame:
    spark = seeds.sparkSession
    compact = spark.sparkContext.broadcast(Compact.of(local(graph.gaps.drop("gap_id"))))  # of a checked size
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))

    def run(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        g: Compact = compact.value
        source, held = None, []
        for batch in batches:
            out: list[tuple[int, int, int]] = []
            node = g.index(batch["anchor_id"])
            for s, n, a, d, r in zip(batch["source_id"].tolist(), node.tolist(), batch["anchor_id"].tolist(), batch["dist"].tolist(), batch["radius"].tolist(), strict=True):
                if s != source:
                    out += _finish(g, source, held)
                    source, held = s, []
                held.append((n, a, d, r))
            yield pd.DataFrame(out, columns=["source_id", "anchor_id", "dist"]).astype("int64")
        yield pd.DataFrame(_finish(g, source, held), columns=["source_id", "anchor_id", "dist"]).astype("int64")

    return seeds.repartition(parts, "source_id").sortWithinPartitions("source_id").mapInPandas(run, "source_id long, anchor_id long, dist long")


def _finish(g: Compact, source, held: list) -> list[tuple[int, int, int]]:
    if source is None:
        return []
    radius = max(h[3] for h in held)
    inside = ball_of(g, [(n, d) for n, _, d, _ in held if n >= 0], radius)
    return [(source, int(g.ids[n]), d) for n, d in inside.items()] + [(source, a, d) for n, a, d, r in held if n < 0 and d <= r]


def _frontier(seeds: DataFrame, graph: AnchorGraph) -> DataFrame:
    return rounds(seeds, cut(arcs_of(graph))).select("source_id", "anchor_id", "dist")


def arcs_of(graph: AnchorGraph) -> DataFrame:
    return directed(graph.gaps).select("src", "to", "len")


def rounds(seeds: DataFrame, arcs: DataFrame) -> DataFrame:
    """Balls by relaxing changed distances over ``arcs`` until none changes, as a frame from ``cut``; each round drops the files of that before."""
    held = cut(seeds.where("dist <= radius").groupBy("source_id", "anchor_id").agg(F.min("dist").alias("dist"), F.max("radius").alias("radius")))
    best, changed = held, held
    while changed.take(1):
        step = changed.join(arcs, changed["anchor_id"] == arcs["src"]).select("source_id", F.col("to").alias("anchor_id"), (F.col("dist") + F.col("len")).alias("dist"), "radius").where("dist <= radius")
        merged = best.withColumn("old", F.col("dist")).unionByName(step.withColumn("old", F.lit(None).cast("long")))
        now, spent = cut(merged.groupBy("source_id", "anchor_id").agg(F.min("dist").alias("dist"), F.max("radius").alias("radius"), F.min("old").alias("old"))), held
        changed = now.where("old is null or old <> dist").drop("old")
        best, held = now.drop("old"), now
        del step, merged, now
        drop(spent)
    return held
