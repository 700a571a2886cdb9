"""Streams of queries and check-ins.

Every operator here takes and returns a streaming DataFrame; the static index is read when the query starts,
but for ``knn_batches``, which picks up a new index between batches.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterable, Iterator

import pandas as pd

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from netknn.operators import anchors as an
from netknn.operators import knn as kn
from netknn.operators import mixture as mx
from netknn.operators.graphkernel import expand_query
from netknn.operators.mixture import Mixture
from netknn.plans import planner
from netknn.plans.session import ensure_checkpoint_dir, local
from netknn.schema import BeaconIndex


def read_stream(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    """A given table as a stream of its files."""
    path = f"{sf_dir.rstrip('/')}/{table}.parquet"
    schema = spark.read.parquet(path).schema
    files = path if _is_folder(spark, path) else f"{sf_dir.rstrip('/')}/{table}*.parquet"
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").parquet(files)
    # Watermarks want timestamps with a zone.
    zoned = {f.name: F.col(f.name).cast("timestamp") for f in schema if f.dataType.typeName() == "timestamp_ntz"}
    return stream.withColumns(zoned) if zoned else stream


def _is_folder(spark: SparkSession, path: str) -> bool:
    jvm = spark.sparkContext._jvm
    place = jvm.org.apache.hadoop.fs.Path(path)
    return place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(place).isDirectory()


def run_to_end(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Process what is there now and return what came out.

    Appended rows go to files in the shared checkpoint folder, so that answers never gather in the driver; "complete"
    results, one row for each group, are kept by the memory sink.
    """
    spark = stream.sparkSession
    if mode == "append":
        ensure_checkpoint_dir(spark)
        folder = f"{spark.sparkContext.getCheckpointDir()}/{name}-{uuid.uuid4().hex}"
        q = stream.writeStream.format("parquet").option("path", f"{folder}/rows").option("checkpointLocation", f"{folder}/state").queryName(name).trigger(availableNow=True).start()
    else:
        q = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    try:
        q.awaitTermination()
    finally:
        q.stop()
    return spark.read.schema(stream.schema).parquet(f"{folder}/rows") if mode == "append" else spark.table(name)


def knn_stream(queries: DataFrame, index: BeaconIndex) -> DataFrame:
    """(query_id, rank, poi_id, dist) for a stream of (query_id, edge_id, off, k); no state is kept.

    Positions come from joins with static tables; the search runs in workers that hold graph and index of a checked size.
    """
    if not planner.fits(index.graph.gaps) or not planner.fits(index.tuples, each=planner.BYTES_PER_OFFER):
        raise ValueError("graph or index is too large for every worker; use knn_batches")
    spark = index.tuples.sparkSession
    offers = index.tuples.select("anchor_id", "poi_id", "dist").unionByName(index.ends.select("anchor_id", "poi_id", "dist"))
    held = kn.Offers(local(index.graph.gaps.drop("gap_id")), local(offers))
    direct: dict[int, list[tuple[int, int]]] = {}
    for g, p, off in local(index.ends.select("gap_id", "poi_id", "goff").distinct()).itertuples(index=False):
        direct.setdefault(int(g), []).append((int(p), int(off)))
    shared = spark.sparkContext.broadcast((held, direct))
    radius = max(index.stride_hot, index.stride_cold) * index.graph.spacing
    at = an.to_gap(queries.select("query_id", "edge_id", "off", "k"), index.graph).join(index.graph.gaps, "gap_id").select("query_id", "k", "gap_id", "goff", "a", "b", "len")

    def run(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        known, here = shared.value
        for batch in batches:
            out = []
            for query_id, k, gap, goff, a, b, size in batch.itertuples(index=False):
                ends = zip(known.graph.index([a, b]).tolist(), (goff, size - goff), strict=True)
                near = [(p, abs(off - goff)) for p, off in here.get(gap, ())]
                answer, _ = expand_query(known.graph, [(n, d) for n, d in ends if n >= 0], near, known.by_node, k, radius)
                out += [(query_id, rank, p, d) for rank, (d, p) in enumerate(answer, 1)]
            yield pd.DataFrame(out, columns=["query_id", "rank", "poi_id", "dist"])

    return at.mapInPandas(run, kn.ANSWERS)


def knn_batches(queries: DataFrame, index: Callable[[], BeaconIndex], sink: Callable[[DataFrame, int], None]):
    """Start a query that answers every micro-batch by the join form of kNN and hands the answers to ``sink``."""

    def each(batch: DataFrame, number: int) -> None:
        sink(kn.knn(index(), batch), number)

    return queries.writeStream.foreachBatch(each)


def checkin_windows(stream: DataFrame, width: str, slide: str | None = None, watermark: str = "1 hour", by: str = "user_id") -> DataFrame:
    """Check-ins per tumbling or sliding window; those later than the watermark are dropped."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return stream.withWatermark("ts", watermark).groupBy(w, by).agg(F.count("*").alias("checkins"))


def checkin_sessions(stream: DataFrame, gap: str, watermark: str = "1 hour", by: str = "user_id") -> DataFrame:
    return stream.withWatermark("ts", watermark).groupBy(F.session_window("ts", gap), by).agg(F.count("*").alias("checkins"))


def zone_drift(stream: DataFrame, model: Mixture, width: str, watermark: str = "1 hour") -> DataFrame:
    """Mean log-likelihood of each window's check-ins under the present zones; a falling value calls for a new fit."""
    scored = mx._scored(stream, model)
    return scored.withWatermark("ts", watermark).groupBy(F.window("ts", width)).agg(F.avg("_ll").alias("mean_loglik"), F.count("*").alias("checkins"))


def activity_join(queries: DataFrame, checkins: DataFrame, minutes: int, watermark: str = "1 hour") -> DataFrame:
    """Queries with the check-ins of the same user within so many minutes on either side."""
    q = queries.withWatermark("ts", watermark).select(F.col("user_id").alias("q_user"), F.col("ts").alias("q_ts"), "query_id")
    c = checkins.withWatermark("ts", watermark).select("user_id", "ts", "event_id")
    near: Column = (F.col("ts") >= F.col("q_ts") - F.expr(f"INTERVAL {minutes} MINUTES")) & (F.col("ts") <= F.col("q_ts") + F.expr(f"INTERVAL {minutes} MINUTES"))
    return q.join(c, (F.col("q_user") == F.col("user_id")) & near).select("query_id", "event_id", "user_id", "q_ts", "ts")


def dedupe_queries(stream: DataFrame, watermark: str = "1 hour") -> DataFrame:
    """Each query id once within the watermark."""
    return stream.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["query_id"])


def moved(stream: DataFrame, ttl_ms: int = 24 * 3600 * 1000) -> DataFrame:
    """Rows (user_id, ts, edge_id, off, k) of users whose edge differs from their last one; the last edge is the only state and expires."""
    from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

    class LastEdge(StatefulProcessor):
        def init(self, handle: StatefulProcessorHandle) -> None:
            self.last = handle.getValueState("last", "edge_id long", ttl_ms)

        def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
            out = []
            for batch in rows:
                for row in batch.sort_values("ts").itertuples(index=False):
                    known = self.last.get() if self.last.exists() else None
                    if known is None or known[0] != row.edge_id:
                        self.last.update((int(row.edge_id),))
                        out.append((key[0], row.ts, row.edge_id, row.off, row.k))
            yield pd.DataFrame(out, columns=["user_id", "ts", "edge_id", "off", "k"])

        def close(self) -> None:
            pass

    return stream.groupBy("user_id").transformWithStateInPandas(
        statefulProcessor=LastEdge(), outputStructType="user_id long, ts timestamp, edge_id long, off long, k int", outputMode="Append", timeMode="ProcessingTime"
    )


def continuous_knn(stream: DataFrame, index: BeaconIndex) -> DataFrame:
    """Answers for users, searched again only when they have moved to another edge."""
    changed = moved(stream)
    return knn_stream(changed.select(F.xxhash64("user_id", "ts").alias("query_id"), "edge_id", "off", "k"), index)
