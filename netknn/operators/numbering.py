"""Consecutive numbers in a global order without bringing the rows into one task."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from netknn.plans.session import cut


def number_rows(df: DataFrame, order: list[str], name: str) -> DataFrame:
    """``df`` with ``name``: 0, 1, 2, ... in the order of the columns ``order``, which must tell all rows apart.

    Rows are dealt out by ranges and numbered inside each; the ranges' row counts, one number
    for each, give where a range begins.
    """
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged = cut(df.repartitionByRange(parts, *order).withColumn("_part", F.spark_partition_id()))
    counts = {r["_part"]: r["count"] for r in ranged.groupBy("_part").count().collect()}
    base, at = [], 0
    for part in range(max(counts, default=0) + 1):
        base.append(at)
        at += counts.get(part, 0)
    inside = Window.partitionBy("_part").orderBy(*order)
    starts = F.array(*[F.lit(b).cast("long") for b in base])
    return ranged.withColumn(name, F.row_number().over(inside).cast("long") - 1 + F.get(starts, F.col("_part"))).drop("_part")
