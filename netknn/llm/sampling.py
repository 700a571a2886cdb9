"""Bounded samples of labelled ids, each label's share by hash."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def by_label(labelled: DataFrame, per_label: int) -> DataFrame:
    """(id, y, k): of ``labelled(id, y)`` without repeats about the ``per_label`` ids of least hash for each label, numbered from 1.

    A threshold on the hash, set from the label's own count, leaves a bounded number of ids for the numbering,
    so that a label's ids never meet in one task however many there are.
    """
    known = labelled.select("id", "y").distinct().withColumn("u", F.pmod(F.xxhash64("id"), F.lit(1 << 40)) / float(1 << 40))
    counts = known.groupBy("y").agg(F.count("*").alias("n"))
    few = known.join(F.broadcast(counts) if counts.limit(10_001).count() <= 10_000 else counts, "y").where(F.col("u") < (1.2 * per_label + 200) / F.col("n"))
    rank = F.row_number().over(Window.partitionBy("y").orderBy("u", "id"))
    return few.withColumn("k", rank).where(F.col("k") <= per_label).select("id", "y", "k")
