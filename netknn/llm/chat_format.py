"""Chat formatting by perspective rotation; DataFrame functions only.

Each conversation is rendered once for every participant: that speaker's turns become the
assistant's, everyone else is a named user, system turns stay.  The result has a row for each turn of each
rendering, with its text, its place in the rendered dialogue in characters, and the span that training
counts (what the assistant says and its end mark; empty for other turns).  Rows in order of ``position``, joined, are the dialogue.

Places are prefix sums in two levels, so that no conversation has to fit into one task: turns are
dealt out by ranges of (conversation, turn), lengths are added up for each range, and the totals of a
conversation's ranges, few numbers, give the place where each range begins.

Defined results: a null role is the speaker "unknown"; a null text is empty; a null turn comes first; turns
with the same number are ordered by speaker and text; repeated rows are turns of their own; a
conversation with system turns only has no participant and gives no row; start marks inside texts are made harmless.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from netknn.plans.session import cut

# The marks of the rendered format.
START, END = "<|im_start|>", "<|im_end|>"


def rotate(turns: DataFrame, *, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """(conv_id, perspective, position, turn, speaker, role, segment, char_start, char_end, train_start, train_end)."""
    parts = int(turns.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    clean = F.replace(F.coalesce(F.col(text_col), F.lit("")), F.lit("<|im_"), F.lit("<| im_"))
    rows = turns.select(
        F.col(conv_col).alias("conv_id"), F.col(turn_col).alias("turn"), F.coalesce(F.col(role_col), F.lit("unknown")).alias("speaker"), clean.alias("text")
    )
    order = ["turn", "speaker", "text"]
    ranged = cut(rows.repartitionByRange(parts, "conv_id", *order).withColumn("part", F.spark_partition_id()))
    speakers = ranged.where("speaker != 'system'").select(F.col("conv_id").alias("c"), F.col("speaker").alias("perspective")).distinct()
    role = F.when(F.col("speaker") == "system", "system").when(F.col("speaker") == F.col("perspective"), "assistant").otherwise("user")
    head = F.concat(F.lit(START), "role", F.when(F.col("role") == "user", F.concat(F.lit(" name="), "speaker")).otherwise(""), F.lit("\n"))
    seen = ranged.join(speakers, ranged["conv_id"].eqNullSafe(speakers["c"])).drop("c").withColumn("role", role)
    seen = seen.withColumn("head", F.length(head)).withColumn("segment", F.concat(head, "text", F.lit(END + "\n")))
    key = ["conv_id", "perspective"]
    totals = seen.groupBy(*key, "part").agg(F.sum(F.length("segment")).alias("chars"), F.count("*").alias("turns"))
    before = Window.partitionBy(*key).orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    base = totals.select(
        *[F.col(c).alias(f"b_{c}") for c in (*key, "part")], F.coalesce(F.sum("chars").over(before), F.lit(0)).alias("chars"), F.coalesce(F.sum("turns").over(before), F.lit(0)).alias("turns")
    )
    same = seen["conv_id"].eqNullSafe(base["b_conv_id"]) & (seen["perspective"] == base["b_perspective"]) & (seen["part"] == base["b_part"])
    inside = Window.partitionBy(*key, "part").orderBy(*order)
    placed = (
        seen.withColumn("row", F.row_number().over(inside))
        .withColumn("to", F.sum(F.length("segment")).over(inside.rowsBetween(Window.unboundedPreceding, 0)))
        .join(base, same)
        .withColumn("char_end", F.col("chars") + F.col("to"))
        .withColumn("char_start", F.col("char_end") - F.length("segment"))
    )
    trained = F.col("role") == "assistant"
    return placed.select(
        F.col("conv_id").alias(conv_col),
        "perspective",
        (F.col("turns") + F.col("row")).alias("position"),
        F.col("turn").alias(turn_col),
        "speaker",
        "role",
        "segment",
        "char_start",
        "char_end",
        F.when(trained, F.col("char_start") + F.col("head")).otherwise(F.col("char_end")).alias("train_start"),
        F.when(trained, F.col("char_end") - 1).otherwise(F.col("char_end")).alias("train_end"),
    )
