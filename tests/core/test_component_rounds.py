from pathlib import Path

from netknn.operators.components import components
from netknn.plans.session import ensure_checkpoint_dir, trim_native


def test_rounds_leave_only_the_last_files(spark):
    ensure_checkpoint_dir(spark)
    folder = Path(spark.sparkContext.getCheckpointDir().removeprefix("file:"))
    there = set(folder.glob("rdd-*"))
    path = spark.createDataFrame([(i, i + 1) for i in range(64)] + [(100, 101), (7, 7)], "a long, b long")
    found = components(path)
    # Shuffled numbers would need more rounds; a path already needs several.
    assert len(set(folder.glob("rdd-*")) - there) == 1
    assert {(r["node"], r["component"]) for r in found.collect()} == {(i, 0) for i in range(65)} | {(100, 100), (101, 100)}


def test_native_memory_is_given_back(spark):
    assert trim_native(spark) is True
