"""Helpers around a session that the caller has started: no setting fixed at start is changed here."""

from __future__ import annotations

import gc
import tempfile

import pandas as pd
from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    """Make ``DataFrame.checkpoint`` usable.

    The shared folder named by ``spark.checkpoint.dir`` is used as it is.  Only a
    local session without that setting gets a temporary folder; a cluster without
    it is an error, because a folder of one machine can't be read by the others.
    """
    sc = spark.sparkContext
    if sc.getCheckpointDir() is not None:
        return
    shared = sc.getConf().get("spark.checkpoint.dir")
    if shared:
        sc.setCheckpointDir(shared)
    elif sc.master.startswith("local[") or sc.master == "local":
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="netknn-checkpoint-"))
    else:
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")


def cut(df: DataFrame) -> DataFrame:
    """Write ``df`` to the shared checkpoint folder now and go on from the written rows."""
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def drop(*frames: DataFrame) -> None:
    """Delete the files of frames that came from ``cut`` themselves and that nothing reads any more."""
    for df in frames:
        file = df._jdf.queryExecution().logical().rdd().getCheckpointFile()
        if file.isDefined():
            path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(file.get())
            path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)
    if frames:
        clear_shuffles(frames[0].sparkSession)


def clear_shuffles(spark: SparkSession) -> None:
    """Collect what holds shuffles of finished jobs, in Python and on the driver; Spark then deletes their files on all machines.

    The driver's heap shrinks with it, and what its C library keeps of freed memory goes back to the system.
    """
    gc.collect()
    spark._jvm.System.gc()
    trim_native(spark)


def trim_native(spark: SparkSession) -> bool:
    """Give freed memory outside the heap of the driver's JVM back to the system; False where the JVM has no command for that."""
    jvm, array = spark._jvm, spark.sparkContext._gateway.new_array
    bean = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand")
    args = array(jvm.Object, 4)
    for k, x in enumerate((bean, "systemTrimNativeHeap", array(jvm.Object, 0), array(jvm.String, 0))):
        args[k] = x
    # Through the interface, as the server's own class isn't open to reflection.
    invoke = next(m for m in jvm.java.lang.Class.forName("javax.management.MBeanServer").getMethods() if m.getName() == "invoke")
    try:
        invoke.invoke(jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer(), args)
    except Py4JJavaError:
        return False
    return True


def bound_batches(spark: SparkSession, limit: int = 4 << 20) -> None:
    """Let no Arrow batch exceed ``limit`` bytes, whatever the length of its texts.

    A setting of running sessions that changes no result; a smaller limit that the caller has set stays.
    """
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    held = (spark.conf.get(name) or "").lower().removesuffix("b")
    if not held.isdigit() or int(held) > limit:
        spark.conf.set(name, str(limit))


def local(df: DataFrame) -> pd.DataFrame:
    """Rows of a checked size on the driver; they come as columns, where ``toPandas`` may make an object of each value."""
    return df.toArrow().to_pandas()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; the path is only ever opened by Spark's reader."""
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")
