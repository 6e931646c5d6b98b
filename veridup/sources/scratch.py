"""Tables written on the way: they cut the lineage of iterative plans and survive lost executors."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

BATCH_SETTING, BATCH_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch", 2048
BYTES_SETTING, BATCH_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch", 4 << 20


def scratch_root(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir. Where that is unset a local session gets a fresh
    temporary folder; on a cluster, whose executors could not see each other's folders, it is an error."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        master = spark.sparkContext.master
        if not (master == "local" or master.startswith("local[")):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        root = "file://" + tempfile.mkdtemp(prefix="veridup-")
        spark.sparkContext.setCheckpointDir(root)
        delete_on_exit(spark, root)
    return root.rstrip("/")


def delete_on_exit(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(target)


def scratch_path(spark: SparkSession, label: str) -> str:
    """A new path below the shared folder, removed when the application ends."""
    path = f"{scratch_root(spark)}/veridup-{label}-{uuid.uuid4().hex}"
    delete_on_exit(spark, path)
    return path


def remove(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def forget_shuffles(spark: SparkSession) -> None:
    """Has the driver collect plans that nothing refers to any more, upon which Spark deletes their shuffle files."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def written(df: DataFrame, label: str) -> DataFrame:
    """df written once below the shared folder and read again: cuts the lineage, survives lost executors, prunes columns.

    While it is written, batches handed to Python are bounded by rows and by bytes, as rows may hold whole texts.
    """
    spark = df.sparkSession
    path = scratch_path(spark, label)
    before = {k: spark.conf.get(k, None) for k in (BATCH_SETTING, BYTES_SETTING)}
    spark.conf.set(BATCH_SETTING, str(min(int(before[BATCH_SETTING] or BATCH_ROWS), BATCH_ROWS)))
    spark.conf.set(BYTES_SETTING, str(BATCH_BYTES))
    try:
        df.write.parquet(path)
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    return spark.read.schema(df.schema).parquet(path)
