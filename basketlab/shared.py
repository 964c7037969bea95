"""Checkpoints and folders that every executor can reach."""

from __future__ import annotations

from uuid import uuid4

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The folder in ``spark.checkpoint.dir``; on a single machine a temporary one where that is unset."""
    sc = spark.sparkContext
    given = sc._jsc.sc().getCheckpointDir()
    if given.isEmpty():
        folder = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
        if folder is None:
            if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
                raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
            import tempfile

            folder = tempfile.mkdtemp(prefix="basketlab-")
        sc.setCheckpointDir(folder)
        given = sc._jsc.sc().getCheckpointDir()
    return given.get()


def new_folder(spark: SparkSession, label: str) -> str:
    return f"{shared_folder(spark)}/{label}-{uuid4().hex}"


def drop_folder(spark: SparkSession, path: str) -> None:
    """Delete a folder through Hadoop's file system, so that any store works."""
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def cut(df: DataFrame) -> DataFrame:
    """Reliable checkpoint: the lineage ends in files that outlive any executor."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def by_block(df: DataFrame):
    """Groups of blocks for a kernel: dealt to as many tasks as the session shuffles to, and no fewer
    than it has cores.  A block's bytes are few, its work is not, so that joining small partitions
    by their size would leave one task."""
    spark = df.sparkSession
    n = max(int(spark.conf.get("spark.sql.shuffle.partitions")), spark.sparkContext.defaultParallelism)
    return df.repartition(n, "block").groupBy("block")
