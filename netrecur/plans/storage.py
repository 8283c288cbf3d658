"""Where loops keep what they have computed: reliable checkpoints in a shared folder."""

from __future__ import annotations

import contextlib
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; a temporary folder only under a local master without that setting."""
    sc = spark.sparkContext
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if sc.getCheckpointDir() is None:
        if not folder:
            if not sc.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
            folder = tempfile.mkdtemp(prefix="netrecur-")
        sc.setCheckpointDir(folder)
    return (folder or sc.getCheckpointDir()).rstrip("/")


def materialize(df: DataFrame) -> DataFrame:
    """Reliable checkpoint: cuts lineage and, outside adaptive execution, keeps the partitioning."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def _files(spark: SparkSession, path: str):
    """The file system of a path and the path in its terms."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()), at


def delete(spark: SparkSession, path: str) -> None:
    """Remove a folder of the shared storage, if it is there."""
    files, at = _files(spark, path)
    files.delete(at, True)


def versions(spark: SparkSession, folder: str) -> list[int]:
    """Numbers n of the completely written folders ``version=n``, ascending."""
    files, at = _files(spark, folder)
    if not files.exists(at):
        return []
    named = [str(s.getPath().getName()) for s in files.listStatus(at)]
    return sorted(int(n[8:]) for n in named if n.startswith("version=") and files.exists(_files(spark, f"{folder}/{n}/_SUCCESS")[1]))


def release(*frames: DataFrame) -> None:
    """Delete the checkpoints of frames that nothing reads any more; other frames are left alone."""
    for frame in frames:
        plan = frame._jdf.queryExecution().logical()
        if plan.getClass().getSimpleName() != "LogicalRDD":
            continue
        file = plan.rdd().getCheckpointFile()
        if file.isDefined():
            delete(frame.sparkSession, file.get())


def new_path(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"


@contextlib.contextmanager
def loop_settings(spark: SparkSession, partitions: int):
    """Inside a loop: partitionings survive checkpoints and count for joins on more keys.

    Adaptive execution would re-plan each round's exchange and lose the partitioning
    of what is carried over.  All settings are put back afterwards.
    """
    wanted = {"spark.sql.adaptive.enabled": "false", "spark.sql.requireAllClusterKeysForCoPartition": "false", "spark.sql.shuffle.partitions": str(partitions)}
    before = {k: spark.conf.get(k) for k in wanted}
    try:
        for k, v in wanted.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
