"""The folder that all executors share, and results staged in it: a lineage cut that outlives any executor."""

from __future__ import annotations

import atexit
import uuid

from pyspark.sql import DataFrame, SparkSession

#: The shared folder where a session on one machine names none (tests).
ONE_MACHINE = "/tmp/checkpoints"

#: Spark's setting by which the shuffle files of a query go when it ends, not when the driver next collects its garbage.
TIDY = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"

_CLEANED: set[str] = set()


def shared_folder(spark: SparkSession) -> str:
    """The folder that spark.checkpoint.dir names. Only a session on one machine may do without; a cluster's raises."""
    sc = spark.sparkContext
    folder = sc.getConf().get("spark.checkpoint.dir")
    if folder is None:
        if not sc.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        folder = ONE_MACHINE
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        sc.setCheckpointDir(folder)
    return folder.rstrip("/")


def staging_path(spark: SparkSession, tag: str) -> str:
    """A new path of this application's; all of them are deleted when the driver's Python ends, if the session still lives."""
    own = f"{shared_folder(spark)}/goldenrec-{spark.sparkContext.applicationId}"
    if own not in _CLEANED:
        _CLEANED.add(own)
        atexit.register(_at_end, spark, own)
    return f"{own}/{tag}-{uuid.uuid4().hex}"


def _at_end(spark: SparkSession, path: str) -> None:
    if spark.sparkContext._jsc is not None:
        delete(spark, path)


def delete(spark: SparkSession, path: str) -> None:
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` as Parquet into the shared folder and read it back: lineage ends there and no executor's loss undoes it.

    Nothing reads the shuffles that led there any more, so their files go with the write.
    """
    spark = df.sparkSession
    path, before = staging_path(spark, tag), spark.conf.get(TIDY, "false")
    spark.conf.set(TIDY, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(TIDY, before)
    out = spark.read.schema(df.schema).parquet(path)
    out.staged_at = path
    return out


def discard(staged: DataFrame) -> None:
    """Delete what :func:`materialise` wrote for a frame that nothing reads any more."""
    delete(staged.sparkSession, staged.staged_at)
