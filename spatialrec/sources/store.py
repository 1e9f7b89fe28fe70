"""Materialised tables: lineage cuts in the shared folder, and versioned pyramid snapshots."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The folder that the session names in spark.checkpoint.dir.

    A cluster must name one. Only a local session without it gets a temporary folder of its own.
    """
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if named:
        return named
    if not sc.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    import tempfile

    return tempfile.mkdtemp(prefix="spatialrec-")


def remove(spark: SparkSession, path: str) -> None:
    """Delete a folder that nothing reads any more, by whatever file system holds it."""
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def materialize(df: DataFrame) -> DataFrame:
    """The rows, written to the shared folder; later plans start from there."""
    sc = df.sparkSession.sparkContext
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(shared_folder(df.sparkSession))
    return df.checkpoint()


def commit(model: DataFrame, path: str, keys: tuple[str, ...] = ("cid", "item_id")) -> str:
    """Write a new model version beside the old ones and point the manifest at it.

    Readers keep the version that they opened; the manifest row is written last. Its folder is named by
    its number and must be new, so of two writers with the same number one fails and takes the next.
    """
    from pyspark.errors import AnalysisException

    spark, version = model.sparkSession, uuid.uuid4().hex
    model.repartition(*keys).write.mode("errorifexists").parquet(f"{path}/versions/{version}")
    n = latest_number(spark, path) + 1
    while True:
        row = spark.createDataFrame([(version,)], "version string").coalesce(1)
        try:
            row.write.mode("errorifexists").parquet(f"{path}/manifest/n={n}")
            return version
        except AnalysisException as e:
            if e.getCondition() != "PATH_ALREADY_EXISTS":
                raise
            n += 1


def _numbers(spark: SparkSession, path: str) -> list[int]:
    jvm = spark.sparkContext._jvm
    folder = jvm.org.apache.hadoop.fs.Path(f"{path}/manifest")
    fs = folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if not fs.exists(folder):
        return []
    return sorted(int(s.getPath().getName()[2:]) for s in fs.listStatus(folder) if s.getPath().getName().startswith("n=") and fs.exists(jvm.org.apache.hadoop.fs.Path(s.getPath(), "_SUCCESS")))


def latest_number(spark: SparkSession, path: str) -> int:
    return max(_numbers(spark, path), default=0)


def open_latest(spark: SparkSession, path: str) -> DataFrame:
    n = latest_number(spark, path)
    row = spark.read.parquet(f"{path}/manifest/n={n}").first()
    return spark.read.parquet(f"{path}/versions/{row['version']}")
