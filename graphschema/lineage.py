"""Cuts a frame's lineage by a table in the folder that all executors share, so iterative plans stay small and survive lost executors."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_written: list[tuple[SparkSession, str]] = []


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir; a temporary folder of its own only for local masters (tests)."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder:
        return folder.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return "file://" + tempfile.gettempdir().rstrip("/") + "/graphschema-lineage"


def scratch(spark: SparkSession, tag: str) -> str:
    """A fresh folder name in the shared folder; deleted when the driver's Python ends, or by release()."""
    if not _written:
        atexit.register(release)
    path = f"{shared_folder(spark)}/{tag}-{uuid.uuid4().hex}"
    _written.append((spark, path))
    return path


def release() -> None:
    """Deletes all tables of scratch(); frames read from them are then invalid."""
    while _written:
        spark, path = _written.pop()
        try:
            if spark.sparkContext._jsc is not None:
                where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
                where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
        except Exception:  # the JVM may be gone at exit
            return


def cut(df: DataFrame) -> DataFrame:
    spark = df.sparkSession
    path = scratch(spark, "step")
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)
