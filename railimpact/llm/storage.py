"""Shared-folder tables: the only way this subpackage cuts lineage or hands data between jobs."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; only where the session names none (tests), a temporary one."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    return (named or f"{tempfile.gettempdir()}/checkpoints").rstrip("/")


def staged(df: DataFrame, name: str, plain: str | None = None) -> DataFrame:
    """Write df as Parquet into the shared folder and read it back: survives lost executors, cuts lineage.

    No dictionary is tried for the column `plain`.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    writer = df.write if plain is None else df.write.option(f"parquet.enable.dictionary#{plain}", "false")
    writer.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._staged_path = path
    return out


def dropped(*tables: DataFrame) -> None:
    """Delete staged tables that no later plan reads."""
    for df in tables:
        spark, path = df.sparkSession, df._staged_path
        jvm = spark.sparkContext._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def tidied(spark: SparkSession) -> None:
    """Let the driver drop plans that are done, so that the cleaner deletes their shuffle files now, not at its next turn."""
    spark.sparkContext._jvm.System.gc()
