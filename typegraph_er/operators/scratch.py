"""Lineage cuts that survive lost executors: tables in the shared checkpoint folder."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

#: Only for local sessions, whose driver and executors are one process.
DEFAULT_DIR = "/tmp/checkpoints/typegraph_er"


def shared_dir(spark: SparkSession) -> str:
    """The folder that the cluster names in spark.checkpoint.dir; a default only in a local session where it is unset."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        if not spark.conf.get("spark.master", "local").startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        named = DEFAULT_DIR
    return named.rstrip("/")


def cut(df: DataFrame, plain: bool = False) -> DataFrame:
    """Write df as a Parquet table in the shared folder and read it back.

    Both the plan and the data then start at replicated files: an executor lost later
    costs a reread, not a rerun of everything before. plain: the files are neither compressed nor
    coded by dictionary, so that the planner, who knows a table by its files, does not take
    millions of rows of few values for a table to broadcast through the driver.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{uuid.uuid4().hex}"
    how = {"compression": "uncompressed", "parquet.enable.dictionary": "false"} if plain else {}
    df.write.options(**how).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._cut_path = path
    return out


def release(*tables: DataFrame | None) -> None:
    """Delete the tables behind results of cut that nothing will read again. Others are left alone."""
    for df in tables:
        path = getattr(df, "_cut_path", None)
        if path:
            jvm = df.sparkSession._jvm
            where = jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(where, True)
            df._cut_path = None
