"""Tables in the folder that the driver and all executors share. They cut lineage and outlive lost executors."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir; where it is unset, a temporary folder if all runs on this machine, else the warehouse's."""
    for key in ("spark.checkpoint.dir", "spark.scc_engine.scratch"):
        if base := spark.conf.get(key, None):
            return base.rstrip("/")
    if spark.sparkContext.master.split("[")[0] == "local":
        base = "file://" + tempfile.mkdtemp(prefix="scc_engine_")
    else:
        base = spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_scratch"
    spark.conf.set("spark.scc_engine.scratch", base)
    return base


def _files(spark: SparkSession, path: str):
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return where, where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())


def scratch_path(spark: SparkSession, name: str) -> str:
    """A fresh path in the shared folder, deleted when the session's JVM ends."""
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    where, files = _files(spark, path)
    files.deleteOnExit(where)
    return path


def stage(df: DataFrame, name: str, by: str | None = None) -> DataFrame:
    """Writes the rows, in a folder for each value of `by`, and reads them again: cuts lineage, and outlives lost executors. The files go at
    discard(), or when the session's JVM ends."""
    spark = df.sparkSession
    path = scratch_path(spark, name)
    (df.write.partitionBy(by) if by else df.write).parquet(path)
    staged = spark.read.schema(df.schema).parquet(path)
    staged.__dict__["scratch"] = [path]
    return staged


def made_of(df: DataFrame, *staged: DataFrame) -> DataFrame:
    """df, whose discard() deletes the tables of all staged ones, from which it is made."""
    df.__dict__["scratch"] = [path for x in staged for path in x.__dict__.get("scratch", [])]
    return df


def discard(*staged: DataFrame | None) -> None:
    """Deletes the tables that stage() wrote for these; nothing that is still to be computed may read them. Other frames are left alone."""
    for df in staged:
        for path in [] if df is None else df.__dict__.pop("scratch", []):
            where, files = _files(df.sparkSession, path)
            files.delete(where, True)
