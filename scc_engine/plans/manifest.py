"""A run's driver-side state as one JSON line, complete or not there, to resume from."""

from __future__ import annotations

import json

from pyspark.sql import SparkSession


def save_manifest(spark: SparkSession, path: str, **state) -> None:
    spark.createDataFrame([(json.dumps(state),)], "value string").coalesce(1).write.mode("overwrite").text(path)


def load_manifest(spark: SparkSession, path: str) -> dict:
    return json.loads(spark.read.text(path).first()["value"])


def last_round(spark: SparkSession, path: str) -> int | None:
    """The last of path/round-N whose manifest was written to the end."""
    paths = spark.sparkContext._jvm.org.apache.hadoop.fs.Path
    files = paths(path).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    found = files.globStatus(paths(f"{path}/round-*/manifest/_SUCCESS")) or []
    return max((int(x.getPath().getParent().getParent().getName().split("-")[1]) for x in found), default=None)
