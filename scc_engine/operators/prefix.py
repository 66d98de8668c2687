"""Prefix sums and compaction without a global window: sums of key ranges first, then a window in each range."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from scc_engine.plans.scratch import stage


def prefix_sum(df: DataFrame, order: str, value: str, inclusive: bool = True, out: str = "running", ranges: int = 32) -> DataFrame:
    """df with the running sum of value by order, which must be unique.

    Ranges come from approximate quantiles of the order, so each window covers about an equal part; only their sums,
    `ranges` rows, pass through one task."""
    cuts = df.agg(F.percentile_approx(order, [i / ranges for i in range(1, ranges)], 10_000)).first()[0] or []
    part = F.lit(0)
    for cut in sorted(set(cuts)):
        part = part + (F.col(order) > F.lit(cut)).cast("int")
    rows = df.withColumn("__part", part)
    sums = rows.groupBy("__part").agg(F.sum(value).alias("__sum"))
    ahead = sums.withColumn("__ahead", F.sum("__sum").over(Window.orderBy("__part")) - F.col("__sum")).drop("__sum")
    own = F.sum(value).over(Window.partitionBy("__part").orderBy(order).rowsBetween(Window.unboundedPreceding, 0))
    rows = rows.join(F.broadcast(ahead), "__part")  # `ranges` rows
    total = F.col("__ahead") + own - (F.lit(0) if inclusive else F.col(value))
    return rows.withColumn(out, total.cast("bigint")).drop("__part", "__ahead")


def compact(df: DataFrame, order: str, flag: str, out: str = "slot") -> DataFrame:
    """The flagged rows of df with dense slots from 0, in order."""
    rows = prefix_sum(df.withColumn("__one", F.col(flag).cast("bigint")), order, "__one", inclusive=False, out=out)
    return rows.where(F.col(flag)).drop("__one")


def dense_rank(keys: DataFrame, key: str, out: str) -> DataFrame:
    """The distinct keys with their rank from 0; keys of any type that sorts."""
    ordered = stage(keys.select(key).distinct().repartitionByRange(key).sortWithinPartitions(key).withColumn("__part", F.spark_partition_id()), "ranges")
    sums = ordered.groupBy("__part").agg(F.count(F.lit(1)).alias("__n"))
    ahead = sums.withColumn("__ahead", F.sum("__n").over(Window.orderBy("__part")) - F.col("__n")).drop("__n")
    rank = F.row_number().over(Window.partitionBy("__part").orderBy(key)) - 1
    return ordered.join(F.broadcast(ahead), "__part").select(key, (F.col("__ahead") + rank).cast("bigint").alias(out))  # a row for each shuffle partition
