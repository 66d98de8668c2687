"""Sources by election and dense numbers for subgraphs, without a counter that anyone shares."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from scc_engine.operators.prefix import dense_rank

RULES = ("hashed", "min", "max", "degree")


def elect_sources(labels: DataFrame, rule: str = "hashed", turn: int = 0, seed: int = 0, degrees: DataFrame | None = None) -> DataFrame:
    """sub and winner: one vertex of each live subgraph (label of 0 or more) in labels (v, label).

    All rules are aggregates with a partial step, so a large subgraph is never in one task, and a task that runs again
    elects the same vertex."""
    live = labels.where(F.col("label") >= 0)
    if rule == "degree":
        live = live.join(degrees, "v", "left").withColumn("product", F.coalesce("product", F.lit(0)))
    key = {
        "hashed": F.struct(F.xxhash64("v", F.lit(turn), F.lit(seed)), F.col("v")),
        "min": F.struct(F.col("v")),
        "max": F.struct((-F.col("v")).alias("v")),
        "degree": F.struct(-F.col("product") if rule == "degree" else F.lit(0), F.col("v")),
    }[rule]
    return live.groupBy(F.col("label").alias("sub")).agg(F.min_by("v", key).alias("winner"))


def assign_ids(winners: DataFrame, counter: int) -> tuple[DataFrame, int]:
    """sub, winner, slot, new_id and increment, and the counter after it: slots are an exclusive prefix sum over subgraphs that
    have a winner."""
    slots = dense_rank(winners, "sub", "slot")
    rows = winners.join(slots, "sub").withColumn("new_id", F.col("slot") + F.lit(counter)).withColumn("increment", F.col("new_id") - F.col("sub"))
    return rows.select("sub", "winner", "slot", "new_id", "increment"), counter + winners.count()


def slot_ids(winners: DataFrame, counter: int) -> tuple[DataFrame, int]:
    """Baseline: a slot for each vertex, the subgraph taking its winner's. Numbers are sparse."""
    top = winners.agg(F.max("winner")).first()[0]
    rows = winners.withColumn("slot", F.col("winner")).withColumn("new_id", F.col("winner") + F.lit(counter)).withColumn("increment", F.col("new_id") - F.col("sub"))
    return rows, counter + (0 if top is None else top + 1)


def ternary_ids(labels: DataFrame, branch: DataFrame) -> DataFrame:
    """Baseline: child number 3 i + branch (1 to 3) of each vertex's subgraph i, as in a complete tree of threes."""
    return labels.join(branch, "v").select("v", (F.col("label") * 3 + F.col("branch")).alias("label"))


def counter_ids(winners: DataFrame, counter: int) -> tuple[DataFrame, int]:
    """Baseline: one shared counter, so one task deals out all numbers; only for small tables."""
    rows = winners.withColumn("slot", (F.row_number().over(Window.orderBy("sub")) - 1).cast("bigint"))
    rows = rows.withColumn("new_id", F.col("slot") + F.lit(counter)).withColumn("increment", F.col("new_id") - F.col("sub"))
    return rows, counter + winners.count()


NUMBERINGS = {"dense": assign_ids, "slot": slot_ids, "counter": counter_ids}


def compact_ids(labels: DataFrame) -> DataFrame:
    """labels with live subgraphs numbered anew from 0, without gaps; finished ones stay."""
    live = labels.where(F.col("label") >= 0)
    ranks = dense_rank(live, "label", "rank")
    return live.join(ranks, "label").select("v", F.col("rank").alias("label")).unionByName(labels.where(F.col("label") < 0).select("v", "label"))


def numbering_report(labels: DataFrame) -> DataFrame:
    """used, highest and gaps of live subgraph numbers."""
    live = labels.where(F.col("label") >= 0).select("label").distinct()
    return live.agg(F.count(F.lit(1)).alias("used"), F.max("label").alias("highest"), (F.max("label") + 1 - F.count(F.lit(1))).alias("gaps"))
