"""Event streams as graphs. Late rows beyond the watermark go; each batch's output is keyed by window, so a repeated batch
overwrites what it wrote."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from scc_engine.model import Graph
from scc_engine.operators.decompose import Config, decompose
from scc_engine.operators.local import solve
from scc_engine.plans.scratch import shared_dir


def stream_events(spark: SparkSession, sf_dir: str, files: int = 1) -> DataFrame:
    """The events table as a stream; ts gets the session's zone, as watermarks need."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(f"{sf_dir}/events.parque[t]")
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def state_name():
    return F.concat_ws(":", "event_type", F.get_json_object("props", "$.k"))


def window_counts(events: DataFrame, width: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """start, event_type and n of each tumbling or sliding window."""
    span = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", late).groupBy(span.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """user_id, start, finish and n of each session."""
    rows = events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return rows.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("finish"), "n")


def deduplicated(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def successor_edges(events: DataFrame) -> DataFrame:
    """user_id, src and dst: each user's state and the next, the last one being kept between batches."""

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        names = ([state.get[0]] if state.exists else []) + rows["state"].tolist()
        state.update((names[-1],))
        if len(names) > 1:
            yield pd.DataFrame({"user_id": key[0], "src": names[:-1], "dst": names[1:]})

    rows = events.select("user_id", "ts", "event_id", state_name().alias("state"))
    return rows.groupBy("user_id").applyInPandasWithState(step, "user_id bigint, src string, dst string", "last string", "append", GroupStateTimeout.NoTimeout)


def drain(rows: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """All that a stream has now, through a parquet sink."""
    spark = rows.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    query = rows.writeStream.format("parquet").outputMode(mode).option("path", f"{path}/rows").option("checkpointLocation", f"{path}/log").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(rows.schema).parquet(f"{path}/rows")


def latest(rows: DataFrame, name: str) -> DataFrame:
    """What an aggregate of a stream has come to: each batch's whole result takes the place of the one before."""
    spark = rows.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    query = rows.writeStream.outputMode("complete").foreachBatch(lambda batch, number: batch.write.mode("overwrite").parquet(f"{path}/rows"))
    query.option("checkpointLocation", f"{path}/log").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(rows.schema).parquet(f"{path}/rows")


def with_static(events: DataFrame, static: DataFrame, key: str = "user_id") -> DataFrame:
    """Events with the columns of a table that doesn't change; those without a row there go."""
    return events.join(static, key)


def components_by_window(events: DataFrame, width: str = "1 day") -> DataFrame:
    """start, state and component (its least state) of the graph of each window's successors, from all that a stream has now. A window's
    graph is solved in one task: its vertices are states, whose number is bounded."""
    spark = events.sparkSession
    rows = events.select(F.window("ts", width)["start"].alias("start"), "user_id", "ts", "event_id", state_name().alias("state"))
    rows = drain(rows, "windows")
    pairs = rows.select("start", F.col("state").alias("src"), F.lead("state").over(Window.partitionBy("start", "user_id").orderBy("ts", "event_id")).alias("dst")).where("dst IS NOT NULL").distinct()

    def solved(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        names = sorted({*frame["src"], *frame["dst"]})
        place = {name: i for i, name in enumerate(names)}
        ids, comp = solve(frame["src"].map(place).to_numpy(), frame["dst"].map(place).to_numpy(), np.arange(len(names)), "tarjan")
        return pd.DataFrame({"start": key[0], "state": [names[i] for i in ids], "component": [names[i] for i in comp]})

    return pairs.groupBy("start").applyInPandas(solved, "start timestamp, state string, component string")


def components_by_batch(edges: DataFrame, path: str) -> None:
    """Decomposes each batch's edges (src, dst as numbers) into path/batch=n; a batch that comes again overwrites its own."""

    def each(batch: DataFrame, number: int) -> None:
        graph = Graph.of_edges(batch.select("src", "dst")).stored()
        decompose(graph, Config(trim="once", finish="local", finish_after=0)).components.write.mode("overwrite").parquet(f"{path}/batch={number}")

    edges.writeStream.foreachBatch(each).option("checkpointLocation", f"{path}/log").trigger(availableNow=True).start().awaitTermination()
