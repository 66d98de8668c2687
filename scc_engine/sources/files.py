"""Edge lists and coordinate files, stored graphs, results, and a data source of synthetic graphs."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from scc_engine.model import Graph
from scc_engine.operators.decompose import Result
from scc_engine.plans.manifest import load_manifest, save_manifest  # noqa: F401

EDGE_SCHEMA = "src bigint, dst bigint"


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", **options) -> DataFrame:
    """src and dst from parquet, orc, json, csv, or text with two numbers a line."""
    if fmt == "text":
        parts = F.split(F.trim("value"), r"\s+")
        lines = spark.read.text(path).where(~F.col("value").startswith("#") & (F.trim("value") != ""))
        return lines.select(parts[0].cast("bigint").alias("src"), parts[1].cast("bigint").alias("dst"))
    return spark.read.schema(EDGE_SCHEMA).options(**options).format(fmt).load(path)


def read_coordinate(spark: SparkSession, path: str) -> Graph:
    """A sparse matrix in coordinate text: comments, a line of sizes, then pairs from 1. Rows and columns are vertices from 0."""
    lines = spark.read.text(path).withColumn("at", F.monotonically_increasing_id()).where(~F.col("value").startswith("%") & (F.trim("value") != ""))
    head = lines.orderBy("at").first()  # the sizes come before any pair
    if head is None:
        raise ValueError(f"{path} has no line of sizes")
    n = max(map(int, head["value"].split()[:2]))
    parts = F.split(F.trim("value"), r"\s+")
    pairs = lines.where(F.col("at") != head["at"]).select((parts[0].cast("bigint") - 1).alias("src"), (parts[1].cast("bigint") - 1).alias("dst"))
    return Graph.of_edges(pairs, spark.range(n))


def save_graph(graph: Graph, name: str, buckets: int = 16) -> None:
    """Two bucketed tables, by src and by dst, so that closures either way join without moving edges."""
    graph.vertices.write.mode("overwrite").saveAsTable(f"{name}_vertices")
    for key in ("src", "dst"):
        graph.edges.repartition(buckets, key).write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(f"{name}_by_{key}")


def load_graph(spark: SparkSession, name: str) -> Graph:
    return Graph(spark.table(f"{name}_vertices"), spark.table(f"{name}_by_src"))


def write_result(result: Result, path: str, fmt: str = "parquet") -> None:
    """components and, for a traced run, trace, below path."""
    result.components.write.mode("overwrite").format(fmt).save(f"{path}/components")
    result.trace_frame().write.mode("overwrite").format(fmt).save(f"{path}/trace")


class _Range(InputPartition):
    def __init__(self, start: int, end: int):
        self.start, self.end = start, end


class SyntheticReader(DataSourceReader):
    def __init__(self, options: dict):
        self.n, self.m, self.parts = int(options.get("vertices", 1000)), int(options.get("edges", 12000)), int(options.get("partitions", 8))

    def partitions(self) -> list[_Range]:
        return [_Range(i * self.m // self.parts, (i + 1) * self.m // self.parts) for i in range(self.parts)]

    def read(self, partition: _Range) -> Iterator[tuple[int, int]]:
        def mixed(x: int) -> int:
            y = (x * 2654435761 % 2**32 * 1664525 + 1013904223) % 2**32
            y = (y ^ y >> 16) * 73244475 % 2**32
            return y ^ y >> 16

        for i in range(partition.start, partition.end):
            yield mixed(2 * i) % self.n, mixed(2 * i + 1) % self.n


class SyntheticGraph(DataSource):
    """format("synthgraph") with options vertices, edges and partitions: a uniform graph's edges."""

    @classmethod
    def name(cls) -> str:
        return "synthgraph"

    def schema(self) -> str:
        return EDGE_SCHEMA

    def reader(self, schema) -> SyntheticReader:
        return SyntheticReader(dict(self.options))


def register_graph_source(spark: SparkSession) -> None:
    spark.dataSource.register(SyntheticGraph)


def plan_of(df: DataFrame) -> str:
    """The physical plan as text, for tests of what was pushed down and joined how."""
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
