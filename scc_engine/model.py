"""The graph: a table of vertices and one of edges."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scc_engine.plans.scratch import stage


@dataclass(frozen=True)
class Graph:
    """vertices: id bigint. edges: src bigint, dst bigint. Vertices without edges count, so they have a table of their own."""

    vertices: DataFrame
    edges: DataFrame

    @staticmethod
    def of_edges(edges: DataFrame, vertices: DataFrame | None = None) -> Graph:
        """Without loops and repeated edges, which no component depends on; by default with the edges' ends as vertices."""
        edges = edges.select(F.col("src").cast("bigint").alias("src"), F.col("dst").cast("bigint").alias("dst"))
        ends = edges.select(F.explode(F.array("src", "dst")).alias("id")) if vertices is None else vertices.select(F.col("id").cast("bigint").alias("id"))
        return Graph(ends.distinct(), edges.where(F.col("src") != F.col("dst")).distinct())

    def transpose(self) -> Graph:
        return Graph(self.vertices, self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))

    def stored(self) -> Graph:
        """Both tables written once, the edges laid out by src."""
        return Graph(stage(self.vertices, "vertices"), stage(self.edges.repartition("src").sortWithinPartitions("src"), "edges"))

    def size(self) -> tuple[int, int]:
        return self.vertices.count(), self.edges.count()

    def validate(self) -> None:
        """Raises ValueError if an id is null or repeated, or an edge's end is no vertex."""
        row = self.vertices.agg(F.count(F.lit(1)).alias("n"), F.countDistinct("id").alias("d"), F.count_if(F.col("id").isNull()).alias("nulls")).first()
        if row["nulls"] or row["n"] != row["d"]:
            raise ValueError("vertex ids are null or repeated")
        ends = self.edges.select(F.explode(F.array("src", "dst")).alias("id"))
        if not ends.join(self.vertices, "id", "left_anti").isEmpty() or not ends.where(F.col("id").isNull()).isEmpty():
            raise ValueError("an edge's end is no vertex")

    def induced(self, vertices: DataFrame) -> Graph:
        """The part of the graph on these vertices (id)."""
        ids = vertices.select("id").distinct()
        edges = self.edges.join(ids.withColumnRenamed("id", "src"), "src", "left_semi").join(ids.withColumnRenamed("id", "dst"), "dst", "left_semi")
        return Graph(self.vertices.join(ids, "id", "left_semi"), edges.select("src", "dst"))
