"""Compressed rows: offsets and concatenated neighbours, slices of them, and adjacency in chunks."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scc_engine.model import Graph
from scc_engine.operators.prefix import dense_rank, prefix_sum
from scc_engine.plans.scratch import stage


@dataclass(frozen=True)
class Csr:
    """rows: v, row_start, degree. columns: pos, dst."""

    rows: DataFrame
    columns: DataFrame


def build_csr(graph: Graph, reverse: bool = False) -> Csr:
    edges = graph.transpose().edges if reverse else graph.edges
    degrees = graph.vertices.join(edges.groupBy("src").agg(F.count(F.lit(1)).alias("degree")), F.col("id") == F.col("src"), "left")
    degrees = degrees.select(F.col("id").alias("v"), F.coalesce("degree", F.lit(0)).cast("bigint").alias("degree"))
    rows = stage(prefix_sum(degrees, "v", "degree", inclusive=False, out="row_start").select("v", "row_start", "degree"), "csr-rows")
    columns = ranked(edges).select("pos", "dst")  # rows follow each other by v, so the rank of an edge is its place
    return Csr(rows, columns)


def ranked(edges: DataFrame) -> DataFrame:
    """src, dst and pos: the place of each edge in the order of src and dst. Ranges of that order are dealt out, not vertices, so a
    vertex with very many edges is in several tasks."""
    return dense_rank(edges.select(F.struct("src", "dst").alias("edge")), "edge", "pos").select("edge.src", "edge.dst", "pos")


def neighbours(csr: Csr, vertices: DataFrame) -> DataFrame:
    """v and dst of these vertices (v): their row's positions, each looked up by an equi-join."""
    rows = csr.rows.join(vertices, "v").where(F.col("degree") > 0)
    spots = rows.select("v", F.explode(F.sequence("row_start", F.col("row_start") + F.col("degree") - 1)).alias("pos"))
    return spots.join(csr.columns, "pos").select("v", "dst")


def adjacency(graph: Graph, block: int = 1024) -> DataFrame:
    """src, chunk and nbrs: neighbours in ascending order, at most `block` to a row."""
    rows = stage(ranked(graph.edges), "ranked")
    starts = rows.groupBy("src").agg(F.min("pos").alias("start"))
    rows = rows.join(starts, "src").withColumn("chunk", F.floor((F.col("pos") - F.col("start")) / block).cast("int"))
    return rows.groupBy("src", "chunk").agg(F.sort_array(F.collect_list("dst")).alias("nbrs"))
