"""Trimming: vertices without a predecessor or without a successor are components of their own."""

from __future__ import annotations

from pyspark.sql import functions as F

from scc_engine.model import Graph
from scc_engine.plans.scratch import stage


def trim_once(graph: Graph) -> Graph:
    """The graph without the vertices that lack an edge on either side."""
    ids = graph.edges.select(F.col("src").alias("id")).intersect(graph.edges.select(F.col("dst").alias("id")))
    return Graph(graph.vertices.join(ids, "id", "left_semi"), Graph(graph.vertices, graph.edges).induced(ids).edges)


def trim(graph: Graph, max_rounds: int | None = None) -> tuple[Graph, int]:
    """What is left after trimming until nothing changes, or max_rounds times, and how many rounds removed something."""
    now, many, rounds = graph, graph.vertices.count(), 0
    while max_rounds is None or rounds < max_rounds:
        after = trim_once(now)
        after = Graph(stage(after.vertices, "trim-v"), stage(after.edges, "trim-e"))
        left = after.vertices.count()
        if left == many:
            break
        now, many, rounds = after, left, rounds + 1
    return now, rounds
