"""Earlier methods to compare with: forward-backward with and without trimming, colouring, sliced elimination, brute force."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scc_engine.model import Graph
from scc_engine.operators.decompose import Config, Result, decompose
from scc_engine.operators.reach import Closure, closure
from scc_engine.operators.trim import trim
from scc_engine.plans.scratch import stage


def forward_backward(graph: Graph, split: str = "ternary", **how) -> Result:
    """One pivot a subgraph, no split from many sources, no trimming."""
    return decompose(graph, Config(partition=False, split=split, **how))


def forward_backward_trim(graph: Graph, **how) -> Result:
    """The same after trimming until nothing changes."""
    return decompose(graph, Config(partition=False, split="ternary", trim="full", **how))


def _isolated(graph: Graph, done: DataFrame) -> Graph:
    left = graph.vertices.join(done.select(F.col("v").alias("id")), "id", "left_anti")
    rest = graph.induced(left)
    return Graph(stage(rest.vertices, "left-v"), stage(rest.edges, "left-e"))


def coloring(graph: Graph) -> DataFrame:
    """v and component: the largest id that reaches a vertex is its colour; of each colour, what reaches the vertex of that id
    is a component. Repeated on the rest."""
    found, rest = None, graph
    while not rest.vertices.isEmpty():
        colours = stage(rest.vertices.select(F.col("id").alias("v"), F.col("id").alias("label")), "colours")
        while True:
            come = rest.edges.join(colours, rest.edges["src"] == colours["v"]).groupBy(F.col("dst").alias("v")).agg(F.max("label").alias("come"))
            after = stage(colours.join(come, "v", "left").select("v", "label", F.greatest("label", F.coalesce("come", "label")).alias("new")), "colours")
            changed = not after.where(F.col("new") != F.col("label")).isEmpty()
            colours = after.select("v", F.col("new").alias("label"))
            if not changed:
                break
        roots = colours.where(F.col("v") == F.col("label")).select("v", F.col("v").alias("new_id"), F.col("v").alias("old_id"))
        got = closure(rest.transpose().edges, roots, colours, Closure("label"))
        got = stage(got.join(got.groupBy("new_id").agg(F.min("v").alias("component")), "new_id").select("v", "component"), "coloured")
        found = got if found is None else stage(found.unionByName(got), "coloured")
        rest = _isolated(rest, got)
    return found if found is not None else graph.vertices.select(F.col("id").alias("v"), F.col("id").alias("component"))


def sliced_elimination(graph: Graph) -> DataFrame:
    """v and component: in what a pivot reaches, vertices without predecessors are taken off until none is left; what reaches the
    last one's successors is a slice, a union of components, which forward-backward then divides."""
    found, rest = None, graph

    def add(rows: DataFrame) -> None:
        nonlocal found
        found = rows if found is None else stage(found.unionByName(rows), "sliced")

    def alone(ids: DataFrame) -> DataFrame:
        return ids.select(F.col("id").alias("v"), F.col("id").alias("component"))

    while True:
        pivot = rest.vertices.agg(F.min("id").alias("id")).where(F.col("id").isNotNull())
        if pivot.isEmpty():
            break
        start = pivot.select(F.col("id").alias("v"), F.lit(0).cast("bigint").alias("new_id"), F.lit(0).cast("bigint").alias("old_id"))
        region = rest.induced(closure(rest.edges, start, None).select(F.col("v").alias("id")))
        region = Graph(stage(region.vertices, "region-v"), stage(region.edges, "region-e"))
        seeds = stage(pivot, "seeds")
        while not region.vertices.isEmpty():
            first = stage(region.vertices.join(region.edges.select(F.col("dst").alias("id")), "id", "left_anti"), "first")
            if not first.isEmpty():
                add(alone(first))
                seeds = stage(region.edges.join(first, F.col("src") == F.col("id"), "left_semi").select(F.col("dst").alias("id")).distinct(), "seeds")
                region = _isolated(region, first.select(F.col("id").alias("v")))
                continue
            begin = seeds.join(region.vertices, "id", "left_semi").select(F.col("id").alias("v"), F.lit(0).cast("bigint").alias("new_id"), F.lit(0).cast("bigint").alias("old_id"))
            if begin.isEmpty():
                begin = region.vertices.agg(F.min("id").alias("v")).select("v", F.lit(0).cast("bigint").alias("new_id"), F.lit(0).cast("bigint").alias("old_id"))
            part = stage(closure(region.transpose().edges, begin, None).select(F.col("v").alias("id")), "slice")
            slice_ = region.induced(part)
            add(forward_backward(Graph(part, stage(slice_.edges, "slice-e"))).components.select("v", "component"))
            seeds = stage(region.edges.join(part, F.col("src") == F.col("id"), "left_semi").select(F.col("dst").alias("id")).distinct(), "seeds")
            region = _isolated(region, part.select(F.col("id").alias("v")))
        rest = _isolated(graph, found)
    return found if found is not None else alone(graph.vertices)


def trimmed_components(graph: Graph) -> DataFrame:
    """v and component of the vertices that trimming removes."""
    core, _ = trim(graph)
    gone = graph.vertices.join(core.vertices, "id", "left_anti")
    return gone.select(F.col("id").alias("v"), F.col("id").alias("component"))


def closure_components(graph: Graph) -> DataFrame:
    """v and component from all pairs of vertices that reach each other: brute force, for small graphs in tests."""
    pairs = stage(graph.edges.select(F.col("src").alias("a"), F.col("dst").alias("b")).unionByName(graph.vertices.select(F.col("id").alias("a"), F.col("id").alias("b"))).distinct(), "pairs")
    before, now = -1, pairs.count()
    while before != now:
        twice = pairs.alias("p").join(pairs.alias("q"), F.col("p.b") == F.col("q.a")).select(F.col("p.a").alias("a"), F.col("q.b").alias("b"))
        pairs = stage(pairs.unionByName(twice).distinct(), "pairs")
        before, now = now, pairs.count()
    mutual = pairs.join(pairs.select(F.col("b").alias("a"), F.col("a").alias("b")), ["a", "b"])
    return mutual.groupBy(F.col("a").alias("v")).agg(F.min("b").alias("component"))
