"""What components are for: the acyclic graph of components, its levels, the bow tie, weak components, checks."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scc_engine.model import Graph
from scc_engine.operators.reach import reachable
from scc_engine.plans.scratch import stage


def condensation(graph: Graph, components: DataFrame) -> DataFrame:
    """src, dst and n_edges between different components."""
    a, b = components.select(F.col("v").alias("src"), F.col("component").alias("ca")), components.select(F.col("v").alias("dst"), F.col("component").alias("cb"))
    rows = graph.edges.join(a, "src").join(b, "dst").where(F.col("ca") != F.col("cb"))
    return rows.groupBy(F.col("ca").alias("src"), F.col("cb").alias("dst")).agg(F.count(F.lit(1)).alias("n_edges"))


def component_sizes(components: DataFrame) -> DataFrame:
    """size and how many components have it."""
    return components.groupBy("component").agg(F.count(F.lit(1)).alias("size")).groupBy("size").agg(F.count(F.lit(1)).alias("n_components"))


def dag_levels(dag: DataFrame, nodes: DataFrame) -> DataFrame:
    """v and level: the longest way to each node (v) of an acyclic graph, by taking off sources again and again."""
    left, edges, level, out = stage(nodes.select("v"), "dag-v"), stage(dag.select("src", "dst"), "dag-e"), 0, None
    while not left.isEmpty():
        tops = stage(left.join(edges.select(F.col("dst").alias("v")), "v", "left_anti").withColumn("level", F.lit(level).cast("bigint")), "dag-top")
        if tops.isEmpty():
            raise ValueError("the graph has a cycle")
        out = tops if out is None else stage(out.unionByName(tops), "dag-out")
        left = stage(left.join(tops, "v", "left_anti"), "dag-v")
        edges = stage(edges.join(tops, edges["src"] == tops["v"], "left_anti"), "dag-e")
        level += 1
    return out if out is not None else nodes.select("v", F.lit(0).cast("bigint").alias("level"))


def largest_component(components: DataFrame) -> DataFrame:
    """v of the largest component, the smallest named among equals."""
    top = components.groupBy("component").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "component").limit(1)
    return components.join(F.broadcast(top.select("component")), "component").select("v")  # one row


def component_of(components: DataFrame, vertices: DataFrame) -> DataFrame:
    """v and component of these vertices (v); null for one that the components don't have."""
    return vertices.select("v").join(components.select("v", "component"), "v", "left")


def same_component(components: DataFrame, pairs: DataFrame) -> DataFrame:
    """a, b and same of pairs of vertices (a, b)."""
    x, y = components.select(F.col("v").alias("a"), F.col("component").alias("x")), components.select(F.col("v").alias("b"), F.col("component").alias("y"))
    return pairs.select("a", "b").join(x, "a", "left").join(y, "b", "left").select("a", "b", F.coalesce(F.col("x") == F.col("y"), F.lit(False)).alias("same"))


def cyclic_vertices(components: DataFrame) -> DataFrame:
    """v of every vertex on a cycle: those of components of two or more."""
    large = components.groupBy("component").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > 1).select("component")
    return components.join(large, "component", "left_semi").select("v")


def cycle_report(components: DataFrame) -> DataFrame:
    """vertices, components, is_dag (no vertex is on a cycle) and is_strongly_connected (there is one component), in one row."""
    row = components.agg(F.count(F.lit(1)).alias("vertices"), F.countDistinct("component").alias("components"))
    return row.withColumn("is_dag", F.col("vertices") == F.col("components")).withColumn("is_strongly_connected", F.col("components") == 1)


def dag_ends(dag: DataFrame, components: DataFrame) -> DataFrame:
    """component, is_source and is_sink of the components that nothing leads to, or that lead nowhere."""
    nodes = components.select("component").distinct()
    into, out = dag.select(F.col("dst").alias("component")).distinct().withColumn("into", F.lit(1)), dag.select(F.col("src").alias("component")).distinct().withColumn("out", F.lit(1))
    rows = nodes.join(into, "component", "left").join(out, "component", "left")
    rows = rows.select("component", F.col("into").isNull().alias("is_source"), F.col("out").isNull().alias("is_sink"))
    return rows.where(F.col("is_source") | F.col("is_sink"))


def split_by_component(graph: Graph, components: DataFrame) -> DataFrame:
    """component, src and dst of the edges within components: every component's subgraph in one table."""
    a, b = components.select(F.col("v").alias("src"), F.col("component")), components.select(F.col("v").alias("dst"), F.col("component").alias("other"))
    return graph.edges.join(a, "src").join(b, "dst").where(F.col("component") == F.col("other")).select("component", "src", "dst")


def self_loops(edges: DataFrame) -> DataFrame:
    """v and n: how often raw edges (src, dst) lead from v to itself; a graph's own edges have none."""
    return edges.where(F.col("src") == F.col("dst")).groupBy(F.col("src").alias("v")).agg(F.count(F.lit(1)).alias("n"))


def verify(graph: Graph, components: DataFrame) -> DataFrame:
    """One row of counts, all 0 for a right answer: missing and extra vertices, unreached (vertices that can't reach their component's least
    vertex, or that it can't reach, within the component) and on_cycle (components on a cycle of components)."""
    from scc_engine.operators.decompose import Config, decompose
    from scc_engine.operators.reach import close_over

    ids = graph.vertices.select(F.col("id").alias("v"))
    missing, extra = ids.join(components, "v", "left_anti").count(), components.join(ids, "v", "left_anti").count()
    inside = stage(split_by_component(graph, components), "inside")
    labels = stage(components.select("v", F.col("component").alias("label")), "labels")
    start = components.groupBy("component").agg(F.min("v").alias("v")).select("v", F.col("component").alias("new_id"), F.col("component").alias("old_id"))
    reached = []
    for edges in (inside.select("src", "dst"), inside.select(F.col("dst").alias("src"), F.col("src").alias("dst"))):
        reached.append(close_over(edges, start, None).rows.select("v"))
    both = reached[0].intersect(reached[1])
    unreached = labels.join(both, "v", "left_anti").count()
    dag = condensation(graph, components)
    nodes = components.select(F.col("component").alias("id")).distinct()
    again = decompose(Graph.of_edges(dag, nodes).stored(), Config(trim="full", finish="local", finish_after=0)).components
    row = (missing, extra, unreached, again.where(F.col("size") > 1).count())
    return graph.edges.sparkSession.createDataFrame([row], "missing bigint, extra bigint, unreached bigint, on_cycle bigint")


def bow_tie(graph: Graph, components: DataFrame) -> DataFrame:
    """part and n: the core (the largest component), what leads to it, what it leads to, and other vertices."""
    core = stage(largest_component(components), "core")
    down, up = reachable(graph.edges, core).select("v", F.lit(True).alias("d")), reachable(graph.transpose().edges, core).select("v", F.lit(True).alias("u"))
    rows = graph.vertices.select(F.col("id").alias("v")).join(down, "v", "left").join(up, "v", "left")
    part = F.when(F.col("d") & F.col("u"), "core").when(F.col("u"), "upstream").when(F.col("d"), "downstream").otherwise("other")
    return rows.groupBy(part.alias("part")).agg(F.count(F.lit(1)).alias("n"))


def weak_components(graph: Graph) -> DataFrame:
    """v and component without regard to direction: the smallest label spreads, then labels jump to their label's label."""
    both = stage(graph.edges.unionByName(graph.transpose().edges), "both")
    labels = stage(graph.vertices.select(F.col("id").alias("v"), F.col("id").alias("label")), "weak")
    while True:
        come = both.join(labels, both["src"] == labels["v"]).groupBy(F.col("dst").alias("v")).agg(F.min("label").alias("come"))
        after = labels.join(come, "v", "left").select("v", "label", F.least("label", F.coalesce("come", "label")).alias("new"))
        jump = labels.select(F.col("v").alias("new"), F.col("label").alias("far"))
        after = stage(after.join(jump, "new", "left").select("v", "label", F.least("new", F.coalesce("far", "new")).alias("new")), "weak")
        changed = not after.where(F.col("new") != F.col("label")).isEmpty()
        labels = after.select("v", F.col("new").alias("label"))
        if not changed:
            return labels.select("v", F.col("label").alias("component"))


def reciprocity(graph: Graph) -> DataFrame:
    """edges, and reciprocal: how many go both ways."""
    back = graph.transpose().edges.withColumn("both", F.lit(1))
    return graph.edges.join(back, ["src", "dst"], "left").agg(F.count(F.lit(1)).alias("edges"), F.count("both").alias("reciprocal"))


def same_partition(a: DataFrame, b: DataFrame) -> DataFrame:
    """pairs, a, b and mismatches of two answers (v, component): the same components if pairs equals both others."""
    joined = a.select("v", F.col("component").alias("x")).join(b.select("v", F.col("component").alias("y")), "v", "full")
    return joined.agg(F.countDistinct("x", "y").alias("pairs"), F.countDistinct("x").alias("a"), F.countDistinct("y").alias("b"), F.count_if(~F.col("x").eqNullSafe(F.col("y"))).alias("mismatches"))


def insert_edges(components: DataFrame, dag: DataFrame, added: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Components and their graph after new edges: only the graph of components is decomposed again, since insertions merge
    components and never divide them."""
    from scc_engine.operators.decompose import Config, decompose

    a, b = components.select(F.col("v").alias("src"), F.col("component").alias("ca")), components.select(F.col("v").alias("dst"), F.col("component").alias("cb"))
    mapped = added.join(a, "src", "left").join(b, "dst", "left").select(F.coalesce("ca", "src").alias("src"), F.coalesce("cb", "dst").alias("dst"))
    fresh = added.select(F.explode(F.array("src", "dst")).alias("v")).distinct().join(components, "v", "left_anti").select("v", F.col("v").alias("component"))
    known = stage(components.select("v", "component").unionByName(fresh), "known")
    edges = dag.select("src", "dst").unionByName(mapped)
    small = Graph.of_edges(edges, known.select(F.col("component").alias("id"))).stored()
    again = decompose(small, Config(trim="full", finish="local", finish_after=0)).components.select(F.col("v").alias("component"), F.col("component").alias("to"))
    merged = stage(known.join(again, "component").select("v", F.col("to").alias("component")), "merged")
    moved = edges.join(again.select(F.col("component").alias("src"), F.col("to").alias("ta")), "src").join(again.select(F.col("component").alias("dst"), F.col("to").alias("tb")), "dst")
    return merged, moved.where(F.col("ta") != F.col("tb")).select(F.col("ta").alias("src"), F.col("tb").alias("dst")).distinct()
