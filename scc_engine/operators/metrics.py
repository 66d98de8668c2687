"""Measures of graphs and runs: depth, work, split quality, numbering, label traffic, space, speed."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from scc_engine.model import Graph
from scc_engine.operators.baselines import coloring, forward_backward_trim
from scc_engine.operators.decompose import Config, Result, decompose, partition_size
from scc_engine.operators.local import GATHERED, sequential_components


def degrees(graph: Graph) -> DataFrame:
    """id, out_degree and in_degree of every vertex."""
    out = graph.edges.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("out_degree"))
    into = graph.edges.groupBy(F.col("dst").alias("id")).agg(F.count(F.lit(1)).alias("in_degree"))
    rows = graph.vertices.join(out, "id", "left").join(into, "id", "left")
    return rows.select("id", F.coalesce("out_degree", F.lit(0)).alias("out_degree"), F.coalesce("in_degree", F.lit(0)).alias("in_degree"))


def graph_stats(graph: Graph) -> DataFrame:
    """n, m, max_out, max_in and zero_side: vertices without an edge on one side at least."""
    return degrees(graph).agg(
        F.count(F.lit(1)).alias("n"),
        F.coalesce(F.sum("out_degree"), F.lit(0)).alias("m"),
        F.max("out_degree").alias("max_out"),
        F.max("in_degree").alias("max_in"),
        F.count_if((F.col("out_degree") == 0) | (F.col("in_degree") == 0)).alias("zero_side"),
    )


def degree_histogram(graph: Graph) -> DataFrame:
    return degrees(graph).groupBy("out_degree").agg(F.count(F.lit(1)).alias("vertices"))


def hubs(graph: Graph, k: int = 10) -> DataFrame:
    """The k vertices of highest out-degree."""
    return degrees(graph).orderBy(F.desc("out_degree"), "id").limit(k).select("id", "out_degree")


def sizes_for_split(graphs: dict[str, Graph]) -> DataFrame:
    """graph, n, m and k, the split's sources, 1 at least."""
    spark = next(iter(graphs.values())).edges.sparkSession
    rows = [(name, *g.size()) for name, g in graphs.items()]
    return spark.createDataFrame([(name, n, m, max(1, partition_size(n, m))) for name, n, m in rows], "graph string, n bigint, m bigint, k bigint")


def work_bound(result: Result, m: int) -> DataFrame:
    """round, phase, scanned, opened and within: no closure scans an edge twice. opened: edges in the buckets that were read for it."""
    rows = result.trace_frame().where(F.col("edges_scanned").isNotNull()).groupBy("round", "phase").agg(F.sum("edges_scanned").alias("scanned"), F.sum("edges_read").alias("opened"))
    return rows.withColumn("within", F.col("scanned") <= F.lit(m))


def launches(result: Result) -> DataFrame:
    """round, phase, levels and jobs: how many jobs each closure took."""
    rows = result.trace_frame().where(F.col("jobs").isNotNull())
    return rows.groupBy("round", "phase").agg(F.max("level").alias("levels"), F.sum("jobs").alias("jobs"))


def label_traffic(runs: dict[str, Result]) -> DataFrame:
    """labelling, closures, accepted, reads and writes: the vertices read from and written to the labels and, in a run that keeps it apart, to
    the table of what was reached, its reset and its reading at the end included."""
    out = None
    for labelling, result in runs.items():
        rows = result.trace_frame().where(F.col("state_reads").isNotNull())
        row = rows.agg(
            F.lit(labelling).alias("labelling"),
            F.countDistinct(F.when(F.col("level") == 1, F.struct("round", "phase"))).alias("closures"),
            F.coalesce(F.sum("accepted"), F.lit(0)).alias("accepted"),
            F.coalesce(F.sum("state_reads"), F.lit(0)).alias("reads"),
            F.coalesce(F.sum("state_writes"), F.lit(0)).alias("writes"),
        )
        out = row if out is None else out.unionByName(row)
    return out


def split_quality(before: DataFrame, after: DataFrame) -> DataFrame:
    """sub, n, reached and balance (the smaller part's share, at best a half) of each subgraph that was split."""
    rows = before.select("v", F.col("label").alias("sub")).join(after.select("v", "label"), "v").where(F.col("sub") >= 0)
    sums = rows.groupBy("sub").agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("label") != F.col("sub")).alias("reached"))
    return sums.withColumn("balance", F.least("reached", F.col("n") - F.col("reached")) / F.col("n"))


def space_report(graph: Graph) -> DataFrame:
    """csr_entries (n + 1 + m, both ways), queue_entries (m each) and label_entries (n)."""
    n, m = graph.size()
    return graph.edges.sparkSession.createDataFrame([(2 * (n + 1 + m), 2 * m, n)], "csr_entries bigint, queue_entries bigint, label_entries bigint")


def depth(graph: Graph, **how) -> int:
    return decompose(graph, Config(**how)).depth


#: Ways to decompose that the experiments time against each other.
CONTENDERS: dict[str, Callable[[Graph], DataFrame | Result]] = {
    "main": lambda g: decompose(g),
    "main_hybrid": lambda g: decompose(g, Config(trim="once", finish="local", gather=GATHERED)),
    "single_source": lambda g: decompose(g, Config(partition=False)),
    "sequential": sequential_components,
    "forward_backward_trim": lambda g: forward_backward_trim(g),
    "coloring": coloring,
}


def timed(graphs: dict[str, Graph], contenders: list[str], against: str = "sequential", repeats: int = 1) -> DataFrame:
    """graph, n, m, method, depth, ms, edges_per_ms and speedup over `against`: ms is the median of the repeats, depth is of methods with rounds."""
    rows = []
    for name, graph in graphs.items():
        (n, m), took, deep = graph.size(), {}, {}
        for method in dict.fromkeys([against, *contenders]):
            times = []
            for _ in range(repeats):
                start = time.time()
                out = CONTENDERS[method](graph)
                found = out.components if isinstance(out, Result) else out
                found.write.format("noop").mode("overwrite").save()
                times.append(1000 * (time.time() - start))
                deep[method] = out.depth if isinstance(out, Result) else None
            took[method] = statistics.median(times)
        rows += [(name, n, m, method, deep[method], took[method], m / took[method], took[against] / took[method]) for method in dict.fromkeys([against, *contenders])]
    spark: SparkSession = next(iter(graphs.values())).edges.sparkSession
    return spark.createDataFrame(rows, "graph string, n bigint, m bigint, method string, depth bigint, ms double, edges_per_ms double, speedup double")


def explained_by_depth(rows: DataFrame) -> DataFrame:
    """Correlations of ms with depth and with n + m, over rows (depth, n, m, ms)."""
    return rows.agg(F.corr("ms", "depth").alias("with_depth"), F.corr("ms", F.col("n") + F.col("m")).alias("with_size"))
