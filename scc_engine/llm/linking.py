"""Components of an undirected graph of links, by stars in turn, each round a table in the shared folder."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scc_engine.llm.common import discard, made_of, stage


def _sum(edges: DataFrame) -> tuple:
    row = edges.agg(F.count(F.lit(1)).alias("n"), F.bit_xor(F.xxhash64("a", "b")).alias("x")).first()
    return row["n"], row["x"]


def components(links: DataFrame) -> DataFrame:
    """node and root, the smallest node that it is linked to, of all nodes in links (a, b); nodes are bigint.

    Rounds of large and small stars: first each node's larger neighbours, then its smaller ones, go to the smallest
    of its neighbours. Minima come by aggregation, so a hub's neighbours are never in one task together."""
    edges = links.where(F.col("a") != F.col("b")).select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    edges = stage(edges, "links")
    before = None
    while before != (now := _sum(edges)):
        before = now
        if not now[0]:
            break
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
        large = both.join(least, "a").where(F.col("b") > F.col("a")).select(F.col("b").alias("a"), F.col("m").alias("b"))
        large = large.where(F.col("a") != F.col("b")).distinct()
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        old, edges = edges, stage(small.where(F.col("a") != F.col("b")).unionByName(least.select("a", F.col("m").alias("b"))).distinct(), "stars")
        discard(old)
    roots = edges.select(F.col("b").alias("node")).distinct().select("node", F.col("node").alias("root"))
    return made_of(edges.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(roots), edges)
