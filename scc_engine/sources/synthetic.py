"""Graphs from integer arithmetic alone, so that any engine makes the same ones: uniform, recursive-matrix and cliques."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from scc_engine.model import Graph

#: Chances in 10,000 up to which a bit pair is (0,0), (0,1) and (1,0): as printed, and more skewed.
CORNERS = {"printed": (4500, 6000, 7500), "skewed": (5700, 7600, 9500)}


def mix(x: Column) -> Column:
    """Scrambles integers below 2^31; the constants fit both engines' signed 64 bits."""
    m = F.lit(2**32)
    y = (x * F.lit(2654435761)) % m
    y = (y * F.lit(1664525) + F.lit(1013904223)) % m
    y = (y.bitwiseXOR(F.shiftright(y, 16)) * F.lit(73244475)) % m
    return y.bitwiseXOR(F.shiftright(y, 16))


def _graph(spark: SparkSession, edges: DataFrame, n: int) -> Graph:
    return Graph.of_edges(edges, spark.range(n))


def uniform_graph(spark: SparkSession, n: int, m: int) -> Graph:
    return _graph(spark, spark.range(m).select((mix(F.col("id") * 2) % n).alias("src"), (mix(F.col("id") * 2 + 1) % n).alias("dst")), n)


def rmat_graph(spark: SparkSession, scale: int, m: int, preset: str = "printed") -> Graph:
    a, b, c = CORNERS[preset]
    src, dst = F.lit(0).cast("bigint"), F.lit(0).cast("bigint")
    rows = spark.range(m)
    for bit in range(scale):
        rows = rows.withColumn(f"r{bit}", mix(F.col("id") * scale + bit) % 10000)
        r = F.col(f"r{bit}")
        src = src + (r >= b).cast("bigint") * F.lit(1 << bit)
        dst = dst + (((r >= a) & (r < b)) | (r >= c)).cast("bigint") * F.lit(1 << bit)
    return _graph(spark, rows.select(src.alias("src"), dst.alias("dst")), 1 << scale)


def clique_graph(spark: SparkSession, blocks: int, largest: int = 8) -> Graph:
    """Blocks of vertices that are all linked, arcs from block to later block, and some back to the one before."""
    from scc_engine.operators.prefix import prefix_sum

    sized = spark.range(blocks).select(F.col("id").alias("b"), (mix(F.col("id") * 7 + 3) % largest + 1).alias("size"))
    sized = prefix_sum(sized, "b", "size", inclusive=False, out="start")
    inside = sized.select(F.explode(F.sequence(F.col("start"), F.col("start") + F.col("size") - 1)).alias("src"), "start", "size")
    inside = inside.select("src", F.explode(F.sequence(F.col("start"), F.col("start") + F.col("size") - 1)).alias("dst"))
    later = sized.select("b", "start", "size", F.explode(F.array(F.lit(0), F.lit(1))).alias("j"))
    later = later.select((F.col("start") + mix(F.col("b") + F.col("j")) % F.col("size")).alias("src"), (F.col("b") + 1 + mix(F.col("b") * 2 + F.col("j")) % 50).alias("to"))
    later = later.join(sized.select(F.col("b").alias("to"), F.col("start").alias("dst")), "to").select("src", "dst")
    back = sized.where((F.col("b") > 0) & (mix(F.col("b") * 11 + 5) % 10 == 0)).select(F.col("start").alias("src"), (F.col("b") - 1).alias("to"))
    back = back.join(sized.select(F.col("b").alias("to"), F.col("start").alias("dst")), "to").select("src", "dst")
    edges = inside.unionByName(later).unionByName(back)
    return Graph.of_edges(edges, inside.select(F.col("src").alias("id")))


def mix_sql(x: str) -> str:
    y = f"((({x}) * 2654435761) % 4294967296 * 1664525 + 1013904223) % 4294967296"
    z = f"(xor({y}, ({y}) >> 16) * 73244475) % 4294967296"
    return f"xor({z}, ({z}) >> 16)"


def uniform_sql(n: int, m: int) -> str:
    return f"SELECT DISTINCT src, dst FROM (SELECT {mix_sql('i * 2')} % {n} AS src, {mix_sql('i * 2 + 1')} % {n} AS dst FROM range({m}) t(i)) WHERE src <> dst"


def rmat_sql(scale: int, m: int, preset: str = "printed") -> str:
    a, b, c = CORNERS[preset]
    r = f"SELECT i, l, {mix_sql(f'i * {scale} + l')} % 10000 AS r FROM range({m}) t(i), range({scale}) u(l)"
    bits = f"SELECT i, CAST(sum(CASE WHEN r >= {b} THEN 1 << CAST(l AS INT) ELSE 0 END) AS BIGINT) AS src, CAST(sum(CASE WHEN (r >= {a} AND r < {b}) OR r >= {c} THEN 1 << CAST(l AS INT) ELSE 0 END) AS BIGINT) AS dst FROM ({r}) GROUP BY i"
    return f"SELECT DISTINCT src, dst FROM ({bits}) WHERE src <> dst"


def clique_sql(blocks: int, largest: int = 8) -> str:
    return f"""WITH s AS (SELECT b, size, CAST(sum(size) OVER (ORDER BY b) - size AS BIGINT) AS start FROM (SELECT b, {mix_sql('b * 7 + 3')} % {largest} + 1 AS size FROM range({blocks}) t(b))),
      v AS (SELECT b, start, size, unnest(range(start, CAST(start + size AS BIGINT))) AS v FROM s)
      SELECT x.v AS src, y.v AS dst FROM v x JOIN v y ON x.b = y.b AND x.v <> y.v
      UNION SELECT a.start + {mix_sql('a.b + j')} % a.size, z.start FROM s a, range(2) u(j) JOIN s z ON z.b = a.b + 1 + {mix_sql('a.b * 2 + j')} % 50
      UNION SELECT a.start, z.start FROM s a JOIN s z ON z.b = a.b - 1 WHERE a.b > 0 AND {mix_sql('a.b * 11 + 5')} % 10 = 0"""
