"""The linear congruential generator, a state for each vertex, and samples drawn by it."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Fixed values of the generator: multiplier and increment.
MULTIPLIER = 1664525
INCREMENT = 1013904223


def lcg(x: Column, modulus: int) -> Column:
    """The next state. A power of two takes a mask, anything else a remainder; states must stay below 5 * 10^12."""
    following = x * F.lit(MULTIPLIER) + F.lit(INCREMENT)
    return following.bitwiseAND(F.lit(modulus - 1)) if modulus & (modulus - 1) == 0 else following % F.lit(modulus)


def modulus_for(n: int, kind: str = "pow2") -> int:
    """n itself, or the next power of two, for which the generator runs through all values."""
    return max(1, n) if kind == "n" else 1 << max(0, (max(1, n) - 1).bit_length())


def seed_states(vertices: DataFrame, n: int, seed: int = 0) -> DataFrame:
    """v, rank (from 0, by id) and x: the place in a shuffle of all vertices, so that no two have the same state."""
    from scc_engine.operators.prefix import dense_rank

    ranks = dense_rank(vertices.select(F.col("id").alias("v")), "v", "rank")
    places = dense_rank(vertices.select(F.struct(F.xxhash64("id", F.lit(seed)).alias("h"), F.col("id").alias("v")).alias("key")), "key", "x")
    return ranks.join(places.select(F.col("key.v").alias("v"), "x"), "v")


def lcg_step(states: DataFrame, modulus: int) -> DataFrame:
    """Map-only: the next state of each vertex."""
    return states.withColumn("x", lcg(F.col("x"), modulus))


#: Ranges that the search for the k-th state cuts into, and rows that one task may sort.
RANGES, SORTED = 1024, 100_000


def smallest(states: DataFrame, k: int, most: int = SORTED) -> DataFrame:
    """The rows with the k smallest states, ties to the smaller v. Counts by range tell which range the k-th is in; only what is left of
    that range, once it has `most` rows or its states are one, is sorted in one task."""
    edge = states.agg(F.min("x").alias("low"), F.max("x").alias("high"), F.count(F.lit(1)).alias("n")).first()
    low, high, rows, want = edge["low"], edge["high"], edge["n"], k
    if want >= rows:
        return states
    while rows > most and low < high:
        width = -(-(high - low + 1) // RANGES)
        part = F.floor((F.col("x") - F.lit(low)) / width).cast("bigint")
        counts = states.where(F.col("x").between(low, high)).groupBy(part.alias("part")).agg(F.count(F.lit(1)).alias("n")).collect()  # RANGES rows
        for row in sorted(counts, key=lambda r: r["part"]):
            if want <= row["n"]:
                low, high, rows = low + row["part"] * width, min(high, low + (row["part"] + 1) * width - 1), row["n"]
                break
            want -= row["n"]
    rest = states.where(F.col("x").between(low, high)).orderBy("x", "v").limit(want)
    return states.where(F.col("x") < low).unionByName(rest)


def draw_sources(states: DataFrame, k: int, pick: str = "order") -> DataFrame:
    """v of k vertices at most. order: those with the smallest states. value: the first k states each name the vertex of that
    rank, those at or over the number of vertices naming none."""
    if pick == "order":
        return smallest(states, k).select("v")
    names = states.where(F.col("rank") < k).select(F.col("x").alias("rank")).distinct()
    return states.join(names, "rank", "left_semi").select("v")


def rng_report(states: DataFrame, modulus: int, steps: int = 4, k: int | None = None, buckets: int = 16) -> DataFrame:
    """step, distinct_values and total: how many values each step's states still have; shared: how many of the k vertices with the
    smallest states (a tenth, by default) were so in the step before, too; chi_square: of the states' spread over buckets."""
    out, rows, before = None, states.select("v", "x"), None
    n = rows.count()
    k = k or max(1, n // 10)
    for step in range(steps + 1):
        place = F.floor(F.col("x") * buckets / modulus)
        spread = rows.groupBy(place.alias("b")).agg(F.count(F.lit(1)).alias("c")).agg((F.sum(F.col("c") * F.col("c")) * F.lit(buckets) / F.lit(max(1, n)) - F.lit(n)).alias("chi_square"))
        drawn = draw_sources(rows, k)
        both = (drawn if before is None else drawn.join(before, "v")).agg(F.count(F.lit(1)).alias("shared"))
        row = rows.agg(F.lit(step).cast("bigint").alias("step"), F.countDistinct("x").alias("distinct_values"), F.count(F.lit(1)).alias("total"))
        row = row.join(F.broadcast(both)).join(F.broadcast(spread))  # one row each
        out, before = row if out is None else out.unionByName(row), drawn
        rows = lcg_step(rows, modulus)
    return out


def shuffle_ids(graph, seed: int = 0):
    """The graph with its vertices numbered from 0 in random order, and the map (id, old) back."""
    from scc_engine.model import Graph
    from scc_engine.operators.prefix import dense_rank
    from scc_engine.plans.scratch import stage

    key = F.struct(F.xxhash64("id", F.lit(seed)).alias("h"), F.col("id").alias("old"))
    names = stage(dense_rank(graph.vertices.select(key.alias("key")), "key", "id").select("id", F.col("key.old").alias("old")), "shuffled")
    a, b = names.select(F.col("old").alias("src"), F.col("id").alias("a")), names.select(F.col("old").alias("dst"), F.col("id").alias("b"))
    edges = graph.edges.join(a, "src").join(b, "dst").select(F.col("a").alias("src"), F.col("b").alias("dst"))
    return Graph(names.select("id"), edges), names
