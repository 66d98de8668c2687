"""Reachability closures of many sources at once, each within its own subgraph, level by level."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from scc_engine.operators.local import reach_in_task
from scc_engine.plans.joins import BROADCAST_ROWS, small
from scc_engine.plans.scratch import discard, stage


@dataclass
class Trace:
    """A row for each level of each closure: the run's record, and what the measures are made of."""

    rows: list[tuple] = field(default_factory=list)

    def add(self, **row) -> None:
        self.rows.append(tuple(row.get(k) for k in TRACE))


#: edges_read: edges in the buckets that a level opens. edges_scanned: those that leave its frontier. tested: candidates compared with labels.
#: state_reads and state_writes: vertices read from and written to labels and, if it is apart, the table of what was reached. jobs: Spark's.
TRACE_SCHEMA = (
    "round int, phase string, level int, frontier bigint, edges_read bigint, edges_scanned bigint, tested bigint, accepted bigint, "
    "state_reads bigint, state_writes bigint, jobs bigint, live bigint, subgraphs bigint, wall_ms bigint"
)
TRACE = tuple(x.split()[0] for x in TRACE_SCHEMA.split(", "))


@dataclass(frozen=True)
class Closure:
    """How a closure runs. isolation: label compares subgraphs at each edge; prune expects edges between subgraphs to be gone.
    expansion: fine takes edges as rows; coarse takes lists in chunks of about `block`; hybrid takes lists of `block` or more as chunks and
    the others as rows. traversal: frontier expands what was new; scan passes all reached vertices over all edges each time. labelling:
    fused takes the labels themselves as the test of what was reached, by writing the new ones during the closure; split keeps a
    table of what was reached, which is reset before the closure and read after it to change the labels. gather: a closure over no more
    edges and vertices is walked in one task, whatever else is set; 0 for never."""

    isolation: str = "label"
    expansion: str = "fine"
    traversal: str = "frontier"
    block: int = 1024
    labelling: str = "fused"
    gather: int = 0


#: Edges that a bucket should have, and how many buckets there may be: their set is a bit mask.
BUCKET_EDGES, MOST_BUCKETS = 4_000_000, 63


@dataclass(frozen=True)
class Layout:
    """Edges by the end that a closure starts from, in buckets that are read only if the frontier is there.

    rows: src, dst and bucket. sizes: edges by bucket, or None where there is one. most: the largest out-degree, if known."""

    rows: DataFrame
    buckets: int = 1
    sizes: tuple[int, ...] | None = None
    most: int | None = None

    @staticmethod
    def of(edges: DataFrame, m: int, most: int | None = None, name: str = "edges") -> Layout:
        """Writes the edges. m: how many there are, or more."""
        many = max(1, min(MOST_BUCKETS, m // BUCKET_EDGES))
        rows = edges.select("src", "dst", F.pmod(F.xxhash64("src"), F.lit(many)).cast("int").alias("bucket"))
        if many == 1:
            count = Observation()
            rows = stage(rows.observe(count, F.count(F.lit(1)).alias("n")), name)
            return Layout(rows, 1, (count.get["n"],), most)
        rows = stage(rows.repartition(many * 4, "bucket", "src").sortWithinPartitions("bucket", "src"), name, by="bucket")
        found = {r["bucket"]: r["n"] for r in rows.groupBy("bucket").agg(F.count(F.lit(1)).alias("n")).collect()}  # MOST_BUCKETS rows
        return Layout(rows, many, tuple(found.get(b, 0) for b in range(many)), most)

    def where(self, mask: int) -> DataFrame:
        """The edges of the buckets in the mask."""
        if self.buckets == 1 or mask in (-1, (1 << self.buckets) - 1):
            return self.rows
        return self.rows.where(F.col("bucket").isin([b for b in range(self.buckets) if mask >> b & 1]))

    def read(self, mask: int) -> int | None:
        return None if self.sizes is None else sum(n for b, n in enumerate(self.sizes) if self.buckets == 1 or mask >> b & 1)


def laid_out(edges: DataFrame | Layout) -> Layout:
    return edges if isinstance(edges, Layout) else Layout(edges.withColumn("bucket", F.lit(0)))


class _Expander:
    """Goes from a frontier over edges; lists are made once a closure."""

    def __init__(self, layout: Layout, how: Closure):
        self.layout, self.how, self.lists, self.rest = layout, how, None, None
        if how.expansion != "fine":
            edges = layout.rows
            sized = edges.groupBy("src").agg(F.count(F.lit(1)).alias("degree"))
            if how.expansion == "hybrid":
                self.rest = stage(edges.join(sized.where(F.col("degree") < how.block), "src").select("src", "dst", "bucket"), "short-lists")
                sized = sized.where(F.col("degree") >= how.block)
            chunk = F.pmod(F.xxhash64("dst"), F.ceil(F.col("degree") / how.block))
            lists = edges.join(sized, "src").groupBy("src", "bucket", chunk.alias("chunk")).agg(F.collect_list("dst").alias("nbrs"))  # some `block` each
            self.lists = stage(lists, "lists")

    def __call__(self, frontier: DataFrame, rows: int, mask: int) -> DataFrame:
        """v, new_id and old_id of the other ends, with repeats."""
        ahead = small(frontier.select(F.col("v").alias("src"), "new_id", "old_id"), rows)
        one = lambda edges: edges.join(ahead, "src").select(F.col("dst").alias("v"), "new_id", "old_id")
        if self.lists is None:
            return one(self.layout.where(mask))
        lists = replace(self.layout, rows=self.lists).where(mask).join(ahead, "src")
        out = lists.select(F.explode("nbrs").alias("v"), "new_id", "old_id")
        return out if self.rest is None else out.unionByName(one(replace(self.layout, rows=self.rest).where(mask)))

    def close(self) -> None:
        discard(self.lists, self.rest)


def _expanded(frontier: DataFrame, rows: int, edges: DataFrame | Layout, how: Closure) -> DataFrame:
    """One expansion alone."""
    return _Expander(laid_out(edges), how)(frontier, rows, -1)


@dataclass
class Reached:
    """rows: v, new_id and hops of what was reached. labels: with their new ids, if labels were given."""

    rows: DataFrame
    labels: DataFrame | None


class _Counter:
    """Jobs that a session has run since it was asked before."""

    def __init__(self, spark, on: bool):
        self.tracker = spark.sparkContext._jsc.sc().dagScheduler() if on else None
        self.before = self.now()

    def now(self) -> int:
        return self.tracker.numTotalJobs() if self.tracker is not None else 0

    def __call__(self) -> int:
        self.before, since = self.now(), self.before
        return self.before - since


def close_over(edges: DataFrame | Layout, sources: DataFrame, labels: DataFrame | None = None, how: Closure = Closure(), trace: Trace | None = None, max_levels: int = 10**6, n: int | None = None, **tags) -> Reached:
    """All that sources (v, new_id, old_id) reach along edges, sources included.

    A vertex is taken if its label in labels is its source's old_id (isolation by label). If labelling is fused, what was reached
    is written into the labels whenever it comes to an eighth of the vertices (n), so a few times a closure, and is compared with
    apart until then."""
    layout, spark = laid_out(edges), sources.sparkSession
    if how.gather and layout.sizes is not None and sum(layout.sizes) + (n or 0) <= how.gather and (labels is None or n is not None):
        rows = stage(reach_in_task(layout.rows, sources, labels, max_levels), "gathered")
        return Reached(rows, None if labels is None else stage(commit(labels, rows), "labels"))
    expand, jobs = _Expander(layout, how), _Counter(spark, trace is not None)
    fused = how.labelling == "fused" and labels is not None
    opens = F.expr(f"bit_or(shiftleft(1L, CAST(pmod(xxhash64(v), {layout.buckets}) AS INT)))")

    def taken(rows: DataFrame, level: int) -> tuple[DataFrame, int, int]:
        """The level's vertices, written, how many they are and their buckets."""
        seen = Observation()
        rows = rows.select("v", "new_id", "old_id", F.lit(level).alias("hops")).observe(seen, F.count(F.lit(1)).alias("n"), opens.alias("mask"))
        rows = stage(rows, "frontier")
        return rows, seen.get["n"], seen.get["mask"] or 0

    frontier, many, mask = taken(sources, 0)
    state, open_parts, open_rows = labels, [frontier], many
    done: list[DataFrame] = []  # levels that the state knows
    writes = many
    if trace is not None and not fused and labels is not None:
        writes += n or labels.count()  # the reset
    total, level = many, 0
    while many and level < max_levels:
        level += 1
        start, rows = (frontier, many) if how.traversal == "frontier" else (_all(done + open_parts), total)
        opened = mask if how.traversal == "frontier" else (1 << layout.buckets) - 1
        found = expand(start, rows, opened).groupBy("v", "old_id").agg(F.min("new_id").alias("new_id"))
        bounds = [rows * layout.most if layout.most is not None else None, layout.read(opened), n if how.isolation == "prune" else None]
        bound, step = min((x for x in bounds if x is not None), default=None), None
        if bound is None or bound > BROADCAST_ROWS:  # how many there are decides how they are joined
            count = Observation()
            found = step = stage(found.observe(count, F.count(F.lit(1)).alias("n")), "candidates")
            bound = count.get["n"]
        tested = found
        if state is not None and (how.isolation == "label" or done):  # the labels tell subgraphs apart, and what they know to be reached
            found = state.join(small(found, bound), "v").where(F.col("label") == F.col("old_id")).drop("label")
        if open_parts:
            found = found.join(small(_all(open_parts).select("v"), open_rows), "v", "left_anti")
        before = many
        frontier, many, mask = taken(found, level)
        total, open_rows, writes = total + many, open_rows + many, writes + many
        open_parts.append(frontier)
        if trace is not None:
            used, scanned, tried = jobs(), expand(start, rows, opened).count(), tested.count()
            jobs()  # the trace's own count for nothing
            reads = tried if fused else 2 * tried
            trace.add(**{"round": 0, "phase": ""} | tags | {"level": level, "frontier": before, "edges_read": layout.read(opened), "edges_scanned": scanned, "tested": tried, "accepted": many, "state_reads": reads, "state_writes": writes, "jobs": used})
            writes = 0
        discard(step)
        if fused and many and open_rows > max(BROADCAST_ROWS, (n or 0) // 8):
            old, state = state, stage(commit(state, _all(open_parts)), "labels")
            done, open_parts, open_rows = done + open_parts, [], 0
            if old is not labels:
                discard(old)
        if len(open_parts) > 8:
            merged = stage(_all(open_parts), "reached")
            discard(*open_parts[:-1])  # the last is still to be expanded
            open_parts = [merged]
    expand.close()
    rows = _all(done + open_parts).select("v", "new_id", "hops")
    after = None
    if labels is not None:
        after = stage(commit(state, _all(open_parts)), "labels") if open_parts else state
        if state is not labels and after is not state:
            discard(state)
        if trace is not None and not fused:
            size = n or labels.count()
            trace.add(**{"round": 0, "phase": ""} | tags | {"phase": f"{tags.get('phase', '')}-relabel", "level": 0, "state_reads": 2 * size, "state_writes": size, "jobs": jobs()})
    return Reached(rows, after)


def closure(edges: DataFrame | Layout, sources: DataFrame, labels: DataFrame | None = None, how: Closure = Closure(), trace: Trace | None = None, max_levels: int = 10**6, **tags) -> DataFrame:
    """v, new_id and hops of what close_over() reaches; the labels stay as they are."""
    return close_over(edges, sources, labels, replace(how, labelling="split"), trace, max_levels, **tags).rows


def _all(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    return out


def reachable(edges: DataFrame | Layout, sources: DataFrame, max_levels: int = 10**6, how: Closure = Closure()) -> DataFrame:
    """v and hops (bigint) of all that sources (v) reach, themselves at 0."""
    start = sources.select("v", F.lit(0).cast("bigint").alias("new_id"), F.lit(0).cast("bigint").alias("old_id")).distinct()
    return closure(edges, start, None, how, max_levels=max_levels).select("v", F.col("hops").cast("bigint").alias("hops"))


def commit(labels: DataFrame, reached: DataFrame) -> DataFrame:
    """labels (v, label) with new_id for what was reached: one pass."""
    return labels.join(reached.select("v", "new_id"), "v", "left").select("v", F.coalesce("new_id", "label").alias("label"))
