"""The decomposition: all subgraphs at once, a pivot in each, forward and backward closures, and before each round a
closure from many sources that splits subgraphs without finding components.

A vertex's label tells all: 0 or more is the live subgraph it is in, below 0 the component it belongs to."""

from __future__ import annotations

import time
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scc_engine.model import Graph
from scc_engine.operators import numbering, rng
from scc_engine.operators.local import MAX_LOCAL_EDGES, finish_locally
from scc_engine.operators.reach import TRACE_SCHEMA, Closure, Layout, Reached, Trace, close_over, commit
from scc_engine.operators.trim import trim
from scc_engine.plans.manifest import last_round, load_manifest, save_manifest
from scc_engine.plans.scratch import discard, stage


@dataclass(frozen=True)
class Config:
    """partition: whether the split from many sources comes first. k: sources of it: None for the rule by average degree, a number,
    "fraction:0.4", or "adaptive". basis: whether the rule takes the whole graph or what is left. sources: all sampled vertices or
    only the elected. labelling: fused, or split into a reached table and a relabelling pass. split: binary, or ternary with independent
    closures. numbering: one of NUMBERINGS, or, with the ternary split, "ternary": child numbers of a tree of threes, which are dealt out anew
    from 0 when they pass `overflow`. trim: none, once or full. finish: off, or local, which solves what is left inside tasks after finish_after rounds, if no
    subgraph has over finish_below edges, by one of local.METHODS. gather: a closure over no more edges and vertices is walked in one task."""

    partition: bool = True
    k: int | str | None = None
    basis: str = "initial"
    sources: str = "all"
    modulus: str = "pow2"
    pick: str = "order"
    rule: str = "hashed"
    labelling: str = "fused"
    isolation: str = "prune"
    expansion: str = "fine"
    traversal: str = "frontier"
    block: int = 1024
    split: str = "binary"
    trim: str = "none"
    numbering: str = "dense"
    overflow: int = 2**61
    finish: str = "off"
    finish_after: int = 1
    finish_below: int = MAX_LOCAL_EDGES
    method: str = "tarjan"
    gather: int = 0
    max_rounds: int = 10_000
    traced: bool = False
    seed: int = 0

    def closure(self) -> Closure:
        return Closure(self.isolation, self.expansion, self.traversal, self.block, self.labelling, self.gather)


@dataclass
class Result:
    """components: v, component (the smallest member) and size. labels: v, label as the run left them. depth: rounds with a pivot.
    counter: the next subgraph number. renumbered: how often ternary numbers were dealt out anew."""

    components: DataFrame
    labels: DataFrame
    depth: int
    counter: int
    renumbered: int = 0
    trace: Trace = field(default_factory=Trace)

    def trace_frame(self) -> DataFrame:
        return self.labels.sparkSession.createDataFrame(self.trace.rows, TRACE_SCHEMA)


def partition_size(n: int, m: int) -> int:
    """Sources of the split: the least of n/10 and n over the square of the average degree, 1 at least."""
    return max(1, int(min(n / 10, n**3 / m**2 if m else n))) if n else 0


def _wanted(config: Config, n: int, m: int, share: float) -> int:
    if config.k is None:
        return partition_size(n, m)
    if config.k == "adaptive":
        return max(1, int(share * n))
    if isinstance(config.k, str):
        return max(1, int(float(config.k.split(":")[1]) * n))
    return config.k


class _Run:
    def __init__(self, graph: Graph, config: Config):
        self.config, self.trace = config, Trace()
        self.counter, self.round, self.renumbered = 1, 0, 0
        self.labels = stage(graph.vertices.select(F.col("id").alias("v"), F.lit(0).cast("bigint").alias("label")), "labels")
        self.degrees, self.ahead, self.back = None, None, None
        self.n = self.labels.count()
        self.lay(graph.edges)
        self.m = sum(self.ahead.sizes)
        if config.rule == "degree":
            out, into = graph.edges.groupBy(F.col("src").alias("v")).agg(F.count(F.lit(1)).alias("o")), graph.edges.groupBy(F.col("dst").alias("v")).agg(F.count(F.lit(1)).alias("i"))
            self.degrees = stage(out.join(into, "v").select("v", (F.col("o") * F.col("i")).alias("product")), "degrees")

    @property
    def edges(self) -> DataFrame:
        return self.ahead.rows.select("src", "dst")

    def lay(self, edges: DataFrame) -> None:
        """Stores these edges, fewer than those before, by both ends."""
        old = (self.ahead, self.back)
        m = sum(self.ahead.sizes) if self.ahead is not None else edges.count()
        most = [x and x.most for x in old]
        if self.ahead is None:  # an upper bound from here on
            most = [edges.groupBy(end).agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0 for end in ("src", "dst")]
        self.ahead = Layout.of(edges, m, most[0])
        self.back = Layout.of(self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")), m, most[1], "edges-back")
        discard(*[x.rows for x in old if x is not None])

    def live(self) -> DataFrame:
        return self.labels.where(F.col("label") >= 0)

    def relabel(self, labels: DataFrame) -> None:
        old, self.labels = self.labels, labels
        discard(old)

    def numbered(self, winners: DataFrame) -> DataFrame:
        ids, self.counter = numbering.NUMBERINGS[self.config.numbering](stage(winners, "winners"), self.counter)
        return stage(ids, "ids")

    def reach(self, sources: DataFrame, phase: str, back: bool = False) -> Reached:
        start = time.time()
        how = self.config.closure()
        if back and self.config.split != "ternary":  # a backward closure stays within the forward one, so it needs the labels in any case
            how = replace(how, isolation="label")
        out = close_over(self.back if back else self.ahead, sources, self.labels, how, self.trace if self.config.traced else None, n=self.n, round=self.round, phase=phase)
        if self.config.traced:
            live = self.live().agg(F.count(F.lit(1)).alias("n"), F.countDistinct("label").alias("s")).first()
            self.trace.add(round=self.round, phase=phase + "-closure", level=0, live=live["n"], subgraphs=live["s"], wall_ms=int(1000 * (time.time() - start)))
        return out

    def forward(self, sources: DataFrame, ids: DataFrame, phase: str) -> None:
        """sources: v, sub. All that they reach in their subgraphs gets its subgraph's new number."""
        start = sources.join(ids.select("sub", "new_id"), "sub").select("v", "new_id", F.col("sub").alias("old_id"))
        self.relabel(self.reach(start, phase).labels)

    def split(self, states: DataFrame, k: int) -> float:
        """The closure from many sources; the share of live vertices that it reached."""
        sample = rng.draw_sources(states, k, self.config.pick)
        chosen = stage(self.live().join(sample, "v", "left_semi").select("v", F.col("label").alias("sub")), "sample")
        if chosen.isEmpty():
            return 0.0
        winners = numbering.elect_sources(chosen.withColumnRenamed("sub", "label"), "min" if self.config.rule == "degree" else self.config.rule, self.round, self.config.seed)
        ids = self.numbered(winners)
        if self.config.sources == "elected":
            chosen = ids.select(F.col("winner").alias("v"), "sub")
        before = self.counter - ids.count() if self.config.numbering == "dense" else None
        self.forward(chosen, ids, "partition")
        if self.config.k != "adaptive" or before is None:
            return 0.5
        got = self.live().agg(F.avg((F.col("label") >= before).cast("double"))).first()[0]
        return got or 0.0

    def pivots(self) -> bool:
        winners = numbering.elect_sources(self.labels, self.config.rule, self.round, self.config.seed, self.degrees)
        if self.config.numbering == "ternary":
            return self._tree(stage(winners, "winners"))
        before = self.counter
        ids = self.numbered(winners)
        if ids.isEmpty():
            return False
        if self.config.split == "ternary":
            return self._ternary(ids, self.counter - before)
        self.forward(ids.select(F.col("winner").alias("v"), "sub"), ids, "forward")
        start = ids.select(F.col("winner").alias("v"), (-F.col("new_id")).alias("new_id"), F.col("new_id").alias("old_id"))
        self.relabel(self.reach(start, "backward", back=True).labels)
        return True

    def _ternary(self, ids: DataFrame, more: int) -> bool:
        """Independent closures both ways: what both reach is done, each other part is a subgraph of its own. The ids are `more` numbers from
        those before, and the parts that only the backward closure reaches get the `more` numbers that follow, so numbers grow by the round and don't double."""
        start = ids.select(F.col("winner").alias("v"), "new_id", F.col("sub").alias("old_id"))
        ahead = self.reach(start, "forward").rows.select("v", F.col("new_id").alias("f"))
        back = self.reach(start, "backward", back=True).rows.select("v", F.col("new_id").alias("b"))
        self.counter += more
        both = ahead.join(back, "v", "full")
        label = F.when(F.col("f").isNotNull() & F.col("b").isNotNull(), -F.col("f")).when(F.col("f").isNotNull(), F.col("f")).otherwise(F.col("b") + F.lit(more))
        self.relabel(stage(commit(self.labels, both.select("v", label.alias("new_id"))), "labels"))
        return True

    def _tree(self, winners: DataFrame) -> bool:
        """The same by child numbers: 1, 2 and 3 are what only the forward closure reaches, only the backward one, and the rest. What both
        reach is named after its pivot, as numbers that are dealt out anew can't name it."""
        if winners.isEmpty():
            return False
        start = winners.select(F.col("winner").alias("v"), F.col("winner").alias("new_id"), F.col("sub").alias("old_id"))
        ahead = self.reach(start, "forward").rows.select("v", F.col("new_id").alias("f"))
        back = self.reach(start, "backward", back=True).rows.select("v", F.col("new_id").alias("b"))
        rows = self.labels.join(ahead, "v", "left").join(back, "v", "left")
        branch = F.when(F.col("f").isNotNull(), 1).when(F.col("b").isNotNull(), 2).otherwise(3)
        label = F.when(F.col("label") < 0, F.col("label")).when(F.col("f").isNotNull() & F.col("b").isNotNull(), -F.col("f") - 1).otherwise(F.col("label") * 3 + branch)
        self.relabel(stage(rows.select("v", label.alias("label")), "labels"))
        highest = self.labels.agg(F.max("label")).first()[0]
        if highest > self.config.overflow // 4:  # the next children's numbers might pass it
            self.renumbered += 1
            self.relabel(stage(numbering.compact_ids(self.labels), "labels"))
        return True

    def prune(self) -> None:
        """Drops edges between subgraphs, and those of finished components."""
        live = self.live()
        ends = self.edges.join(live.select(F.col("v").alias("src"), F.col("label").alias("ls")), "src").join(live.select(F.col("v").alias("dst"), F.col("label").alias("ld")), "dst")
        self.lay(ends.where(F.col("ls") == F.col("ld")).select("src", "dst"))

    def save(self, path: str, share: float) -> None:
        """The manifest comes last: without it the round counts as not done."""
        self.labels.write.mode("overwrite").parquet(f"{path}/labels")
        save_manifest(self.labels.sparkSession, f"{path}/manifest", round=self.round, counter=self.counter, renumbered=self.renumbered, share=share)

    def restore(self, path: str) -> float:
        spark = self.labels.sparkSession
        state = load_manifest(spark, f"{path}/manifest")
        self.relabel(stage(spark.read.schema(self.labels.schema).parquet(f"{path}/labels"), "labels"))
        self.round, self.counter, self.renumbered = state["round"], state["counter"], state["renumbered"]
        if self.config.isolation == "prune":
            self.prune()
        return state["share"]

    def local(self) -> DataFrame | None:
        """The live rest solved inside tasks, or None where a subgraph is too large for one."""
        if self.config.isolation != "prune" and self.round:
            self.prune()
        sized = self.edges.join(self.live().withColumnRenamed("v", "src"), "src").groupBy("label").agg(F.count(F.lit(1)).alias("n"))
        most = sized.agg(F.max("n")).first()[0] or 0
        return finish_locally(self.live(), self.edges, self.config.method) if most <= self.config.finish_below else None


def partition_once(graph: Graph, config: Config = Config()) -> tuple[DataFrame, DataFrame]:
    """labels (v, label) before and after one split from many sources."""
    run = _Run(graph, config)
    modulus = rng.modulus_for(run.n, config.modulus)
    states = stage(rng.seed_states(graph.vertices, run.n, config.seed), "states")
    run.split(rng.lcg_step(states, modulus), _wanted(config, run.n, run.m, 0.1))
    return graph.vertices.select(F.col("id").alias("v"), F.lit(0).cast("bigint").alias("label")), run.labels


def decompose(graph: Graph, config: Config = Config(), save_to: str | None = None) -> Result:
    """The strongly connected components of the graph. Raises RuntimeError if vertices are left after max_rounds.

    save_to: a folder in which each round's labels are kept; a run of the same graph and configuration goes on from the last round there."""
    if config.numbering == "ternary" and (config.partition or config.split != "ternary"):
        raise ValueError("ternary numbers go with the ternary split, without the split from many sources")
    spark = graph.edges.sparkSession
    trimmed = None
    if config.trim != "none":
        core, _ = trim(graph, 1 if config.trim == "once" else None)
        trimmed = graph.vertices.join(core.vertices, "id", "left_anti").select(F.col("id").alias("v"), F.col("id").alias("component"))
        graph = core
    run = _Run(graph, config)
    modulus, states, share, rest = rng.modulus_for(run.n, config.modulus), None, 0.1, None
    if config.partition and run.n:
        states = stage(rng.seed_states(graph.vertices, run.n, config.seed).withColumn("x", F.col("x") % F.lit(modulus)), "states")
    if save_to is not None and (at := last_round(spark, save_to)) is not None:
        share = run.restore(f"{save_to}/round-{at}")
        if states is not None:
            for _ in range(at):
                states = rng.lcg_step(states, modulus)
            states = stage(states, "states")
    while not run.live().isEmpty():
        if config.finish == "local" and run.round >= config.finish_after and (rest := run.local()) is not None:
            break
        if run.round == config.max_rounds:
            raise RuntimeError(f"{run.live().count()} vertices are without a component after {run.round} rounds")
        run.round += 1
        if config.partition:
            n, m = (run.n, run.m) if config.basis == "initial" else (run.live().count(), sum(run.ahead.sizes))
            reached = run.split(states, _wanted(config, n, m, share))
            share = min(0.8, max(0.01, share * (1.5 if reached < 0.5 else 0.67)))
            states = stage(rng.lcg_step(states, modulus), "states")
            if config.isolation == "prune":
                run.prune()
        if not run.pivots():
            run.round -= 1
            break
        if config.isolation == "prune":
            run.prune()
        if save_to is not None:
            run.save(f"{save_to}/round-{run.round}", share)
    done = run.labels.where(F.col("label") < 0)
    found = done.join(done.groupBy("label").agg(F.min("v").alias("component")), "label").select("v", "component")
    for more in (rest, trimmed):
        if more is not None:
            found = found.unionByName(more)
    found = stage(found, "components")
    sizes = found.groupBy("component").agg(F.count(F.lit(1)).alias("size"))
    return Result(found.join(sizes, "component").select("v", "component", "size"), run.labels, run.round, run.counter, run.renumbered, run.trace)


