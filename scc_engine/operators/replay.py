"""The main loop replayed in numpy, one run a task, which holds the run's graph: for sweeps of many runs over degree, k and seed, whose
result is how deep the loop goes."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from scc_engine.model import Graph
from scc_engine.operators.decompose import partition_size
from scc_engine.operators.rng import INCREMENT, MULTIPLIER, modulus_for

#: Edges that are sent as one row.
PACK = 256


class _Csr:
    def __init__(self, src: np.ndarray, dst: np.ndarray, n: int):
        order = np.argsort(src, kind="stable")
        self.start, self.to = np.r_[0, np.cumsum(np.bincount(src, minlength=n))], dst[order]

    def after(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        size = self.start[rows + 1] - self.start[rows]
        at = np.repeat(self.start[rows] - np.r_[0, np.cumsum(size)[:-1]], size) + np.arange(size.sum())
        return np.repeat(rows, size), self.to[at]


def _spread(csr: _Csr, label: np.ndarray, old: np.ndarray, sources: np.ndarray, was: np.ndarray, becomes: np.ndarray) -> tuple[int, np.ndarray]:
    """Relabels what sources reach within their own subgraph; edges scanned, and what was reached. old: room for a label a vertex."""
    frontier, scanned, reached = sources, 0, [sources]
    old[sources] = was
    label[sources] = becomes
    while len(frontier):
        a, b = csr.after(frontier)
        scanned += len(b)
        fine = label[b] == old[a]
        a, b = a[fine], b[fine]
        b, first = np.unique(b, return_index=True)
        label[b], old[b] = label[a[first]], old[a[first]]
        frontier = b
        reached.append(b)
    return scanned, np.concatenate(reached)


class _Live:
    """The live subgraphs and the members of each in random order. Members that have left are passed over when they come first, so a round
    costs as much as it relabels, not as many vertices as are live."""

    def __init__(self, label: np.ndarray, rng: np.random.Generator):
        self.label, self.rng = label, rng
        self.pool, self.used = np.empty(4 * len(label) + 1, dtype=np.int64), 0
        self.subs, self.at, self.end = (np.empty(0, dtype=np.int64) for _ in range(3))
        self.add(np.arange(len(label)))

    def add(self, vertices: np.ndarray) -> None:
        """Subgraphs that have got a number, by their members; finished ones are left out."""
        vertices = vertices[self.label[vertices] >= 0]
        if self.used + len(vertices) > len(self.pool):  # the room is used up: all lists anew
            vertices, self.used = np.flatnonzero(self.label >= 0), 0
            self.subs, self.at, self.end = self.subs[:0], self.at[:0], self.end[:0]
        if not len(vertices):
            return
        vertices = vertices[self.rng.permutation(len(vertices))]
        vertices = vertices[np.argsort(self.label[vertices], kind="stable")]
        of = self.label[vertices]
        starts = np.flatnonzero(np.r_[True, of[1:] != of[:-1]])
        self.pool[self.used : self.used + len(vertices)] = vertices
        self.subs, self.at = np.r_[self.subs, of[starts]], np.r_[self.at, self.used + starts]
        self.end = np.r_[self.end, self.used + np.r_[starts[1:], len(vertices)]]
        self.used += len(vertices)

    def heads(self) -> tuple[np.ndarray, np.ndarray]:
        """The live subgraphs, and a random member of each."""
        left = np.arange(len(self.subs))
        while len(left):
            left = left[self.at[left] < self.end[left]]
            left = left[self.label[self.pool[self.at[left]]] != self.subs[left]]
            self.at[left] += 1
        some = self.at < self.end
        self.subs, self.at, self.end = self.subs[some], self.at[some], self.end[some]
        return self.subs, self.pool[self.at]


class _States:
    """The vertices of the k smallest states. Of a power of two, a step goes through all states, so the smallest are followed back to
    where they began."""

    def __init__(self, n: int, q: int, rng: np.random.Generator):
        self.n, self.q, self.x = n, q, rng.permutation(q)[:n].astype(np.int64)
        self.factor, self.shift, self.whole = 1, 0, q & (q - 1) == 0
        if self.whole:
            self.began = np.full(q, -1, dtype=np.int64)
            self.began[self.x] = np.arange(n)

    def step(self) -> None:
        if self.whole:
            self.factor, self.shift = self.factor * MULTIPLIER % self.q, (self.shift * MULTIPLIER + INCREMENT) % self.q
        else:
            self.x = (self.x * MULTIPLIER + INCREMENT) % self.q

    def first(self, k: int) -> np.ndarray:
        if not self.whole:
            return np.lexsort((np.arange(self.n), self.x))[:k]
        back, most = pow(self.factor, -1, self.q) if self.q > 1 else 0, min(self.q, k * self.q // self.n + 64)
        while True:
            found = self.began[(np.arange(most) - self.shift) % self.q * back % self.q]
            found = found[found >= 0]
            if len(found) >= k or most == self.q:
                return found[:k]
            most = min(self.q, 2 * most)


def replay(src: np.ndarray, dst: np.ndarray, n: int, k: int = 0, seed: int = 0, modulus: str = "pow2") -> dict:
    """depth, components, numbers handed out, edges scanned; k = 0 is one source a subgraph alone."""
    forward, backward = _Csr(src, dst, n), _Csr(dst, src, n)
    rng, label, old, counter, depth, scanned = np.random.default_rng(seed), np.zeros(n, dtype=np.int64), np.zeros(n, dtype=np.int64), 1, 0, 0
    states, live = _States(n, modulus_for(n, modulus), rng), _Live(label, rng)
    ahead = len(src)  # edges from live vertices
    while len(live.heads()[0]):
        if k >= n:  # all are sources: every subgraph gets another number and keeps its members
            scanned, counter = scanned + ahead, counter + len(live.subs)
        elif k:
            first = states.first(k)
            sample = first[label[first] >= 0]
            if len(sample):
                subs, rank = np.unique(label[sample], return_inverse=True)
                seen, reached = _spread(forward, label, old, sample, label[sample], counter + rank)
                scanned, counter = scanned + seen, counter + len(subs)
                live.add(reached)
            states.step()
        subs, pivots = live.heads()
        new = counter + np.arange(len(subs))
        seen, reached = _spread(forward, label, old, pivots, subs, new)
        back, done = _spread(backward, label, old, pivots, new, -new)
        scanned += seen + back
        ahead -= int((forward.start[done + 1] - forward.start[done]).sum())
        counter, depth = counter + len(subs), depth + 1
        live.add(reached)
    return {"depth": depth, "components": len(np.unique(label)), "ids": counter, "scanned": scanned}


def _packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        columns = [c.to_numpy(zero_copy_only=False) for c in batch.columns]
        cut = range(0, batch.num_rows, PACK)
        yield pa.RecordBatch.from_arrays([pa.array([c[i : i + PACK].tobytes() for i in cut], pa.binary()) for c in columns], ["a", "b"])


def _graph_rows(name: str, graph: Graph) -> DataFrame:
    """graph, kind, a and b: packs of its vertices (kind 0) and of its edges (kind 1)."""
    of = lambda rows, kind: rows.mapInArrow(_packed, "a binary, b binary").select(F.lit(name).alias("graph"), F.lit(kind).alias("kind"), "a", "b")
    return of(graph.vertices.select(F.col("id").alias("a"), F.col("id").alias("b")), 0).unionByName(of(graph.edges.select("src", "dst"), 1))


RUNS = "graph string, n bigint, m bigint, k bigint, seed bigint, depth bigint, components bigint, ids bigint, scanned bigint"


def _replayed(runs: list[tuple[str, int, int]]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows come by run, vertices first; a task holds one run's graph."""
        at, ids, held, src, dst = None, None, [], [], []

        def done() -> pa.RecordBatch:
            name, k, seed = runs[at]
            ends = [np.concatenate(x) if x else np.empty(0, dtype=np.int32) for x in (src, dst)]
            every = ids if ids is not None else np.sort(np.concatenate(held))
            row = {"graph": name, "n": len(every), "m": len(ends[0]), "k": k, "seed": seed} | replay(*ends, len(every), k, seed)
            return pa.RecordBatch.from_pylist([row], pa.schema([(c.split()[0], pa.string() if c.endswith("string") else pa.int64()) for c in RUNS.split(", ")]))

        for batch in batches:
            if not batch.num_rows:
                continue
            of, kind = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            edges = np.flatnonzero((np.diff(of) != 0) | (np.diff(kind) != 0)) + 1
            for i, j in zip([0, *edges.tolist()], [*edges.tolist(), len(of)], strict=True):
                if at is not None and of[i] != at:
                    yield done()
                    ids, held, src, dst = None, [], [], []
                at = int(of[i])
                a, b = (np.frombuffer(b"".join(batch.column(c).slice(i, j - i).to_pylist()), dtype=np.int64) for c in (2, 3))
                if kind[i] == 0:
                    held.append(a)
                    continue
                if ids is None:
                    ids = np.sort(np.concatenate(held))
                src.append(np.searchsorted(ids, a).astype(np.int32))
                dst.append(np.searchsorted(ids, b).astype(np.int32))
        if at is not None:
            yield done()

    return run


def sweep(graphs: dict[str, Graph], runs: list[tuple[str, int, int]]) -> DataFrame:
    """graph, n, m, k, seed, depth, components, ids and scanned of each run (graph, k, seed), runs in parallel, each in a task."""
    spark: SparkSession = next(iter(graphs.values())).edges.sparkSession
    rows = None
    for name, graph in graphs.items():
        more = _graph_rows(name, graph)
        rows = more if rows is None else rows.unionByName(more)
    todo = spark.createDataFrame([(i, name) for i, (name, _, _) in enumerate(runs)], "run int, graph string")
    sent = rows.join(F.broadcast(todo), "graph").select("run", "kind", "a", "b")  # a row a run
    return sent.repartitionById(len(runs), "run").sortWithinPartitions("run", "kind").mapInArrow(_replayed(runs), RUNS)


def sweep_degree(graphs: dict[str, Graph], seeds: int = 2) -> DataFrame:
    """The depth with one source a subgraph (k = 0) and with the rule's k, over graphs of rising degree."""
    sizes = {name: g.size() for name, g in graphs.items()}
    return sweep(graphs, [(name, k, s) for name, (n, m) in sizes.items() for k in (0, partition_size(n, m)) for s in range(seeds)])


def sweep_k(name: str, graph: Graph, shares: tuple[float, ...] = (0.001, 0.01, 0.05, 0.1, 0.2, 0.4, 0.6, 0.8, 1.0), seeds: int = 2) -> DataFrame:
    """The depth by k as a share of the vertices."""
    n = graph.vertices.count()
    return sweep({name: graph}, [(name, max(1, int(x * n)), s) for x in shares for s in range(seeds)])
