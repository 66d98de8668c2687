"""Sequential components of a bounded graph, for baselines and for finishing small subgraphs inside a task."""

from __future__ import annotations

from array import array
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scc_engine.model import Graph
from scc_engine.plans.scratch import stage

#: Edges that one task may hold.
MAX_LOCAL_EDGES = 20_000_000
#: Rows of a result that are sent at once.
BATCH = 100_000
#: Edges and vertices of a closure that is walked in one task: some 100 bytes each there.
GATHERED = 2_000_000


def _flat(values: np.ndarray) -> array:
    """Numbers below 2^31 at four bytes each, where a list takes forty."""
    out = array("i")
    out.frombytes(memoryview(np.ascontiguousarray(values, dtype=np.int32)).cast("B"))
    return out


def _filled(value: int, n: int) -> array:
    return array("i", (value,)) * n


def _rows(src: np.ndarray, dst: np.ndarray, n: int) -> tuple[array, array]:
    starts = _flat(np.r_[0, np.cumsum(np.bincount(src, minlength=n))])
    if len(src) > 1 and (src[1:] < src[:-1]).any():
        dst = dst[np.argsort(src, kind="stable")]
    return starts, _flat(dst)


def tarjan(src: np.ndarray, dst: np.ndarray, n: int) -> np.ndarray:
    """A component number for each of 0..n-1; one depth-first pass over flat lists, its stack kept by hand."""
    starts, targets = _rows(src, dst, n)
    number, low, cursor, comp = _filled(-1, n), _filled(0, n), starts[:-1], _filled(-1, n)
    waiting = array("i")
    clock = found = 0
    for root in range(n):
        if number[root] >= 0:
            continue
        path = array("i", (root,))
        number[root] = low[root] = clock
        clock += 1
        waiting.append(root)
        while path:
            v = path[-1]
            if cursor[v] < starts[v + 1]:
                w = targets[cursor[v]]
                cursor[v] += 1
                if number[w] < 0:
                    number[w] = low[w] = clock
                    clock += 1
                    waiting.append(w)
                    path.append(w)
                elif comp[w] < 0 and number[w] < low[v]:
                    low[v] = number[w]
                continue
            path.pop()
            if path and low[v] < low[path[-1]]:
                low[path[-1]] = low[v]
            if low[v] == number[v]:
                while True:
                    w = waiting.pop()
                    comp[w] = found
                    if w == v:
                        break
                found += 1
    return np.array(comp, dtype=np.int64)


def tarjan_dict(src: np.ndarray, dst: np.ndarray, n: int) -> np.ndarray:
    """The same search over dictionaries and sets, the slower way of writing it."""
    after: dict[int, list[int]] = {}
    for a, b in zip(src.tolist(), dst.tolist(), strict=True):
        after.setdefault(a, []).append(b)
    number: dict[int, int] = {}
    low: dict[int, int] = {}
    open_, comp, stack = set(), {}, []
    for root in range(n):
        if root in number:
            continue
        calls = [(root, iter(after.get(root, ())))]
        number[root] = low[root] = len(number)
        stack.append(root)
        open_.add(root)
        while calls:
            v, rest = calls[-1]
            for w in rest:
                if w not in number:
                    number[w] = low[w] = len(number)
                    stack.append(w)
                    open_.add(w)
                    calls.append((w, iter(after.get(w, ()))))
                    break
                if w in open_:
                    low[v] = min(low[v], number[w])
            else:
                calls.pop()
                if calls:
                    low[calls[-1][0]] = min(low[calls[-1][0]], low[v])
                if low[v] == number[v]:
                    while True:
                        w = stack.pop()
                        open_.discard(w)
                        comp[w] = v
                        if w == v:
                            break
    return np.array([comp[v] for v in range(n)], dtype=np.int64)


def _finish_order(src: np.ndarray, dst: np.ndarray, n: int) -> array:
    starts, targets = _rows(src, dst, n)
    cursor, seen, out = starts[:-1], bytearray(n), array("i")
    for root in range(n):
        if seen[root]:
            continue
        seen[root] = 1
        path = array("i", (root,))
        while path:
            v = path[-1]
            if cursor[v] < starts[v + 1]:
                w = targets[cursor[v]]
                cursor[v] += 1
                if not seen[w]:
                    seen[w] = 1
                    path.append(w)
            else:
                out.append(path.pop())
    return out


def kosaraju(src: np.ndarray, dst: np.ndarray, n: int) -> np.ndarray:
    """Two passes: an order of finishing, then the graph backwards in the reverse of that order."""
    order = _finish_order(src, dst, n)
    starts, targets = _rows(dst, src, n)
    comp, found = _filled(-1, n), 0
    for root in reversed(order):
        if comp[root] >= 0:
            continue
        comp[root] = found
        todo = array("i", (root,))
        while todo:
            v = todo.pop()
            for w in targets[starts[v] : starts[v + 1]]:
                if comp[w] < 0:
                    comp[w] = found
                    todo.append(w)
        found += 1
    return np.array(comp, dtype=np.int64)


def path_based(src: np.ndarray, dst: np.ndarray, n: int) -> np.ndarray:
    """One pass with two stacks, of open vertices and of the first vertices of what may be components."""
    starts, targets = _rows(src, dst, n)
    number, comp, cursor = _filled(-1, n), _filled(-1, n), starts[:-1]
    open_, firsts = array("i"), array("i")
    clock = found = 0
    for root in range(n):
        if number[root] >= 0:
            continue
        path = array("i", (root,))
        while path:
            v = path[-1]
            if number[v] < 0:
                number[v] = clock
                clock += 1
                open_.append(v)
                firsts.append(v)
            if cursor[v] < starts[v + 1]:
                w = targets[cursor[v]]
                cursor[v] += 1
                if number[w] < 0:
                    path.append(w)
                elif comp[w] < 0:
                    while number[firsts[-1]] > number[w]:
                        firsts.pop()
                continue
            path.pop()
            if firsts and firsts[-1] == v:
                firsts.pop()
                while True:
                    w = open_.pop()
                    comp[w] = found
                    if w == v:
                        break
                found += 1
    return np.array(comp, dtype=np.int64)


METHODS = {"tarjan": tarjan, "tarjan_dict": tarjan_dict, "kosaraju": kosaraju, "path": path_based}


def canonical(ids: np.ndarray, comp: np.ndarray) -> np.ndarray:
    """The smallest id of each vertex's component."""
    least = np.full(comp.max() + 1 if len(comp) else 0, np.iinfo(np.int64).max)
    np.minimum.at(least, comp, ids)
    return least[comp]


def solve(src: np.ndarray, dst: np.ndarray, alone: np.ndarray, method: str = "tarjan") -> tuple[np.ndarray, np.ndarray]:
    """Vertices and the smallest id of their component; `alone` adds vertices that may have no edge."""
    return _solved([src, dst, alone], method)


def _solved(columns: list[np.ndarray], method: str) -> tuple[np.ndarray, np.ndarray]:
    """solve() of these columns, which it takes out of the list, so that they can go as soon as their numbers are known."""
    alone, dst, src = columns.pop(), columns.pop(), columns.pop()
    ids = np.unique(np.concatenate([np.unique(src), np.unique(dst), alone])).astype(np.int64)
    if not len(ids):
        return ids, ids
    src = np.searchsorted(ids, src).astype(np.int32)
    dst = np.searchsorted(ids, dst).astype(np.int32)
    return ids, canonical(ids, METHODS[method](src, dst, len(ids)))


def _solver(method: str):
    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        parts = [f for f in frames if len(f)]
        if not parts:
            return
        whole = pd.concat(parts)
        edge = whole["dst"].notna().to_numpy()
        del parts
        src, dst = whole["src"].to_numpy(dtype=np.int64), whole["dst"].to_numpy()
        ids, comp = solve(src[edge], dst[edge].astype(np.int64), src[~edge], method)
        yield pd.DataFrame({"v": ids, "component": comp})

    return run


def _small(ids: np.ndarray) -> np.ndarray:
    """The ids in four bytes each, if they fit."""
    return ids.astype(np.int32) if not len(ids) or (ids.max() < 2**31 and ids.min() >= -(2**31)) else ids.copy()


def _whole_solver(method: str):
    """All rows (src, dst; dst is null for a vertex alone) as one graph, of which a task keeps some 40 bytes an edge at most."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        src, dst, alone = [], [], []
        for batch in batches:
            edges = batch.filter(batch.column(1).is_valid())
            src.append(_small(edges.column(0).to_numpy()))
            dst.append(_small(edges.column(1).to_numpy()))
            if edges.num_rows < batch.num_rows:
                alone.append(_small(batch.filter(batch.column(1).is_null()).column(0).to_numpy()))
        if not src:
            return
        joined = []
        for parts in (src, dst, alone):
            joined.append(np.concatenate(parts) if parts else np.empty(0, dtype=np.int32))
            parts.clear()
        ids, comp = _solved(joined, method)
        for at in range(0, len(ids), BATCH):
            yield pa.RecordBatch.from_arrays([pa.array(ids[at : at + BATCH]), pa.array(comp[at : at + BATCH])], ["v", "component"])

    return run


def sequential_components(graph: Graph, method: str = "tarjan", max_edges: int = MAX_LOCAL_EDGES) -> DataFrame:
    """v and component by one sequential search in one task; a graph of more than max_edges edges is contracted by searches of its parts first."""
    edges, into = graph.edges, None
    many = edges.count()
    while many > max_edges:
        merged = _merged(edges, many, method, max_edges)
        a, b = merged.select(F.col("v").alias("src"), F.col("component").alias("a")), merged.select(F.col("v").alias("dst"), F.col("component").alias("b"))
        rows = edges.join(a, "src", "left").join(b, "dst", "left").select(F.coalesce("a", "src").alias("src"), F.coalesce("b", "dst").alias("dst"))
        after, into = stage(rows.where(F.col("src") != F.col("dst")).distinct(), "contracted"), merged if into is None else _then(into, merged)
        left = after.count()
        stuck, edges, many = left > 0.9 * many, after, left
        if stuck and many > max_edges:  # its components are not in parts: rounds of closures, until each subgraph is small enough
            return _named(graph, into, _by_rounds(edges, method, max_edges))
    if into is None:
        rows = edges.unionByName(graph.vertices.select(F.col("id").alias("src"), F.lit(None).cast("bigint").alias("dst")))
        return rows.select("src", "dst").coalesce(1).mapInArrow(_whole_solver(method), "v bigint, component bigint")
    return _named(graph, into, edges.select("src", "dst").coalesce(1).mapInArrow(_whole_solver(method), "v bigint, component bigint"))


def _merged(edges: DataFrame, many: int, method: str, max_edges: int) -> DataFrame:
    """v and component of what can be merged: the graph is cut into ranges of ids with about half of max_edges edges each, and components of a
    range alone are parts of components."""
    parts = -(-2 * many // max_edges)
    cuts = edges.agg(F.percentile_approx("src", [i / parts for i in range(1, parts)], 10_000)).first()[0]
    part = lambda c: F.aggregate(F.lit(sorted(set(cuts))), F.lit(0), lambda n, x: n + (F.col(c) > x).cast("int"))
    inside = edges.select(part("src").alias("label"), part("dst").alias("other"), "src", "dst").where(F.col("label") == F.col("other")).drop("other")
    found = inside.repartitionById(parts, "label").select("src", "dst").mapInArrow(_whole_solver(method), "v bigint, component bigint")  # a range a task
    return stage(found.where(F.col("v") != F.col("component")), "merged")


def _then(first: DataFrame, second: DataFrame) -> DataFrame:
    """v and component of one contraction after the other, of the vertices that either moves."""
    more = second.select(F.col("v").alias("component"), F.col("component").alias("to"))
    moved = first.join(more, "component", "left").select("v", F.coalesce("to", "component").alias("component"))
    return stage(moved.unionByName(second.join(first, "v", "left_anti").select("v", "component")), "merged")


def _named(graph: Graph, into: DataFrame, found: DataFrame) -> DataFrame:
    """The components of the graph from those of the graph that it was contracted to; either names them by the least id."""
    rows = graph.vertices.select(F.col("id").alias("v")).join(into.select("v", F.col("component").alias("at")), "v", "left").select("v", F.coalesce("at", "v").alias("at"))
    return rows.join(found.select(F.col("v").alias("at"), "component"), "at", "left").select("v", F.coalesce("component", "at").alias("component"))


def _by_rounds(edges: DataFrame, method: str, max_edges: int) -> DataFrame:
    from scc_engine.operators.decompose import Config, decompose

    return decompose(Graph.of_edges(edges).stored(), Config(finish="local", finish_below=max_edges, gather=GATHERED, method=method)).components.select("v", "component")


#: Rows of whole subgraphs that a task solves at once.
AT_ONCE = 200_000


def _group_solver(frames: Iterator[pd.DataFrame], method: str = "tarjan") -> Iterator[pd.DataFrame]:
    """Solves subgraphs as their rows come, sorted by label: some AT_ONCE rows of whole subgraphs at a time, or one larger subgraph."""
    solver, held, rows = _solver(method), [], 0

    def whole(part: pd.DataFrame) -> Iterator[pd.DataFrame]:
        yield from solver(iter([part[["src", "dst"]]]))

    for frame in frames:
        if not len(frame):
            continue
        held.append(frame)
        rows += len(frame)
        if rows >= AT_ONCE and frame["label"].iloc[0] != frame["label"].iloc[-1]:
            table = pd.concat(held)
            open_rows = table["label"] == table["label"].iloc[-1]  # it may go on
            yield from whole(table[~open_rows])
            held, rows = [table[open_rows]], int(open_rows.sum())
    if held:
        yield from whole(pd.concat(held))


def _group_solver_by(method: str):
    return lambda frames: _group_solver(frames, method)


def finish_locally(live: DataFrame, edges: DataFrame, method: str = "tarjan") -> DataFrame:
    """v and component of the live vertices (v, label), from edges within subgraphs: whole subgraphs go to a task each, which holds
    a bounded number of rows or one subgraph at a time."""
    rows = edges.join(live.select(F.col("v").alias("src"), "label"), "src").select("label", "src", "dst")
    rows = rows.unionByName(live.select("label", F.col("v").alias("src"), F.lit(None).cast("bigint").alias("dst")))
    return rows.repartition("label").sortWithinPartitions("label").mapInPandas(_group_solver_by(method), "v bigint, component bigint")


def _reach(src: np.ndarray, dst: np.ndarray, v: np.ndarray, new: np.ndarray, old: np.ndarray, ids: np.ndarray, label: np.ndarray | None, max_levels: int) -> pd.DataFrame:
    """Level by level, as in reach.close_over(): of several sources that reach a vertex at once the one with the least new_id has it."""
    every = np.unique(np.concatenate([src, dst, v, ids]))
    order = np.argsort(src, kind="stable")
    start = np.searchsorted(src[order], np.append(every, every[-1] + 1 if len(every) else 0))
    to = np.searchsorted(every, dst[order])
    known = np.full(len(every), np.iinfo(np.int64).min)
    if label is not None:
        known[np.searchsorted(every, ids)] = label
    hops, given, was = np.full(len(every), -1), np.zeros(len(every), dtype=np.int64), np.zeros(len(every), dtype=np.int64)
    at = np.searchsorted(every, v)
    hops[at], given[at], was[at] = 0, new, old
    frontier, level = np.unique(at), 0
    while len(frontier) and level < max_levels:
        level += 1
        size = start[frontier + 1] - start[frontier]
        place = np.repeat(start[frontier] - np.r_[0, np.cumsum(size)[:-1]], size) + np.arange(size.sum())
        of, b = np.repeat(frontier, size), to[place]
        fine = hops[b] < 0
        if label is not None:
            fine &= known[b] == was[of]
        of, b = of[fine], b[fine]
        order = np.lexsort((given[of], b))
        frontier, first = np.unique(b[order], return_index=True)
        of = of[order][first]
        hops[frontier], given[frontier], was[frontier] = level, given[of], was[of]
    found = hops >= 0
    return pd.DataFrame({"v": every[found], "new_id": given[found], "hops": hops[found].astype(np.int32)})


def reach_in_task(edges: DataFrame, sources: DataFrame, labels: DataFrame | None, max_levels: int = 10**6) -> DataFrame:
    """v, new_id and hops of a closure that is walked in one task, which holds the edges and labels: for graphs of a checked size."""
    checked = labels is not None
    rows = edges.select(F.lit(0).alias("kind"), F.col("src").alias("a"), F.col("dst").alias("b"), F.lit(0).cast("bigint").alias("c"))
    rows = rows.unionByName(sources.select(F.lit(1).alias("kind"), F.col("v").alias("a"), F.col("new_id").cast("bigint").alias("b"), F.col("old_id").cast("bigint").alias("c")))
    if checked:
        rows = rows.unionByName(labels.select(F.lit(2).alias("kind"), F.col("v").alias("a"), F.col("label").alias("b"), F.lit(0).cast("bigint").alias("c")))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        parts = [f for f in frames if len(f)]
        if parts:
            whole = pd.concat(parts)
            kind, a, b, c = (whole[x].to_numpy() for x in ("kind", "a", "b", "c"))
            e, s, n = kind == 0, kind == 1, kind == 2
            yield _reach(a[e], b[e], a[s], b[s], c[s], a[n], b[n] if checked else None, max_levels)

    return rows.coalesce(1).mapInPandas(run, "v bigint, new_id bigint, hops int")
