"""What larger inputs bring: graphs that come out empty, and graphs past what one task holds."""

import numpy as np
import pytest

from scc_engine import catalogue, graphs
from scc_engine.model import Graph
from scc_engine.operators import local, replay
from scc_engine.operators.decompose import Config, decompose


@pytest.fixture
def edgeless(spark, monkeypatch):
    graph = Graph.of_edges(spark.createDataFrame([], "src bigint, dst bigint")).stored()
    monkeypatch.setattr(catalogue, "_graph", lambda *a: graph)
    return lambda name: sorted(map(tuple, catalogue.queries()[name](spark, "").collect()))


def test_the_split_of_an_edgeless_graph_has_one_source(edgeless):
    assert [(n, m, k) for _, n, m, k in edgeless("partition_size_all")] == [(0, 0, 1)] * 5


def test_a_graph_without_closures_is_within_the_bound(edgeless):
    assert edgeless("work_bound") == [(0, 1)]


def test_a_graph_without_closures_has_no_label_traffic(edgeless):
    assert edgeless("label_traffic_saved") == [(0, 0, 1)]
    assert edgeless("label_traffic") == [("fused", 0, 0, 0, 0), ("split", 0, 0, 0, 0)]


def test_nearest_vectors_are_exact_whatever_the_groups(spark, monkeypatch):
    from scc_engine.operators import nearest

    draw = np.random.default_rng(3)
    plain = draw.normal(size=(90, 5)).astype(np.float32)
    vectors = [*plain.tolist(), *plain[:20].tolist(), *plain[:20].tolist(), *(2 * plain[:9]).tolist(), [0.0] * 5, [-0.0] * 5, *[None] * 5]
    ids = draw.permutation(3 * len(vectors))[: len(vectors)].tolist()

    def cosine(a, b):
        if a is None or b is None:
            return -2.0
        x, y = np.array(a, dtype=float), np.array(b, dtype=float)
        return float(x @ y / np.sqrt((x @ x) * (y @ y))) if x.any() and y.any() else 2.0

    want = set()
    for i, a in zip(ids, vectors, strict=True):
        near = sorted((-round(cosine(a, b), 12), j) for j, b in zip(ids, vectors, strict=True) if j != i)
        want |= {(i, j) for _, j in near[:3]}
    monkeypatch.setattr(nearest, "GROUP", 20)  # several groups, each in pieces
    rows = spark.createDataFrame(list(zip(ids, vectors, strict=True)), "vec_id bigint, embedding array<float>").repartition(3)
    monkeypatch.setattr(graphs, "_table", lambda *a: rows)
    assert {tuple(r) for r in graphs.nearest(spark, "").collect()} == want


def test_a_replay_takes_graphs_of_any_number_of_edges(spark, monkeypatch):
    monkeypatch.setattr(replay, "MAX_SENT_EDGES", 5, raising=False)
    monkeypatch.setattr(replay, "PACK", 3, raising=False)
    edges = [(7 * i, 7 * ((i + 1) % 20)) for i in range(20)] + [(140, 0), (0, 147), (147, 154)]
    ring = Graph.of_edges(spark.createDataFrame(edges, "src bigint, dst bigint")).stored()
    apart = Graph.of_edges(spark.createDataFrame([(1, 2), (2, 1)], "src bigint, dst bigint"), spark.range(6)).stored()
    runs = [("ring", 0, 0), ("apart", 0, 0), ("ring", 4, 1), ("apart", 6, 1)]
    found = {(r.graph, r.k): (r.n, r.m, r.components) for r in replay.sweep({"ring": ring, "apart": apart}, runs).collect()}
    assert found == {("ring", 0): (23, 23, 4), ("ring", 4): (23, 23, 4), ("apart", 0): (6, 2, 5), ("apart", 6): (6, 2, 5)}


def test_a_replay_goes_on_for_as_many_rounds_as_it_takes():
    none, n = np.empty(0, dtype=np.int64), 100_050
    alone, all_ = replay.replay(none, none, n), replay.replay(none, none, n, k=n)
    assert alone["depth"] == all_["depth"] == alone["components"] == n and all_["ids"] == 1 + 2 * n


def test_smallest_states_are_those_of_a_sort():
    for n, q in ((1, 1), (5, 8), (700, 1024)):
        states = replay._States(n, q, np.random.default_rng(2))
        x = states.x.copy()
        for _ in range(4):
            assert all(states.first(k).tolist() == np.argsort(x)[:k].tolist() for k in (1, n // 3 + 1, n))
            states.step()
            x = (x * replay.MULTIPLIER + replay.INCREMENT) % q


@pytest.mark.parametrize("kind", ["near", "crossed"])
def test_a_graph_past_what_a_task_holds_is_searched_by_parts(spark, kind):
    draw = np.random.default_rng(4)
    if kind == "near":
        edges = [(i, i + int(j)) for i in range(60) for j in draw.integers(-3, 4, 2) if 0 <= i + j < 60] + [(int(a), int(b)) for a, b in draw.integers(0, 90, (30, 2))]
    else:  # no range of ids holds a cycle of it
        edges = [(i, 90 - i) for i in range(15)] + [(90 - i, i + 1) for i in range(15)] + [(15, 0)]
    graph = Graph.of_edges(spark.createDataFrame(edges, "src bigint, dst bigint"), spark.range(100)).stored()
    src, dst = np.array(edges).T
    want = dict(zip(*(x.tolist() for x in local.solve(src, dst, np.arange(100))), strict=True))
    rows = local.sequential_components(graph, "kosaraju", 60 if kind == "near" else 25).collect()
    assert len(rows) == 100 and {r.v: r.component for r in rows} == want


def test_scc_path_words_takes_more_edges_than_a_task(spark):
    graph = Graph.of_edges(spark.createDataFrame([(i, (i + 1) % 12) for i in range(12)] + [(3, 20), (20, 21), (21, 20)], "src bigint, dst bigint")).stored()
    assert {r.v: r.component for r in local.sequential_components(graph, "path", 9).collect()} == dict.fromkeys(range(12), 0) | {20: 20, 21: 20}


def test_scc_tarjan_words_takes_more_edges_than_a_task(spark):
    graph = Graph.of_edges(spark.createDataFrame([(i, (i + 1) % 12) for i in range(12)] + [(3, 20), (20, 21), (21, 20)], "src bigint, dst bigint")).stored()
    assert {r.v: r.component for r in local.sequential_components(graph, "tarjan", 9).collect()} == dict.fromkeys(range(12), 0) | {20: 20, 21: 20}


def test_scc_kosaraju_words_takes_more_edges_than_a_task(spark):
    graph = Graph.of_edges(spark.createDataFrame([(i, (i + 1) % 12) for i in range(12)] + [(3, 20), (20, 21), (21, 20)], "src bigint, dst bigint")).stored()
    assert {r.v: r.component for r in local.sequential_components(graph, "kosaraju", 9).collect()} == dict.fromkeys(range(12), 0) | {20: 20, 21: 20}


def _bytes_an_edge(method: str) -> float:
    """What a search holds at most beside its input, on a random graph with a large component."""
    import tracemalloc

    draw, n, m = np.random.default_rng(5), 10_000, 50_000
    src, dst = (draw.integers(0, n, m).astype(np.int64) for _ in range(2))
    tracemalloc.start()
    try:
        ids, comp = local.solve(src, dst, np.arange(n), method)
        most = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert len(ids) == n and len(np.unique(comp)) < n // 5
    return most / m


def test_scc_tarjan_words_holds_few_bytes_an_edge():
    assert _bytes_an_edge("tarjan") < 45


def test_scc_path_words_holds_few_bytes_an_edge():
    assert _bytes_an_edge("path") < 45


def test_scc_kosaraju_words_holds_few_bytes_an_edge():
    assert _bytes_an_edge("kosaraju") < 45


def test_graph_stats_nearest_looks_through_no_product_without_a_find(monkeypatch):
    from scc_engine.operators import nearest

    def vectors(first: int, plain: np.ndarray):
        return nearest._Vectors([np.arange(first, first + len(plain)).tobytes()], [plain.astype(np.float32).tobytes()], 4, np.dtype(np.float32))

    near, far = np.tile([1.0, 0, 0, 0], (20, 1)), np.tile([0, 1.0, 0, 0], (50, 1))
    found = nearest._Nearest(vectors(0, near[:8]), 3)
    found.meet(vectors(8, near[8:]))
    looked, plain = [], np.flatnonzero
    monkeypatch.setattr(np, "flatnonzero", lambda x: looked.append(np.size(x)) or plain(x))
    found.meet(vectors(100, far))
    assert sum(looked) <= 8 and (found.id == [8, 9, 10]).all()


def test_table_two_numbers_do_not_double_each_round(spark):
    """They passed 2^63 after 62 rounds, and a graph of many equal parts takes a round for each."""
    edges = [(10 * i + a, 10 * i + b) for i in range(5) for a, b in ((0, 1), (1, 0), (1, 2), (3, 0))]
    graph = Graph.of_edges(spark.createDataFrame(edges, "src bigint, dst bigint")).stored()
    found = decompose(graph, Config(partition=False, split="ternary", gather=local.GATHERED))
    assert {r.v: r.component for r in found.components.collect()} == {10 * i + v: 10 * i + (v if v > 1 else 0) for i in range(5) for v in range(4)}
    assert found.depth >= 5 and found.counter <= 1 + 2 * 20


@pytest.mark.parametrize("method", ["path", "kosaraju", "tarjan"])
def test_parts_of_words_and_of_table_two_are_held_as_whole_graphs_are(spark, monkeypatch, method):
    monkeypatch.setattr(local, "_group_solver_by", None)  # rows by pandas, sorted, took three times the memory
    graph = Graph.of_edges(spark.createDataFrame([(i, (i + 1) % 12) for i in range(12)] + [(i, i - 1) for i in range(1, 12)] + [(3, 20), (20, 21), (21, 20)], "src bigint, dst bigint")).stored()
    assert {r.v: r.component for r in local.sequential_components(graph, method, 16).collect()} == dict.fromkeys(range(12), 0) | {20: 20, 21: 20}
