"""The graph engine on literal graphs, against sequential answers and by its invariants."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from scc_engine.model import Graph
from scc_engine.operators import baselines, condense, csr, local, metrics, numbering, reach, replay, rng, trim
from scc_engine.operators.decompose import Config, decompose, partition_size
from scc_engine.operators.prefix import compact, prefix_sum
from scc_engine.sources import files, synthetic

EXAMPLE = [(0, 1), (1, 2), (2, 0), (2, 3), (3, 4), (4, 3), (4, 6), (5, 0)]


@pytest.fixture
def make(spark):
    def build(edges, n=None):
        frame = spark.createDataFrame(edges, "src bigint, dst bigint")
        return Graph.of_edges(frame, spark.range(n) if n is not None else None)

    return build


def answer(rows):
    return {r.v: r.component for r in rows.collect()}


def test_worked_example_without_the_split(make):
    result = decompose(make(EXAMPLE, 8), Config(partition=False, rule="min"))
    assert answer(result.components) == {0: 0, 1: 0, 2: 0, 3: 3, 4: 3, 5: 5, 6: 6, 7: 7}
    assert {r.v: r.label for r in result.labels.collect()} == {0: -1, 1: -1, 2: -1, 5: -2, 3: -3, 4: -3, 7: -4, 6: -5}
    assert (result.depth, result.counter) == (3, 6)


VARIANTS = {
    "default": {},
    "label": {"isolation": "label"},
    "split_labels": {"labelling": "split"},
    "coarse": {"expansion": "coarse"},
    "scan": {"traversal": "scan", "isolation": "label"},
    "ternary": {"partition": False, "split": "ternary"},
    "slot": {"numbering": "slot"},
    "trim": {"trim": "full"},
    "finish": {"finish": "local", "finish_after": 0},
    "degree": {"rule": "degree"},
    "elected": {"sources": "elected", "k": 4},
    "value": {"pick": "value", "modulus": "n"},
    "adaptive": {"k": "adaptive", "basis": "remaining"},
}


@pytest.mark.parametrize("how", VARIANTS.values(), ids=VARIANTS.keys())
def test_variants_agree(make, how):
    assert answer(decompose(make(EXAMPLE, 8), Config(**how)).components) == {0: 0, 1: 0, 2: 0, 3: 3, 4: 3, 5: 5, 6: 6, 7: 7}


@pytest.mark.parametrize(
    ("edges", "n", "want"),
    [
        ([], 0, {}),
        ([], 3, {0: 0, 1: 1, 2: 2}),
        ([(0, 0)], 1, {0: 0}),
        ([(i, (i + 1) % 6) for i in range(6)], 6, dict.fromkeys(range(6), 0)),
        ([(0, 1), (1, 0), (1, 2), (2, 3), (3, 2)], 4, {0: 0, 1: 0, 2: 2, 3: 2}),
        ([(2**62, 2**62 + 1), (2**62 + 1, 2**62)], None, {2**62: 2**62, 2**62 + 1: 2**62}),
    ],
)
def test_edge_cases(make, edges, n, want):
    assert answer(decompose(make(edges, n)).components) == want


@settings(max_examples=60, deadline=None)
@given(st.integers(1, 30).flatmap(lambda n: st.tuples(st.just(n), st.lists(st.tuples(st.integers(0, n - 1), st.integers(0, n - 1)), max_size=90))))
def test_sequential_methods_agree(case):
    n, edges = case
    src, dst = np.array([e[0] for e in edges], dtype=np.int64), np.array([e[1] for e in edges], dtype=np.int64)
    reach_ = np.eye(n, dtype=bool)
    reach_[src, dst] = True
    for k in range(n):
        reach_ |= reach_[:, k : k + 1] & reach_[k : k + 1, :]
    want = np.array([np.flatnonzero(reach_[v] & reach_[:, v])[0] for v in range(n)])
    for name in local.METHODS:
        assert (local.solve(src, dst, np.arange(n), name)[1] == want).all(), name
    parts = len(set(want.tolist()))
    one, many = replay.replay(src, dst, n), replay.replay(src, dst, n, k=max(1, n // 3), seed=1)
    assert one["components"] == many["components"] == parts
    assert one["ids"] == 1 + parts and one["depth"] >= 1


def test_long_path_needs_no_recursion():
    n = 50_000
    src = np.arange(n - 1)
    for name in local.METHODS:
        assert len(np.unique(local.solve(src, src + 1, np.arange(n), name)[1])) == n


@pytest.mark.parametrize("method", ["coloring", "sliced_elimination", "closure_components"])
def test_baselines(make, method):
    assert answer(getattr(baselines, method)(make(EXAMPLE, 8))) == {0: 0, 1: 0, 2: 0, 3: 3, 4: 3, 5: 5, 6: 6, 7: 7}


def test_trim_takes_trivial_components_only(make):
    core, rounds = trim.trim(make([*EXAMPLE, (6, 8), (8, 9)], 10))
    assert {r.id for r in core.vertices.collect()} == {0, 1, 2, 3, 4} and rounds == 3


def test_partition_size():
    assert partition_size(1685, 2797) == 168 and partition_size(500, 81251) == 1 and partition_size(5, 0) == 1 and partition_size(0, 0) == 0


def test_csr_of_the_example(make):
    built = csr.build_csr(make(EXAMPLE, 8))
    assert [r.row_start for r in built.rows.orderBy("v").collect()] == [0, 1, 2, 4, 5, 7, 8, 8]
    assert [r.dst for r in built.columns.orderBy("pos").collect()] == [1, 2, 0, 3, 4, 3, 6, 0]


def test_prefix_sums(spark):
    rows = spark.range(1000).select("id", (F.col("id") % 7).alias("value"))
    both = prefix_sum(prefix_sum(rows, "id", "value", True, "a"), "id", "value", False, "b").collect()
    assert all(r.a == r.b + r.value for r in both) and max(r.a for r in both) == sum(i % 7 for i in range(1000))
    slots = compact(rows.withColumn("flag", F.col("value") == 3), "id", "flag").orderBy("id").collect()
    assert [r.slot for r in slots] == list(range(len(slots)))


def test_generator_period():
    assert [rng.modulus_for(n) for n in (1, 8, 9)] == [1, 8, 16]
    x, seen = 0, []
    for _ in range(8):
        x = (x * rng.MULTIPLIER + rng.INCREMENT) % 8
        seen.append(x)
    assert seen == [7, 2, 1, 4, 3, 6, 5, 0]


def test_election_never_picks_the_finished(spark):
    labels = spark.createDataFrame([(1, 0), (2, 0), (3, -1), (4, 2)], "v bigint, label bigint")
    for rule in ("hashed", "min", "max"):
        got = {r["sub"]: r.winner for r in numbering.elect_sources(labels, rule).collect()}
        assert set(got) == {0, 2} and got[0] in (1, 2) and got[2] == 4


def test_no_closure_scans_an_edge_twice_and_no_split_cuts(make):
    edges = [(i, (i * 7 + j) % 40) for i in range(40) for j in (1, 3)]
    graph = make(edges, 40)
    result = decompose(graph, Config(traced=True, k=5))
    assert all(r.within for r in metrics.work_bound(result, graph.edges.count()).collect())
    truth = local.sequential_components(graph)
    row = condense.same_partition(result.components, truth).first()
    assert row.pairs == row.a == row.b and row.mismatches == 0
    assert all(r.label < 0 for r in result.labels.collect())
    assert answer(decompose(graph.transpose()).components) == answer(truth)


def test_frontier_join_is_broadcast_and_scans_are_pruned(spark):
    edges = spark.read.parquet("/root/testdata/sf0.001/lineitem.parquet").where("l_quantity > 40").select(F.col("l_partkey").alias("src"), F.col("l_suppkey").alias("dst"))
    plan = files.plan_of(reach._expanded(spark.range(5).select(F.col("id").alias("v"), F.lit(0).alias("new_id"), F.lit(0).alias("old_id")), 5, edges, reach.Closure()))
    assert "BroadcastHashJoin" in plan and "PushedFilters: [IsNotNull(l_quantity), GreaterThan(l_quantity,40.0)" in plan and "l_comment" not in plan and "CartesianProduct" not in plan


def test_condensation_and_insertion(spark, make):
    graph = make(EXAMPLE, 8)
    comp = local.sequential_components(graph)
    dag = condense.condensation(graph, comp)
    assert {(r.src, r.dst, r.n_edges) for r in dag.collect()} == {(0, 3, 1), (3, 6, 1), (5, 0, 1)}
    merged, after = condense.insert_edges(comp, dag, spark.createDataFrame([(6, 1), (7, 9)], "src bigint, dst bigint"))
    assert answer(merged) == {0: 0, 1: 0, 2: 0, 3: 0, 4: 0, 6: 0, 5: 5, 7: 7, 9: 9}
    assert {(r.src, r.dst) for r in after.collect()} == {(5, 0), (7, 9)}
    with pytest.raises(ValueError, match="cycle"):
        condense.dag_levels(graph.edges, graph.vertices.withColumnRenamed("id", "v"))


def test_validation(spark, make):
    make(EXAMPLE, 8).validate()
    with pytest.raises(ValueError, match="no vertex"):
        Graph(spark.range(2), spark.createDataFrame([(0, 5)], "src bigint, dst bigint")).validate()


def test_files(spark, make, tmp_path):
    (tmp_path / "m.mtx").write_text("%%comment\n% more\n3 3 3\n1 2\n2 1\n3 3\n")
    graph = files.read_coordinate(spark, str(tmp_path / "m.mtx"))
    assert sorted(map(tuple, graph.edges.collect())) == [(0, 1), (1, 0)] and graph.vertices.count() == 3
    (tmp_path / "e.txt").write_text("# comment\n1 2\n3\t4\n")
    assert sorted(map(tuple, files.read_edges(spark, str(tmp_path / "e.txt"), "text").collect())) == [(1, 2), (3, 4)]
    files.save_graph(make(EXAMPLE, 8), "example_graph", 4)
    assert files.load_graph(spark, "example_graph").size() == (8, 8)
    files.write_result(decompose(make(EXAMPLE, 8), Config(traced=True)), str(tmp_path / "out"))
    assert spark.read.parquet(str(tmp_path / "out/components")).count() == 8
    files.save_manifest(spark, str(tmp_path / "state"), round=3)
    assert files.load_manifest(spark, str(tmp_path / "state")) == {"round": 3}
    files.register_graph_source(spark)
    rows = spark.read.format("synthgraph").options(vertices=100, edges=500, partitions=3).load()
    want = synthetic.uniform_graph(spark, 100, 500).edges
    assert rows.where("src <> dst").distinct().exceptAll(want).count() == 0 and rows.count() == 500


def test_import_without_the_corpus_operators(monkeypatch):
    import importlib.util

    import __spark_entry__ as entry

    real = importlib.util.find_spec
    monkeypatch.setattr(importlib.util, "find_spec", lambda name, *a: None if name == "scc_engine.llm" else real(name, *a))
    assert not any(n.startswith("op") for n in entry.queries()) and "scc_main_trade" in entry.queries()


def test_sources_and_subsets_have_no_largest_id(spark, monkeypatch):
    from scc_engine import catalogue

    edges = [(3000, 3003), (3003, 3006), (3006, 3001)]
    graph = Graph(spark.createDataFrame([(i,) for i in (3000, 3001, 3003, 3006)], "id bigint"), spark.createDataFrame(edges, "src bigint, dst bigint"))
    monkeypatch.setattr(catalogue, "_graph", lambda *a: graph)
    run = lambda name: sorted(map(tuple, catalogue.queries()[name](spark, "").collect()))
    assert run("hop_distance") == [(3000, 0), (3001, 3), (3003, 1), (3006, 2)]
    assert run("forward_closure_multi") == [(3000,), (3001,), (3003,), (3006,)]
    assert run("induced_subgraph") == [(3000, 3003), (3003, 3006)]
