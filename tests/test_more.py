"""Closures in their several forms, ternary numbers, the k smallest states, checks of answers, samples."""

from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from scc_engine.model import Graph
from scc_engine.operators import condense, local, metrics, reach, rng
from scc_engine.operators.decompose import Config, decompose, partition_once
from scc_engine.plans import sampling

EDGES = [(i, (i * 7 + j) % 60) for i in range(60) for j in (1, 3)] + [(60 + i, 60 + (i + 1) % 9) for i in range(9)] + [(5, 61), (70, 71), (71, 72)]


@pytest.fixture(scope="module")
def graph(spark):
    return Graph.of_edges(spark.createDataFrame(EDGES, "src bigint, dst bigint"), spark.range(75)).stored()


def rows(frame):
    return sorted(map(tuple, frame.collect()))


def test_closures_agree(spark, graph, monkeypatch):
    sources = spark.createDataFrame([(0, 10, 0), (64, 11, 0), (70, 12, 0)], "v bigint, new_id bigint, old_id bigint")
    labels = graph.vertices.select(F.col("id").alias("v"), F.when(F.col("id") == 66, 5).otherwise(0).cast("bigint").alias("label"))
    plain = reach.close_over(graph.edges, sources, labels, reach.Closure(), n=75)
    want, after = rows(plain.rows), rows(plain.labels)
    assert len(want) > 60 and all(v != 66 for v, *_ in want) and dict(after)[66] == 5
    monkeypatch.setattr(reach, "BUCKET_EDGES", 20)
    monkeypatch.setattr(reach, "BROADCAST_ROWS", 3)  # so that labels are written on the way and candidates are counted
    layout = reach.Layout.of(graph.edges, graph.edges.count())
    assert layout.buckets > 1 and sum(layout.sizes) == graph.edges.count()
    base = reach.Closure(block=2)
    for how in (base, replace(base, labelling="split"), replace(base, expansion="coarse"), replace(base, expansion="hybrid"), replace(base, traversal="scan"), replace(base, gather=1000)):
        got = reach.close_over(layout, sources, labels, how, n=75)
        assert rows(got.rows) == want and rows(got.labels) == after, how


def test_ternary_numbers_are_dealt_out_anew(graph):
    truth = rows(local.sequential_components(graph))
    how = Config(partition=False, split="ternary", numbering="ternary")
    small = decompose(graph, replace(how, overflow=8))
    assert small.renumbered > 0 and rows(small.components.select("v", "component")) == truth
    with pytest.raises(ValueError, match="ternary"):
        decompose(graph, Config(numbering="ternary"))


def test_rounds_past_the_limit_are_an_error(graph):
    with pytest.raises(RuntimeError, match="without a component"):
        decompose(graph, Config(max_rounds=1, partition=False))


def test_a_run_goes_on_from_its_last_round(graph, tmp_path):
    how = Config(k=3)
    with pytest.raises(RuntimeError, match="without a component"):
        decompose(graph, replace(how, max_rounds=1), save_to=str(tmp_path))
    (tmp_path / "round-7" / "labels").mkdir(parents=True)  # a round that was not finished
    went_on, at_once = decompose(graph, how, save_to=str(tmp_path)), decompose(graph, how)
    assert went_on.depth == at_once.depth > 1 and rows(went_on.labels) == rows(at_once.labels)


def test_smallest_states(spark):
    states = spark.range(5000).select(F.col("id").alias("v"), (F.col("id") * 7919 % 613).alias("x"))
    order = sorted((r.x, r.v) for r in states.collect())
    for k in (1, 77, 2500, 4999, 6000):
        assert {(r.x, r.v) for r in rng.smallest(states, k, most=10).collect()} == set(order[:k])


def test_states_differ_and_ids_shuffle(graph):
    states = rng.seed_states(graph.vertices, 75, 3)
    assert {r.x for r in states.collect()} == set(range(75))
    report = rng.rng_report(states, 128).collect()
    assert all(r.distinct_values == r.total == 75 and r.shared <= 7 for r in report)
    mixed, names = rng.shuffle_ids(graph, 1)
    back = {r.id: r.old for r in names.collect()}
    assert sorted(back) == list(range(75)) == sorted(back.values()) and sorted((back[a], back[b]) for a, b in rows(mixed.edges)) == rows(graph.edges)


def test_verify_tells_wrong_answers(spark, graph):
    truth = local.sequential_components(graph)
    assert rows(condense.verify(graph, truth)) == [(0, 0, 0, 0)]
    apart = truth.withColumn("component", F.when(F.col("v") == 64, 64).otherwise(F.col("component")))
    joined = truth.withColumn("component", F.when(F.col("v") >= 70, 70).otherwise(F.col("component")))
    assert condense.verify(graph, apart).first().on_cycle > 0 and condense.verify(graph, joined).first().unreached > 0
    assert condense.verify(graph, truth.where("v <> 3")).first().missing == 1


def test_a_split_cuts_no_component_and_traffic_is_counted(graph):
    before, after = partition_once(graph, Config(k=9))
    spread = local.sequential_components(graph).join(after, "v").groupBy("component").agg(F.countDistinct("label").alias("n"))
    assert spread.agg(F.max("n")).first()[0] == 1 and metrics.split_quality(before, after).first().n == 75
    runs = {kind: decompose(graph, Config(traced=True, partition=False, labelling=kind)) for kind in ("fused", "split")}
    traffic = {r.labelling: r for r in metrics.label_traffic(runs).collect()}
    assert traffic["split"].writes - traffic["fused"].writes == 2 * 75 * traffic["fused"].closures and traffic["split"].reads > traffic["fused"].reads
    assert all(r.jobs > 0 for r in metrics.launches(runs["fused"]).collect())


def test_samples_are_of_whole_keys(spark):
    events = spark.range(4000).select((F.col("id") % 1000).alias("key"), F.when(F.col("id") % 2 == 0, "a").otherwise("b").alias("kind"))
    drawn = sampling.sample(events, "key", 0.2)
    assert 120 < drawn.select("key").distinct().count() < 280 and drawn.groupBy("key").count().where("count <> 4").isEmpty()
    assert {r.kind for r in sampling.sample_by(events, "key", "kind", {"a": 0.5}).collect()} == {"a"}


def test_explained_by_depth(spark):
    timed = spark.createDataFrame([(1, 10, 10, 5.0), (2, 10, 10, 10.0), (4, 11, 10, 20.0)], "depth bigint, n bigint, m bigint, ms double")
    row = metrics.explained_by_depth(timed).first()
    assert row.with_depth == pytest.approx(1.0) and row.with_size < 1
