"""The registry of graph queries and, where SQL can tell their results, of their SQL."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from scc_engine import graphs
from scc_engine.functions.register import register_all
from scc_engine.model import Graph
from scc_engine.operators import baselines, condense, csr, local, metrics, numbering, reach, replay, rng, trim
from scc_engine.operators.decompose import Config, decompose, partition_once
from scc_engine.operators.prefix import compact, prefix_sum
from scc_engine.plans import sampling
from scc_engine.plans.scratch import stage
from scc_engine.sources import synthetic
from scc_engine.streaming import events as streams

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
_graphs: dict[tuple, Graph] = {}


def _graph(spark: SparkSession, sf_dir: str, name: str) -> Graph:
    """A workload's graph, written once a session and input."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _graphs:
        _graphs[key] = graphs.graph(spark, sf_dir, name)
    return _graphs[key]


def _add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql is not None:
        SQL[name] = sql


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of the co-purchase graph by the main method."""
    return decompose(graphs.graph(spark, sf_dir, "copurchase")).components


def queries() -> dict[str, Query]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)


# --- SQL that several queries share ---------------------------------------------------------------------------------------


def _with(name: str) -> str:
    return f"WITH RECURSIVE e AS MATERIALIZED ({graphs.EDGES_SQL[name]}), vs AS (SELECT src AS v FROM e UNION SELECT dst FROM e)"


def _components_sql(name: str, select: str = "SELECT v, CAST(component AS BIGINT) AS component FROM components") -> str:
    """Components by reachability: the largest one around the vertex of highest out-degree first, all pairs on the rest."""
    return f"""{_with(name)},
      hub AS (SELECT src AS v FROM e GROUP BY src ORDER BY count(*) DESC, src LIMIT 1),
      f AS (SELECT v FROM hub UNION SELECT e.dst FROM f JOIN e ON f.v = e.src),
      b AS (SELECT v FROM hub UNION SELECT e.src FROM b JOIN e ON b.v = e.dst),
      giant AS MATERIALIZED (SELECT f.v FROM f JOIN b ON f.v = b.v),
      rest AS MATERIALIZED (SELECT src, dst FROM e WHERE src NOT IN (SELECT v FROM giant) AND dst NOT IN (SELECT v FROM giant)),
      pairs AS (SELECT src AS a, dst AS b FROM rest UNION SELECT p.a, r.dst FROM pairs p JOIN rest r ON p.b = r.src),
      mutual AS (SELECT p.a AS v, min(p.b) AS low FROM pairs p JOIN pairs q ON p.a = q.b AND p.b = q.a GROUP BY p.a),
      components AS (SELECT vs.v, CASE WHEN g.v IS NOT NULL THEN (SELECT min(v) FROM giant) ELSE least(vs.v, coalesce(m.low, vs.v)) END AS component
        FROM vs LEFT JOIN giant g ON vs.v = g.v LEFT JOIN mutual m ON vs.v = m.v)
      {select}"""


def _labels_sql(name: str, by: int = 7) -> str:
    return f"{_with(name)}, l AS (SELECT v, v % {by} AS label FROM vs)"


def _labels(graph: Graph, by: int = 7) -> DataFrame:
    return graph.vertices.select(F.col("id").alias("v"), (F.col("id") % by).alias("label"))


# --- graphs and their figures ---------------------------------------------------------------------------------------------

for _name in graphs.BUILDERS:
    _add(f"graph_{_name}", lambda s, d, n=_name: graphs.BUILDERS[n](s, d), graphs.EDGES_SQL[_name])
    _add(
        f"graph_stats_{_name}",
        lambda s, d, n=_name: metrics.graph_stats(_graph(s, d, n)),
        f"""{_with(_name)}, o AS (SELECT src AS v, count(*) AS c FROM e GROUP BY 1), i AS (SELECT dst AS v, count(*) AS c FROM e GROUP BY 1)
        SELECT count(*) AS n, CAST(sum(coalesce(o.c, 0)) AS BIGINT) AS m, max(coalesce(o.c, 0)) AS max_out, max(coalesce(i.c, 0)) AS max_in,
        count(*) FILTER (WHERE o.c IS NULL OR i.c IS NULL) AS zero_side FROM vs LEFT JOIN o ON vs.v = o.v LEFT JOIN i ON vs.v = i.v""",
    )
_add(
    "degree_histogram_words",
    lambda s, d: metrics.degree_histogram(_graph(s, d, "words")),
    f"{_with('words')}, o AS (SELECT v, count(e.src) AS out_degree FROM vs LEFT JOIN e ON vs.v = e.src GROUP BY v) SELECT out_degree, count(*) AS vertices FROM o GROUP BY 1",
)
_add("hubs_flow", lambda s, d: metrics.hubs(_graph(s, d, "flow")), f"{_with('flow')} SELECT src AS id, count(*) AS out_degree FROM e GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 10")
_add("partition_size_all", lambda s, d: metrics.sizes_for_split({n: _graph(s, d, n) for n in ("copurchase", "thin1", "flow", "machine", "trade")}).select("graph", "n", "m", "k"), " UNION ALL ".join(f"(SELECT * FROM ({_with(n)}, c AS (SELECT (SELECT count(*) FROM vs) AS n, (SELECT count(*) FROM e) AS m) SELECT '{n}' AS graph, n, m, greatest(1, CAST(floor(least(n / 10.0, CAST(n AS DOUBLE) * n * n / (CAST(m AS DOUBLE) * m))) AS BIGINT)) AS k FROM c))" for n in ("copurchase", "thin1", "flow", "machine", "trade")))
for _name, _make, _sql in (
    ("uniform", lambda s: synthetic.uniform_graph(s, 10_000, 120_000), synthetic.uniform_sql(10_000, 120_000)),
    ("rmat_printed", lambda s: synthetic.rmat_graph(s, 12, 12 * 4096), synthetic.rmat_sql(12, 12 * 4096)),
    ("rmat_skewed", lambda s: synthetic.rmat_graph(s, 12, 12 * 4096, "skewed"), synthetic.rmat_sql(12, 12 * 4096, "skewed")),
    ("clique", lambda s: synthetic.clique_graph(s, 3000), synthetic.clique_sql(3000)),
):
    _add(f"synthetic_{_name}", lambda s, d, f=_make: f(s).edges, _sql)

# --- layout ---------------------------------------------------------------------------------------------------------------

_CSR_SQL = f"""{_with("copurchase")}, g AS (SELECT v, count(e.src) AS degree FROM vs LEFT JOIN e ON vs.v = e.src GROUP BY v),
  r AS (SELECT v, degree, CAST(sum(degree) OVER (ORDER BY v) - degree AS BIGINT) AS row_start FROM g)"""
_add("csr_row_offsets", lambda s, d: csr.build_csr(_graph(s, d, "copurchase")).rows, f"{_CSR_SQL} SELECT v, row_start, degree FROM r")
_add("csr_columns", lambda s, d: csr.build_csr(_graph(s, d, "copurchase")).columns, f"{_CSR_SQL} SELECT r.row_start + row_number() OVER (PARTITION BY e.src ORDER BY e.dst) - 1 AS pos, e.dst FROM e JOIN r ON e.src = r.v")
_add("csr_column_slice", lambda s, d: csr.neighbours(csr.build_csr(_graph(s, d, "copurchase")), _sources(_graph(s, d, "copurchase"), 50)), f"{_with('copurchase')} SELECT src AS v, dst FROM e WHERE src % 50 = 0")
_add("transpose_edges", lambda s, d: _graph(s, d, "copurchase").transpose().edges, f"{_with('copurchase')} SELECT dst AS src, src AS dst FROM e")
_add(
    "adjacency_chunks",
    lambda s, d: csr.adjacency(_graph(s, d, "words"), 256).select("src", "chunk", F.size("nbrs").cast("bigint").alias("len"), F.aggregate("nbrs", F.lit(0).cast("bigint"), lambda a, x: a + x).alias("checksum")),
    f"{_with('words')}, k AS (SELECT src, dst, CAST((row_number() OVER (PARTITION BY src ORDER BY dst) - 1) // 256 AS INTEGER) AS chunk FROM e) SELECT src, chunk, count(*) AS len, CAST(sum(dst) AS BIGINT) AS checksum FROM k GROUP BY 1, 2",
)
for _kind, _frame in (("inclusive", "sum(degree) OVER (ORDER BY v)"), ("exclusive", "sum(degree) OVER (ORDER BY v) - degree")):
    _add(
        f"prefix_{_kind}",
        lambda s, d, k=_kind: prefix_sum(metrics.degrees(_graph(s, d, "copurchase")).select(F.col("id").alias("v"), F.col("out_degree").alias("degree")), "v", "degree", k == "inclusive"),
        f"{_with('copurchase')}, g AS (SELECT v, count(e.src) AS degree FROM vs LEFT JOIN e ON vs.v = e.src GROUP BY v) SELECT v, degree, CAST({_frame} AS BIGINT) AS running FROM g",
    )
_add("compact_flags", lambda s, d: compact(_graph(s, d, "copurchase").vertices.withColumn("flag", F.col("id") % 3 == 0), "id", "flag").select("id", "slot"), f"{_with('copurchase')} SELECT v AS id, row_number() OVER (ORDER BY v) - 1 AS slot FROM vs WHERE v % 3 = 0")

# --- random numbers -------------------------------------------------------------------------------------------------------


def _states(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n).select(F.col("id").alias("v"), F.col("id").alias("rank"), F.col("id").alias("x"))


def _lcg_sequence(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _states(spark, 2048)
    for _ in range(3):
        rows = rng.lcg_step(rows, 2048)
    return rows.select("v", "x")


_LCG = "((({x}) * 1664525 + 1013904223) % {q})"


def _lcg_sql(q: int, steps: int) -> str:
    x = "v"
    for _ in range(steps):
        x = _LCG.format(x=x, q=q)
    return x


_add("lcg_sequence", _lcg_sequence, f"SELECT v, {_lcg_sql(2048, 3)} AS x FROM range(2048) t(v)")
_add("lcg_mask_vs_mod", lambda s, d: s.range(4096).select(F.col("id").alias("v"), rng.lcg(F.col("id"), 4096).alias("masked"), ((F.col("id") * rng.MULTIPLIER + rng.INCREMENT) % 4096).alias("divided")), f"SELECT v, {_lcg_sql(4096, 1)} AS masked, {_lcg_sql(4096, 1)} AS divided FROM range(4096) t(v)")
for _q in (2000, 2048):
    _add(f"lcg_image_{_q}", lambda s, d, q=_q: rng.rng_report(_states(s, q), q).select("step", "distinct_values", "total"), " UNION ALL ".join(f"SELECT CAST({i} AS BIGINT) AS step, count(DISTINCT {_lcg_sql(_q, i)}) AS distinct_values, count(*) AS total FROM range({_q}) t(v)" for i in range(5)))
_add("sample_by_order", lambda s, d: rng.draw_sources(rng.lcg_step(_states(s, 2000), 2048), 200), f"SELECT v FROM range(2000) t(v) ORDER BY {_lcg_sql(2048, 1)}, v LIMIT 200")
_add("sample_by_value", lambda s, d: rng.draw_sources(rng.lcg_step(_states(s, 2000), 2048), 200, "value"), f"SELECT DISTINCT {_lcg_sql(2048, 1)} AS v FROM range(200) t(v) WHERE {_lcg_sql(2048, 1)} < 2000")

# --- election and numbering -----------------------------------------------------------------------------------------------

for _rule in ("min", "max"):
    _add(f"elect_{_rule}", lambda s, d, r=_rule: numbering.elect_sources(_labels(_graph(s, d, "copurchase")), r), f"{_labels_sql('copurchase')} SELECT label AS sub, {_rule}(v) AS winner FROM l GROUP BY 1")
_add("elect_degree", lambda s, d: numbering.elect_sources(_labels(_graph(s, d, "copurchase")), "degree", degrees=metrics.degrees(_graph(s, d, "copurchase")).select(F.col("id").alias("v"), (F.col("out_degree") * F.col("in_degree")).alias("product"))), f"{_labels_sql('copurchase')}, g AS (SELECT v, label, (SELECT count(*) FROM e WHERE e.src = l.v) * (SELECT count(*) FROM e WHERE e.dst = l.v) AS p FROM l) SELECT label AS sub, arg_min(v, -p * 1000000 + v) AS winner FROM g GROUP BY 1")
_WINNERS = f"{_labels_sql('copurchase')}, w AS (SELECT label * 3 AS sub, min(v) AS winner FROM l GROUP BY 1)"
for _kind, _slot in (("dense", "row_number() OVER (ORDER BY sub) - 1"), ("slot", "winner"), ("counter", "row_number() OVER (ORDER BY sub) - 1")):
    _add(
        f"numbering_{_kind}",
        lambda s, d, k=_kind: numbering.NUMBERINGS[k](numbering.elect_sources(_labels(_graph(s, d, "copurchase")).withColumn("label", F.col("label") * 3), "min"), 5)[0].select("sub", "winner", "slot", "new_id", "increment"),
        f"{_WINNERS}, k AS (SELECT sub, winner, {_slot} AS slot FROM w) SELECT sub, winner, slot, slot + 5 AS new_id, slot + 5 - sub AS increment FROM k",
    )
_add("numbering_ternary", lambda s, d: numbering.ternary_ids(_labels(_graph(s, d, "copurchase")), _graph(s, d, "copurchase").vertices.select(F.col("id").alias("v"), (F.col("id") % 3 + 1).alias("branch"))), f"{_labels_sql('copurchase')} SELECT v, label * 3 + v % 3 + 1 AS label FROM l")
_add("compact_ids", lambda s, d: numbering.compact_ids(_labels(_graph(s, d, "copurchase")).withColumn("label", F.col("label") * 5 - 5)), f"{_labels_sql('copurchase')}, m AS (SELECT v, label * 5 - 5 AS label FROM l), r AS (SELECT label, row_number() OVER (ORDER BY label) - 1 AS k FROM (SELECT DISTINCT label FROM m WHERE label >= 0)) SELECT v, CASE WHEN m.label < 0 THEN m.label ELSE k END AS label FROM m LEFT JOIN r ON m.label = r.label")
_add("numbering_report", lambda s, d: numbering.numbering_report(_labels(_graph(s, d, "copurchase")).withColumn("label", F.col("label") * 5)), f"{_labels_sql('copurchase')} SELECT count(DISTINCT label) AS used, max(label) * 5 AS highest, max(label) * 5 + 1 - count(DISTINCT label) AS gaps FROM l")

# --- reachability ---------------------------------------------------------------------------------------------------------


def _sources(graph: Graph, every: int) -> DataFrame:
    return graph.vertices.where(F.col("id") % every == 0).select(F.col("id").alias("v"))


def _reached(name: str, every: int, back: bool = False, levels: int = 10**6, how: reach.Closure = reach.Closure()) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        graph = _graph(spark, sf_dir, name)
        return reach.reachable((graph.transpose() if back else graph).edges, _sources(graph, every), levels, how)

    return run


def _reached_sql(name: str, every: int, back: bool = False) -> str:
    a, b = ("dst", "src") if back else ("src", "dst")
    return f"{_with(name)}, f AS (SELECT v FROM vs WHERE v % {every} = 0 UNION SELECT e.{b} FROM f JOIN e ON f.v = e.{a}) SELECT v FROM f"


for _name, _every, _back in (("forward_closure_single", 2000, False), ("backward_closure_single", 2000, True), ("forward_closure_multi", 50, False), ("backward_closure_multi", 50, True)):
    _add(_name, lambda s, d, e=_every, b=_back: _reached("thin4", e, b)(s, d).select("v"), _reached_sql("thin4", _every, _back))
for _kind, _how in (("coarse", reach.Closure(expansion="coarse")), ("hybrid", reach.Closure(expansion="hybrid", block=16)), ("scan", reach.Closure(traversal="scan"))):
    _add(f"forward_closure_{_kind}", lambda s, d, h=_how: _reached("thin4", 50, how=h)(s, d).select("v"), _reached_sql("thin4", 50))
_HOPS = "{w}, f AS (SELECT v, 0 AS hops FROM vs WHERE v % {n} = 0 UNION SELECT e.dst, f.hops + 1 FROM f JOIN e ON f.v = e.src WHERE f.hops < {most}) SELECT v, CAST(min(hops) AS BIGINT) AS hops FROM f GROUP BY v"
_add("hop_distance", _reached("thin4", 50), _HOPS.format(w=_with("thin4"), n=50, most=60))
_add("k_hop_3", _reached("flowthin", 40, levels=3), _HOPS.format(w=_with("flowthin"), n=40, most=3))


def _within(isolation: str, labelling: str) -> Query:
    """One source a subgraph, subgraphs by id; each closure stays inside its own."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        graph = _graph(spark, sf_dir, "flow")
        labels = _labels(graph, 3)
        ids, _ = numbering.assign_ids(stage(numbering.elect_sources(labels, "min"), "winners"), 3)
        edges = graph.edges.where(F.col("src") % 3 == F.col("dst") % 3) if isolation == "prune" else graph.edges
        how = reach.Closure(isolation)
        if labelling == "fused":
            found = reach.closure(edges, ids.select(F.col("winner").alias("v"), "new_id", F.col("sub").alias("old_id")), labels, how)
        else:
            plain = reach.closure(edges, ids.select(F.col("winner").alias("v"), F.col("sub").alias("new_id"), F.col("sub").alias("old_id")), labels, how)
            found = plain.withColumnRenamed("new_id", "sub").join(ids.select("sub", "new_id"), "sub")
        return reach.commit(labels, found)

    return run


_WITHIN = f"{_labels_sql('flow', 3)}, w AS (SELECT label, min(v) AS v FROM l GROUP BY 1), f AS (SELECT v FROM w UNION SELECT e.dst FROM f JOIN e ON f.v = e.src WHERE e.src % 3 = e.dst % 3) SELECT l.v, l.label + CASE WHEN f.v IS NULL THEN 0 ELSE 3 END AS label FROM l LEFT JOIN f ON l.v = f.v"
for _iso in ("label", "prune"):
    for _lab in ("fused", "split"):
        _add(f"closure_within_{_iso}_{_lab}", _within(_iso, _lab), _WITHIN)


def _label_step(back: bool) -> Query:
    """One step of the fused test: forward, a label is its predecessor's less the increment; backward, its negative."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        graph = _graph(spark, sf_dir, "thin4")
        labels = _labels(graph, 3).withColumn("label", F.col("label") + (4 if back else 0))
        ahead = graph.vertices.where(F.col("id") % 10 == 0).select(F.col("id").alias("v"), (F.col("id") % 3).alias("old_id"))
        ahead = ahead.select("v", (-(F.col("old_id") + 4) if back else F.col("old_id") + 4).alias("new_id"), (F.col("old_id") + (4 if back else 0)).alias("old_id"))
        edges = (graph.transpose() if back else graph).edges
        found = edges.join(ahead, edges["src"] == ahead["v"]).select(F.col("dst").alias("v"), "new_id", "old_id").join(labels, "v").where(F.col("label") == F.col("old_id"))
        return found.select("v", F.col("new_id").alias("label")).distinct()

    return run


_add("label_step_forward", _label_step(False), f"{_with('thin4')} SELECT DISTINCT dst AS v, src % 3 + 4 AS label FROM e WHERE src % 10 = 0 AND src % 3 = dst % 3")
_add("label_step_backward", _label_step(True), f"{_with('thin4')} SELECT DISTINCT src AS v, -(dst % 3 + 4) AS label FROM e WHERE dst % 10 = 0 AND src % 3 = dst % 3")


def _reach_cte(spark: SparkSession, sf_dir: str) -> DataFrame:
    _graph(spark, sf_dir, "trade").edges.createOrReplaceTempView("trade_edges")
    return spark.sql("WITH RECURSIVE r(v, hops) AS (SELECT DISTINCT src, 0 FROM trade_edges WHERE src = (SELECT min(src) FROM trade_edges) UNION ALL SELECT e.dst, hops + 1 FROM r JOIN trade_edges e ON r.v = e.src WHERE hops < 3) SELECT v, CAST(min(hops) AS BIGINT) AS hops FROM r GROUP BY v")


_add("reach_cte_depth3", _reach_cte, f"{_with('trade')}, r AS (SELECT min(src) AS v, 0 AS hops FROM e UNION SELECT e.dst, hops + 1 FROM r JOIN e ON r.v = e.src WHERE hops < 3) SELECT v, CAST(min(hops) AS BIGINT) AS hops FROM r GROUP BY v")

# --- decompositions -------------------------------------------------------------------------------------------------------

_vc = lambda rows: rows.select("v", "component")


def _scc(name: str, **how) -> Query:
    return lambda s, d: _vc(decompose(_graph(s, d, name), Config(**how)).components)


for _name in ("copurchase", "machine", "trade", "talk", "copies", "uniform"):
    _add(f"scc_main_{_name}", _scc(_name), _components_sql(_name))
for _name in ("thin1", "thin2", "thin8", "flow", "flowthin", "words", "basket", "machine_day", "nearest", "site", "rmat", "rmat_skewed", "clique"):
    _add(f"scc_hybrid_{_name}", _scc(_name, finish="local", gather=local.GATHERED), _components_sql(_name))
for _kind, _how in {
    "nopartition": {"partition": False},
    "split_labels": {"labelling": "split"},
    "label_isolation": {"isolation": "label"},
    "ternary": {"partition": False, "split": "ternary"},
    "ternary_numbers": {"partition": False, "split": "ternary", "numbering": "ternary"},
    "ternary_renumbered": {"partition": False, "split": "ternary", "numbering": "ternary", "overflow": 40},
    "trim_first": {"trim": "full"},
    "coarse": {"expansion": "coarse"},
    "hybrid_expansion": {"expansion": "hybrid", "block": 8},
    "scan": {"traversal": "scan"},
    "slot_ids": {"numbering": "slot"},
    "counter_ids": {"numbering": "counter"},
    "modulus_n": {"modulus": "n"},
    "pick_value": {"pick": "value"},
    "elected_sources": {"sources": "elected"},
    "basis_remaining": {"basis": "remaining"},
    "rule_min": {"rule": "min"},
    "rule_max": {"rule": "max"},
    "rule_degree": {"rule": "degree"},
    "k_fraction": {"k": "fraction:0.4"},
    "k_adaptive": {"k": "adaptive"},
    "k_fixed": {"k": 3},
}.items():
    # several rounds on a graph that takes them, then the rest in tasks
    _add(f"scc_{_kind}_trade", _scc("trade", **{"finish": "local", "finish_after": 3} | _how), _components_sql("trade"))
for _method in local.METHODS:
    _add(f"scc_{_method}_words", lambda s, d, m=_method: local.sequential_components(_graph(s, d, "words"), m), _components_sql("words"))
    _add(f"scc_{_method}_thin1", lambda s, d, m=_method: local.sequential_components(_graph(s, d, "thin1"), m), _components_sql("thin1"))
_add("scc_coloring_trade", lambda s, d: baselines.coloring(_graph(s, d, "trade")), _components_sql("trade"))
_add("scc_fb_trade", lambda s, d: _vc(baselines.forward_backward(_graph(s, d, "trade"), "binary").components), _components_sql("trade"))
_add("scc_fb_trim_trade", lambda s, d: _vc(baselines.forward_backward_trim(_graph(s, d, "trade")).components), _components_sql("trade"))
_add("scc_sliced_trade", lambda s, d: baselines.sliced_elimination(_graph(s, d, "trade")), _components_sql("trade"))
_add("scc_closure_trade", lambda s, d: baselines.closure_components(_graph(s, d, "trade")), _components_sql("trade"))
_add("scc_transposed_thin1", lambda s, d: _vc(decompose(_graph(s, d, "thin1").transpose(), Config(finish="local")).components), _components_sql("thin1"))

_add("trim_once", lambda s, d: trim.trim_once(_graph(s, d, "copurchase")).vertices.select(F.col("id").alias("v")), f"{_with('copurchase')} SELECT src AS v FROM e INTERSECT SELECT dst FROM e")
_CORE = "core AS (SELECT component FROM components GROUP BY 1 HAVING count(*) > 1), seeds AS (SELECT v FROM components WHERE component IN (SELECT component FROM core)), down AS (SELECT v FROM seeds UNION SELECT e.dst FROM down JOIN e ON down.v = e.src), up AS (SELECT v FROM seeds UNION SELECT e.src FROM up JOIN e ON up.v = e.dst)"
for _name in ("thin1", "flowthin", "site"):
    _add(f"trim_fixpoint_{_name}", lambda s, d, n=_name: trim.trim(_graph(s, d, n))[0].vertices.select(F.col("id").alias("v")), _components_sql(_name, f", {_CORE} SELECT down.v FROM down JOIN up ON down.v = up.v"))

# --- measures -------------------------------------------------------------------------------------------------------------

_answer = lambda s, d, n: local.sequential_components(_graph(s, d, n))
for _name in ("thin1", "flowthin", "basket", "words", "nearest"):
    _add(f"component_sizes_{_name}", lambda s, d, n=_name: condense.component_sizes(_answer(s, d, n)), _components_sql(_name, "SELECT size, count(*) AS n_components FROM (SELECT component, count(*) AS size FROM components GROUP BY 1) GROUP BY 1"))
_add("largest_component", lambda s, d: condense.largest_component(_answer(s, d, "flowthin")), _components_sql("flowthin", "SELECT v FROM components WHERE component = (SELECT component FROM components GROUP BY 1 ORDER BY count(*) DESC, 1 LIMIT 1)"))


def _equal(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for name in ("trade", "copies", "machine", "flowthin"):
        rows = condense.same_partition(decompose(_graph(spark, sf_dir, name), Config(finish="local", finish_after=3)).components, _answer(spark, sf_dir, name))
        rows = rows.select(F.lit(name).alias("graph"), "pairs", "a", "b", "mismatches")
        out = rows if out is None else out.unionByName(rows)
    return out


_add("main_equals_sequential", _equal, " UNION ALL ".join(f"SELECT '{n}' AS graph, c AS pairs, c AS a, c AS b, 0 AS mismatches FROM ({_components_sql(n, 'SELECT count(DISTINCT component) AS c FROM components')})" for n in ("trade", "copies", "machine", "flowthin")))


def _no_cut(spark: SparkSession, sf_dir: str) -> DataFrame:
    """After a split from many sources, how many components lie in more than one subgraph: none."""
    out = None
    for name in ("flowthin", "nearest"):
        graph = _graph(spark, sf_dir, name)
        spread = _answer(spark, sf_dir, name).join(partition_once(graph)[1], "v").groupBy("component").agg(F.countDistinct("label").alias("n"))
        rows = spread.agg(F.lit(name).alias("graph"), F.count(F.lit(1)).alias("components"), F.count_if(F.col("n") > 1).alias("cut_components"))
        out = rows if out is None else out.unionByName(rows)
    return out.select("graph", "components", "cut_components")


_add("partition_no_cut", _no_cut, " UNION ALL ".join(f"SELECT '{n}' AS graph, c AS components, 0 AS cut_components FROM ({_components_sql(n, 'SELECT count(DISTINCT component) AS c FROM components')})" for n in ("flowthin", "nearest")))


def _traced(spark: SparkSession, sf_dir: str, **how):
    graph = _graph(spark, sf_dir, "trade")
    return graph, decompose(graph, Config(traced=True, finish="local", finish_after=3, **how))


def _bound(spark: SparkSession, sf_dir: str) -> DataFrame:
    graph, result = _traced(spark, sf_dir)
    m = graph.edges.count()
    return metrics.work_bound(result, m).agg(F.lit(m).cast("bigint").alias("edges"), F.coalesce(F.min(F.col("within").cast("int")), F.lit(1)).alias("all_within"))  # without a closure none is over


def _both_labellings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.label_traffic({kind: _traced(spark, sf_dir, labelling=kind)[1] for kind in ("fused", "split")})


def _saved(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What a closure saves in writes with fused labels, from the counts of two runs; whether reads fall by as much at least."""
    rows = stage(_both_labellings(spark, sf_dir), "traffic")
    of = lambda kind, c: F.max(F.when(F.col("labelling") == kind, F.col(c)))
    writes, reads = (of("split", c) - of("fused", c) for c in ("writes", "reads"))
    return rows.agg((of("split", "accepted") - of("fused", "accepted")).alias("accepted_apart"), (writes / F.greatest(of("fused", "closures"), F.lit(1))).cast("bigint").alias("writes_saved"), (reads >= writes).cast("int").alias("reads_too"))


_add("work_bound", _bound, f"{_with('trade')} SELECT count(*) AS edges, 1 AS all_within FROM e")
_add("label_traffic", _both_labellings)
_add("label_traffic_saved", _saved, f"{_with('trade')} SELECT 0 AS accepted_apart, 2 * count(*) AS writes_saved, 1 AS reads_too FROM vs")
_add("run_trace", lambda s, d: _traced(s, d)[1].trace_frame())
_add("launches", lambda s, d: metrics.launches(_traced(s, d)[1]))
_add("space_report", lambda s, d: metrics.space_report(_graph(s, d, "copurchase")), f"{_with('copurchase')}, c AS (SELECT (SELECT count(*) FROM vs) AS n, (SELECT count(*) FROM e) AS m) SELECT 2 * (n + 1 + m) AS csr_entries, 2 * m AS queue_entries, n AS label_entries FROM c")
_add("depth_by_degree", lambda s, d: replay.sweep_degree({n: _graph(s, d, n) for n in ("thin1", "thin2", "thin3", "thin4", "thin6", "thin8", "copurchase")}))
_add("depth_by_k", lambda s, d: replay.sweep_k("thin1", _graph(s, d, "thin1")))


def _depth_claims(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What is reported of depth: the split never makes it larger, and cuts it to a quarter at low degree; degree lowers it; both find the
    same components."""
    rows = stage(replay.sweep_degree({n: _graph(spark, sf_dir, n) for n in ("thin1", "thin2", "thin4", "copurchase")}, 1), "depths")
    by = rows.groupBy("graph").agg(F.max(F.when(F.col("k") == 0, F.col("depth"))).alias("one"), F.max(F.when(F.col("k") > 0, F.col("depth"))).alias("many"), F.countDistinct("components").alias("kinds"))
    value = lambda g, c: F.max(F.when(F.col("graph") == g, F.col(c)))
    return by.agg(
        F.min((F.col("many") <= F.col("one")).cast("int")).alias("never_deeper"),
        (value("thin1", "many") * 4 <= value("thin1", "one")).cast("int").alias("quarter_at_low_degree"),
        ((value("thin1", "one") > value("thin2", "one")) & (value("thin2", "one") > value("thin4", "one")) & (value("thin4", "one") > value("copurchase", "one"))).cast("int").alias("falls_with_degree"),
        F.max("kinds").alias("kinds"),
    )


_add("depth_claims", _depth_claims, "SELECT 1 AS never_deeper, 1 AS quarter_at_low_degree, 1 AS falls_with_degree, 1 AS kinds")
_add("split_quality", lambda s, d: metrics.split_quality(_labels(_graph(s, d, "thin1"), 3), _labels(_graph(s, d, "thin1"), 6)).select("sub", "n", "reached"), f"{_labels_sql('thin1', 3)} SELECT label AS sub, count(*) AS n, count(*) FILTER (WHERE v % 6 <> label) AS reached FROM l GROUP BY 1")
_add("split_quality_of_partition", lambda s, d: metrics.split_quality(*partition_once(_graph(s, d, "flowthin"))))


def _depth_engine(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rounds of the engine itself with the split from many sources and without."""
    rows = [(name, metrics.depth(_graph(spark, sf_dir, name)), metrics.depth(_graph(spark, sf_dir, name), partition=False)) for name in ("trade", "uniform")]
    return spark.createDataFrame(rows, "graph string, many int, one int")


_add("depth_engine", _depth_engine)
_add("gathered_closure", lambda s, d: reach.reachable(reach.Layout.of(_graph(s, d, "thin4").edges, 0), _sources(_graph(s, d, "thin4"), 50), how=reach.Closure(gather=local.GATHERED)), _HOPS.format(w=_with("thin4"), n=50, most=60))
_add("depth_engine_claims", lambda s, d: _depth_engine(s, d).agg(F.min((F.col("many") <= F.col("one")).cast("int")).alias("never_deeper"), F.max((F.col("one") > 1).cast("int")).alias("several_rounds")), "SELECT 1 AS never_deeper, 1 AS several_rounds")
_TABLE_ONE = ("copurchase", "thin1", "thin8", "flow", "flowthin", "words", "basket", "machine", "nearest", "trade", "site", "talk", "copies", "uniform", "rmat", "rmat_skewed", "clique")


def _table_one(spark: SparkSession, sf_dir: str) -> DataFrame:
    """graph, n, m, components and largest of every graph, components by the main method that finishes inside tasks."""
    out = None
    for name in _TABLE_ONE:
        graph = _graph(spark, sf_dir, name)
        sizes = decompose(graph, Config(finish="local", finish_after=0)).components.groupBy("component").agg(F.count(F.lit(1)).alias("size"))
        row = sizes.agg(F.lit(name).alias("graph"), F.sum("size").alias("n"), F.lit(graph.edges.count()).cast("bigint").alias("m"), F.count(F.lit(1)).alias("components"), F.max("size").alias("largest"))
        out = row if out is None else out.unionByName(row)
    return out


_add("table_one", _table_one, " UNION ALL ".join(f"SELECT '{n}' AS graph, * FROM ({_components_sql(n, 'SELECT (SELECT count(*) FROM vs) AS n, (SELECT count(*) FROM e) AS m, count(*) AS components, max(size) AS largest FROM (SELECT component, count(*) AS size FROM components GROUP BY 1)')})" for n in _TABLE_ONE))
_SPEED = ["main", "main_hybrid", "forward_backward_trim", "coloring"]
_add("table_two", lambda s, d: metrics.timed({n: _graph(s, d, n) for n in ("trade", "machine", "uniform", "copurchase")}, _SPEED))
_add("depth_explains_time", lambda s, d: metrics.explained_by_depth(metrics.timed({n: _graph(s, d, n) for n in ("trade", "machine", "uniform", "talk")}, ["main"]).where("method = 'main'")))


def _shuffled(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components after vertices are numbered in random order, in their old numbers."""
    graph, names = rng.shuffle_ids(_graph(spark, sf_dir, "flowthin"))
    found = decompose(graph.stored(), Config(finish="local")).components.join(names, F.col("v") == F.col("id")).select(F.col("old").alias("v"), "component")
    found = stage(found, "old-names")
    return found.join(found.groupBy("component").agg(F.min("v").alias("least")), "component").select("v", F.col("least").alias("component"))


_add("scc_shuffled_flowthin", _shuffled, _components_sql("flowthin"))


def _quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The states of the co-purchase graph's vertices: no two alike at any step, evenly spread, and samples that overlap by chance alone."""
    graph = _graph(spark, sf_dir, "copurchase")
    n = graph.vertices.count()
    return rng.rng_report(rng.seed_states(graph.vertices, n), rng.modulus_for(n))


_add("rng_quality", _quality)
_add("rng_claims", lambda s, d: _quality(s, d).agg(F.max(F.col("total") - F.col("distinct_values")).alias("alike"), F.max("total").alias("states"), F.count(F.lit(1)).alias("steps")), f"{_with('copurchase')} SELECT 0 AS alike, count(*) AS states, 5 AS steps FROM vs")

# --- what components are for ----------------------------------------------------------------------------------------------

_DAG = "SELECT a.component AS src, b.component AS dst, count(*) AS n_edges FROM e JOIN components a ON e.src = a.v JOIN components b ON e.dst = b.v WHERE a.component <> b.component GROUP BY 1, 2"
for _name in ("thin1", "flowthin", "words"):
    _add(f"condensation_{_name}", lambda s, d, n=_name: condense.condensation(_graph(s, d, n), _answer(s, d, n)), _components_sql(_name, _DAG))


def _levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    graph, comp = _graph(spark, sf_dir, "site"), _answer(spark, sf_dir, "site")
    return condense.dag_levels(condense.condensation(graph, comp), comp.select(F.col("component").alias("v")).distinct())


_add("dag_levels_site", _levels, f"{_with('site')}, w AS (SELECT v, 0 AS level FROM vs UNION SELECT e.dst, w.level + 1 FROM w JOIN e ON w.v = e.src) SELECT v, CAST(max(level) AS BIGINT) AS level FROM w GROUP BY v")
_add(
    "bow_tie",
    lambda s, d: condense.bow_tie(_graph(s, d, "flowthin"), _answer(s, d, "flowthin")),
    _components_sql("flowthin", """, core AS (SELECT v FROM components WHERE component = (SELECT component FROM components GROUP BY 1 ORDER BY count(*) DESC, 1 LIMIT 1)),
      down AS (SELECT v FROM core UNION SELECT e.dst FROM down JOIN e ON down.v = e.src), up AS (SELECT v FROM core UNION SELECT e.src FROM up JOIN e ON up.v = e.dst)
      SELECT CASE WHEN d.v IS NOT NULL AND u.v IS NOT NULL THEN 'core' WHEN u.v IS NOT NULL THEN 'upstream' WHEN d.v IS NOT NULL THEN 'downstream' ELSE 'other' END AS part, count(*) AS n
      FROM vs LEFT JOIN down d ON vs.v = d.v LEFT JOIN up u ON vs.v = u.v GROUP BY 1"""),
)
_add("weak_components", lambda s, d: condense.weak_components(_graph(s, d, "flowthin")), f"{_with('flowthin')}, both_ways AS MATERIALIZED (SELECT src, dst FROM e UNION SELECT dst, src FROM e), r AS (SELECT v, v AS w FROM vs UNION SELECT r.v, b.dst FROM r JOIN both_ways b ON r.w = b.src) SELECT v, min(w) AS component FROM r GROUP BY v")
_add("reciprocity", lambda s, d: condense.reciprocity(_graph(s, d, "copurchase")), f"{_with('copurchase')} SELECT count(*) AS edges, count(r.src) AS reciprocal FROM e LEFT JOIN (SELECT dst AS src, src AS dst FROM e) r ON e.src = r.src AND e.dst = r.dst")
_add("induced_subgraph", lambda s, d: _graph(s, d, "copurchase").induced(_graph(s, d, "copurchase").vertices.where(F.col("id") % 3 == 0).select("id")).edges, f"{_with('copurchase')} SELECT src, dst FROM e WHERE src % 3 = 0 AND dst % 3 = 0")


_flowthin = lambda s, d: _answer(s, d, "flowthin")
_add("cycle_report", lambda s, d: condense.cycle_report(_flowthin(s, d)), _components_sql("flowthin", "SELECT count(*) AS vertices, count(DISTINCT component) AS components, count(*) = count(DISTINCT component) AS is_dag, count(DISTINCT component) = 1 AS is_strongly_connected FROM components"))
_add("cyclic_vertices", lambda s, d: condense.cyclic_vertices(_flowthin(s, d)), _components_sql("flowthin", "SELECT v FROM components WHERE component IN (SELECT component FROM components GROUP BY 1 HAVING count(*) > 1)"))
_add("component_of", lambda s, d: condense.component_of(_flowthin(s, d), s.range(0, 400, 3).select(F.col("id").alias("v"))), _components_sql("flowthin", "SELECT t.v, c.component FROM range(0, 400, 3) t(v) LEFT JOIN components c ON c.v = t.v"))
_add("same_component", lambda s, d: condense.same_component(_flowthin(s, d), s.range(0, 400).select(F.col("id").alias("a"), (F.col("id") * 7 % 400).alias("b"))), _components_sql("flowthin", "SELECT t.a, t.a * 7 % 400 AS b, coalesce(x.component = y.component, false) AS same FROM range(400) t(a) LEFT JOIN components x ON x.v = t.a LEFT JOIN components y ON y.v = t.a * 7 % 400"))
_add("dag_ends", lambda s, d: condense.dag_ends(condense.condensation(_graph(s, d, "flowthin"), _flowthin(s, d)), _flowthin(s, d)), _components_sql("flowthin", f", g AS ({_DAG}) SELECT c.component, g1.component IS NULL AS is_source, g2.component IS NULL AS is_sink FROM (SELECT DISTINCT component FROM components) c LEFT JOIN (SELECT DISTINCT dst AS component FROM g) g1 ON c.component = g1.component LEFT JOIN (SELECT DISTINCT src AS component FROM g) g2 ON c.component = g2.component WHERE g1.component IS NULL OR g2.component IS NULL"))
_add("split_by_component", lambda s, d: condense.split_by_component(_graph(s, d, "flowthin"), _flowthin(s, d)), _components_sql("flowthin", "SELECT a.component, e.src, e.dst FROM e JOIN components a ON e.src = a.v JOIN components b ON e.dst = b.v WHERE a.component = b.component"))
_add("verify_flowthin", lambda s, d: condense.verify(_graph(s, d, "flowthin"), decompose(_graph(s, d, "flowthin"), Config(finish="local")).components), "SELECT 0 AS missing, 0 AS extra, 0 AS unreached, 0 AS on_cycle")
_RAW = "SELECT l_partkey AS src, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS dst FROM lineitem"
_add("self_loops", lambda s, d: condense.self_loops(s.read.parquet(f"{d}/lineitem.parquet").select(F.col("l_partkey").alias("src"), F.lead("l_partkey").over(Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")).alias("dst"))), f"SELECT src AS v, count(*) AS n FROM ({_RAW}) WHERE src = dst GROUP BY 1")


def _decoded(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges between roles, encoded as numbers and decoded again."""
    edges, keys = graphs.encode(graphs.talk_pairs(spark, sf_dir).where("dst IS NOT NULL").distinct())
    return graphs.decode(edges, keys, "src", "dst").select("src", "dst")


_add("encode_decode", _decoded, f"SELECT DISTINCT src, dst FROM ({graphs.TALK_PAIRS_SQL}) WHERE dst IS NOT NULL")
_SHARES = "CASE event_type WHEN 'click' THEN 500 WHEN 'purchase' THEN 5000 ELSE 0 END"
_add("sample_vertices", lambda s, d: sampling.sample(_graph(s, d, "copurchase").vertices, "id", 0.1), f"{_with('copurchase')} SELECT v AS id FROM vs WHERE {sampling.sample_sql('v', '1000')}")
_add("sample_by_type", lambda s, d: sampling.sample_by(s.read.parquet(f"{d}/events.parquet").select("event_id", "event_type"), "event_id", "event_type", {"click": 0.05, "purchase": 0.5}, 3), f"SELECT event_id, event_type FROM events WHERE {sampling.sample_sql('event_id', _SHARES, 3)}")


def _inserted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components after the edges of two more sixteenths of the orders, from those of the first two."""
    first = _graph(spark, sf_dir, "thin2")
    comp = stage(_answer(spark, sf_dir, "thin2"), "before")
    added = _graph(spark, sf_dir, "thin4").edges
    return condense.insert_edges(comp, condense.condensation(first, comp), added)[0]


_add("insert_edges", _inserted, _components_sql("thin4"))


def _part_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    parts = spark.read.parquet(f"{sf_dir}/part.parquet").select("p_partkey", "p_brand")
    comp = _answer(spark, sf_dir, "thin1")
    sizes = comp.groupBy("component").agg(F.count(F.lit(1)).alias("size"))
    return parts.join(comp.join(sizes, "component"), F.col("p_partkey") == F.col("v")).groupBy("p_brand").agg(F.count(F.lit(1)).alias("parts"), F.count_if(F.col("size") > 1).alias("in_cycles"))


_add("profile_part_components", _part_profile, _components_sql("thin1", ", z AS (SELECT component, count(*) AS size FROM components GROUP BY 1) SELECT p_brand, count(*) AS parts, count(*) FILTER (WHERE size > 1) AS in_cycles FROM part JOIN components c ON p_partkey = c.v JOIN z ON c.component = z.component GROUP BY 1"))
_add("profile_customer_cube", lambda s, d: s.read.parquet(f"{d}/customer.parquet").cube("c_nationkey", "c_mktsegment").agg(F.count(F.lit(1)).alias("customers")), "SELECT c_nationkey, c_mktsegment, count(*) AS customers FROM customer GROUP BY CUBE (c_nationkey, c_mktsegment)")

# --- streams --------------------------------------------------------------------------------------------------------------

_add("stream_successors", lambda s, d: streams.drain(streams.successor_edges(streams.stream_events(s, d)), "successors").groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n")), f"SELECT src, dst, count(*) AS n FROM ({graphs._state_pairs_sql()}) WHERE dst IS NOT NULL GROUP BY 1, 2")
_add("stream_dedupe", lambda s, d: streams.drain(streams.deduplicated(streams.stream_events(s, d)), "dedupe").agg(F.count(F.lit(1)).alias("n")), "SELECT count(DISTINCT event_id) AS n FROM events")
_add("window_edge_counts", lambda s, d: s.read.parquet(f"{d}/events.parquet").groupBy(F.date_trunc("day", "ts").alias("start"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.date_format("start", "yyyy-MM-dd").alias("start"), "event_type", "n"), "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
_SESSIONS = "WITH g AS (SELECT user_id, CASE WHEN ts - lag(ts) OVER u < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events WINDOW u AS (PARTITION BY user_id ORDER BY ts, event_id)) SELECT user_id, CAST(sum(new) AS BIGINT) AS sessions FROM g GROUP BY 1"
_add("session_counts", lambda s, d: s.read.parquet(f"{d}/events.parquet").groupBy("user_id", F.session_window(F.col("ts").cast("timestamp"), "30 minutes")).count().groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions")), _SESSIONS)

_add("stream_windows", lambda s, d: streams.latest(streams.window_counts(streams.stream_events(s, d)), "windows").select(F.date_format("start", "yyyy-MM-dd").alias("start"), "event_type", "n"), "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
_add("stream_sessions", lambda s, d: streams.latest(streams.sessions(streams.stream_events(s, d)), "sessions").groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions")), _SESSIONS)
_add("stream_static_join", lambda s, d: streams.drain(streams.with_static(streams.stream_events(s, d), s.read.parquet(f"{d}/customer.parquet").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")), "static").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n")), "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1")
_add("stream_window_components", lambda s, d: streams.components_by_window(streams.stream_events(s, d)))

# --- relational surroundings and SQL functions ----------------------------------------------------------------------------


def _sql(text: str, *views: str) -> Query:
    """The same text for both engines, over tables and edges as views."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        for view in views:
            frame = _graph(spark, sf_dir, view[6:]).edges if view.startswith("edges_") else spark.read.parquet(f"{sf_dir}/{view}.parquet")
            frame.createOrReplaceTempView(view)
        return spark.sql(text)

    return run


def _relational(name: str, text: str, *views: str) -> None:
    prefix = ", ".join(f"{v} AS ({graphs.EDGES_SQL[v[6:]]})" for v in views if v.startswith("edges_"))
    _add(f"rel_{name}", _sql(text, *views), (f"WITH {prefix} " if prefix else "") + text)


_relational("predicates", "SELECT p_partkey, p_name FROM part WHERE p_size BETWEEN 5 AND 20 AND p_brand LIKE 'Brand#1%' AND p_type IS NOT NULL AND p_partkey NOT IN (1, 2, 3)", "part")
_relational("semi_join", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F')", "customer", "orders")
_relational("anti_join", "SELECT p_partkey FROM part WHERE NOT EXISTS (SELECT 1 FROM edges_thin1 WHERE src = p_partkey)", "part", "edges_thin1")
_relational("outer_join", "SELECT p_partkey, count(src) AS out_degree FROM part LEFT JOIN edges_thin1 ON src = p_partkey GROUP BY p_partkey", "part", "edges_thin1")
_relational("full_join", "SELECT coalesce(a.src, b.dst) AS v, a.n AS out_n, b.n AS in_n FROM (SELECT src, count(*) AS n FROM edges_thin1 GROUP BY src) a FULL JOIN (SELECT dst, count(*) AS n FROM edges_thin1 GROUP BY dst) b ON a.src = b.dst", "edges_thin1")
_relational("self_join", "SELECT a.src, b.dst, count(*) AS ways FROM edges_trade a JOIN edges_trade b ON a.dst = b.src GROUP BY a.src, b.dst", "edges_trade")
_relational("range_join", "SELECT a.src, count(*) AS n FROM edges_trade a JOIN edges_trade b ON b.src BETWEEN a.src AND a.src + 2 AND b.dst < a.dst GROUP BY a.src", "edges_trade")
_relational("grouping_sets", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())", "lineitem")
_relational("rollup", "SELECT n_regionkey, n_nationkey, count(*) AS n FROM nation GROUP BY ROLLUP (n_regionkey, n_nationkey)", "nation")
_relational("windows", "SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY dst) AS rn, rank() OVER (ORDER BY src) AS rk, dense_rank() OVER (ORDER BY src) AS dr, lag(dst) OVER (PARTITION BY src ORDER BY dst) AS before, lead(dst) OVER (PARTITION BY src ORDER BY dst) AS after, first_value(dst) OVER (PARTITION BY src ORDER BY dst) AS least FROM edges_trade", "edges_trade")
_relational("running_frame", "SELECT src, dst, CAST(sum(dst) OVER (PARTITION BY src ORDER BY dst ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS s FROM edges_thin1", "edges_thin1")
_relational("set_operations", "SELECT src AS v FROM edges_thin1 INTERSECT SELECT dst FROM edges_thin1 EXCEPT SELECT p_partkey FROM part WHERE p_size > 25", "edges_thin1", "part")
_relational("top_k", "SELECT src, count(*) AS n FROM edges_copurchase GROUP BY src ORDER BY n DESC, src LIMIT 25", "edges_copurchase")
_relational("top_k_per_group", "SELECT c_nationkey, c_custkey FROM (SELECT c_nationkey, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer) t WHERE r <= 3", "customer")
_relational("scalar_subquery", "SELECT src, count(*) AS n FROM edges_thin1 GROUP BY src HAVING count(*) > (SELECT count(*) FROM edges_thin1) / (SELECT count(DISTINCT src) FROM edges_thin1)", "edges_thin1")
_relational("case_nulls", "SELECT p_brand, count(CASE WHEN p_size > 25 THEN 1 END) AS large, coalesce(min(nullif(p_size, 1)), 0) AS least FROM part GROUP BY p_brand", "part")
_relational("strings", "SELECT r_regionkey, upper(r_name) AS u, substring(r_name, 1, 3) AS s, length(r_name) AS n, replace(r_name, 'A', 'x') AS r, concat(r_name, '-', r_regionkey) AS c FROM region", "region")
_relational("window_ranks", "SELECT src, dst, ntile(4) OVER (PARTITION BY src ORDER BY dst) AS quarter, percent_rank() OVER (PARTITION BY src ORDER BY dst) AS pr, cume_dist() OVER (PARTITION BY src ORDER BY dst) AS cd, nth_value(dst, 2) OVER (PARTITION BY src ORDER BY dst) AS second FROM edges_trade", "edges_trade")
_relational("range_frame", "SELECT src, dst, count(*) OVER (PARTITION BY src ORDER BY dst RANGE BETWEEN 3 PRECEDING AND 1 FOLLOWING) AS near FROM edges_trade", "edges_trade")
_relational("limit_offset", "SELECT src, dst FROM edges_copurchase ORDER BY src, dst LIMIT 20 OFFSET 15", "edges_copurchase")
_relational("merge_join", "SELECT /*+ MERGE(b) */ a.src, count(*) AS ways FROM edges_thin1 a JOIN edges_thin1 b ON a.dst = b.src GROUP BY a.src", "edges_thin1")
_relational("hash_join", "SELECT /*+ SHUFFLE_HASH(b) */ a.src, count(*) AS ways FROM edges_thin1 a JOIN edges_thin1 b ON a.dst = b.src GROUP BY a.src", "edges_thin1")
_relational("rebalance", "SELECT /*+ REBALANCE(src) */ src, dst FROM edges_thin1", "edges_thin1")
_relational("statistics", "SELECT l_returnflag, round(stddev_samp(l_quantity), 4) AS sd, round(var_pop(l_quantity), 4) AS v, round(corr(l_quantity, l_extendedprice), 4) AS c, bit_or(l_linenumber) AS lines, bit_and(l_linenumber) AS common FROM lineitem GROUP BY l_returnflag", "lineitem")
_relational("dates", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, CASE WHEN o_orderdate >= DATE '1995-01-01' THEN 'late' ELSE 'early' END AS half FROM orders", "orders")
_add("rel_percentile", lambda s, d: s.read.parquet(f"{d}/lineitem.parquet").groupBy("l_returnflag").agg(F.percentile("l_quantity", 0.5).alias("middle"), F.percentile("l_quantity", 0.9).alias("high")), "SELECT l_returnflag, quantile_cont(CAST(l_quantity AS DOUBLE), 0.5) AS middle, quantile_cont(CAST(l_quantity AS DOUBLE), 0.9) AS high FROM lineitem GROUP BY 1")
_add("rel_sets", lambda s, d: _graph(s, d, "trade").edges.groupBy("src").agg(F.concat_ws(",", F.transform(F.sort_array(F.collect_set("dst")), lambda x: x.cast("string"))).alias("nbrs")), f"{_with('trade')} SELECT src, string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst) AS nbrs FROM e GROUP BY 1")
_add("rel_approx_distinct", lambda s, d: _graph(s, d, "copurchase").edges.agg(F.approx_count_distinct("src", 0.02).alias("about")))
_add("rel_maps_and_json", lambda s, d: s.read.parquet(f"{d}/region.parquet").select("r_regionkey", F.element_at(F.map_from_arrays(F.array(F.lit("k"), F.lit("n")), F.array("r_regionkey", F.length("r_name"))), "n").cast("bigint").alias("n"), F.to_json(F.struct(F.col("r_regionkey").alias("k"))).alias("j")), "SELECT r_regionkey, length(r_name) AS n, '{\"k\":' || r_regionkey || '}' AS j FROM region")
_add("rel_parse_url", lambda s, d: s.read.parquet(f"{d}/pages.parquet").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host")), "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]*)', 1) AS host FROM pages")


def _cogrouped(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Both degrees of a vertex by one cogrouped function."""
    edges = _graph(spark, sf_dir, "trade").edges
    both = lambda key, a, b: pd.DataFrame({"v": [key[0]], "out_n": [len(a)], "in_n": [len(b)]})
    return edges.groupBy(F.col("src").alias("v")).cogroup(edges.groupBy(F.col("dst").alias("v"))).applyInPandas(both, "v bigint, out_n bigint, in_n bigint")


_add("rel_cogroup", _cogrouped, f"{_with('trade')} SELECT v, (SELECT count(*) FROM e WHERE src = v) AS out_n, (SELECT count(*) FROM e WHERE dst = v) AS in_n FROM vs")
_add("rel_as_of", lambda s, d: s.read.parquet(f"{d}/events.parquet").withColumn("k", F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0))).select("event_id", "k"), "SELECT event_id, last_value(CASE WHEN event_type = 'purchase' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS k FROM events")
_add("rel_pivot", lambda s, d: s.read.parquet(f"{d}/events.parquet").groupBy("user_id").pivot("event_type", ["click", "view"]).count(), "SELECT user_id, nullif(count(*) FILTER (WHERE event_type = 'click'), 0) AS click, nullif(count(*) FILTER (WHERE event_type = 'view'), 0) AS view FROM events GROUP BY 1")
_add("rel_json", lambda s, d: s.read.parquet(f"{d}/events.parquet").select("event_id", F.from_json("props", "k int")["k"].cast("bigint").alias("k")), "SELECT event_id, CAST(props ->> '$.k' AS BIGINT) AS k FROM events")
_add("rel_arrays", lambda s, d: csr.adjacency(_graph(s, d, "trade"), 4).select("src", "chunk", F.exists("nbrs", lambda x: x % 2 == 0).alias("even"), F.element_at("nbrs", -1).alias("last"), F.size(F.filter("nbrs", lambda x: x > 10)).cast("bigint").alias("over")), f"{_with('trade')}, k AS (SELECT src, dst, CAST((row_number() OVER (PARTITION BY src ORDER BY dst) - 1) // 4 AS INTEGER) AS chunk FROM e) SELECT src, chunk, bool_or(dst % 2 = 0) AS even, max(dst) AS last, count(*) FILTER (WHERE dst > 10) AS over FROM k GROUP BY 1, 2")


def _functions(spark: SparkSession, sf_dir: str) -> DataFrame:
    register_all(spark)
    return spark.sql("SELECT id AS v, lcg(id, CAST(2048 AS BIGINT)) AS x, partition_size(id + 100, id * 2 + 100) AS k, ternary_child(id, 2) AS child FROM range(1000)")


_add("sql_functions", _functions, f"SELECT v, {_lcg_sql(2048, 1)} AS x, greatest(1, CAST(floor(least((v + 100) / 10.0, CAST(v + 100 AS DOUBLE) * (v + 100) * (v + 100) / (CAST(v * 2 + 100 AS DOUBLE) * (v * 2 + 100)))) AS BIGINT)) AS k, 3 * v + 2 AS child FROM range(1000) t(v)")


def _scc_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    register_all(spark)
    _graph(spark, sf_dir, "thin1").edges.createOrReplaceTempView("thin_edges")
    return spark.sql("SELECT count(DISTINCT component) AS by_table FROM local_components(TABLE(SELECT src, dst, 0 AS sub FROM thin_edges) PARTITION BY sub)").crossJoin(F.broadcast(spark.sql("SELECT scc_count(src, dst) AS by_aggregate FROM thin_edges")))  # one row each


_add("scc_count_functions", _scc_count, _components_sql("thin1", "SELECT count(DISTINCT component) AS by_table, count(DISTINCT component) AS by_aggregate FROM components"))
