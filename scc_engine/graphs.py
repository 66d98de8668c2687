"""The experiments' graphs, derived from the given tables; each has the same recipe in SQL beside it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from scc_engine.model import Graph
from scc_engine.operators.nearest import nearest_pairs
from scc_engine.operators.prefix import dense_rank
from scc_engine.plans.scratch import stage
from scc_engine.sources import synthetic

LINE_ORDER = ["l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice"]


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _edges(rows: DataFrame) -> DataFrame:
    return rows.where(F.col("dst").isNotNull() & (F.col("src") != F.col("dst"))).select(F.col("src").cast("bigint").alias("src"), F.col("dst").cast("bigint").alias("dst")).distinct()


def encode(pairs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Edges between any keys (src, dst) as edges between ranks, and the map from id to key."""
    keys = stage(dense_rank(pairs.select(F.explode(F.array("src", "dst")).alias("key")), "key", "id"), "keys")
    a, b = keys.select(F.col("key").alias("src"), F.col("id").alias("a")), keys.select(F.col("key").alias("dst"), F.col("id").alias("b"))
    return pairs.join(a, "src").join(b, "dst").select(F.col("a").alias("src"), F.col("b").alias("dst")), keys.select("id", "key")


def decode(rows: DataFrame, keys: DataFrame, *columns: str) -> DataFrame:
    """rows with the keys (id, key) of encode() in place of the ids in these columns."""
    for c in columns:
        rows = rows.join(keys.select(F.col("id").alias(c), F.col("key").alias(f"__{c}")), c).drop(c).withColumnRenamed(f"__{c}", c)
    return rows


def _ranked(pairs: DataFrame) -> DataFrame:
    pairs = stage(pairs.where(F.col("dst").isNotNull() & (F.col("src") != F.col("dst"))).distinct(), "pairs")
    return encode(pairs)[0]


def copurchase(spark: SparkSession, sf_dir: str, of_16: int = 16) -> DataFrame:
    """Part to the part on the order's next line; of_16 keeps the orders whose key leaves less by 16."""
    lines = _table(spark, sf_dir, "lineitem").where(F.col("l_orderkey") % 16 < of_16)
    following = F.lead("l_partkey").over(Window.partitionBy("l_orderkey").orderBy(*LINE_ORDER))
    return _edges(lines.select(F.col("l_partkey").alias("src"), following.alias("dst")))


def flow(spark: SparkSession, sf_dir: str, least: float = 0) -> DataFrame:
    """Supplier (even) to customer (odd) of each line, the other way if it was returned."""
    lines = _table(spark, sf_dir, "lineitem").where(F.col("l_quantity") >= least).select("l_orderkey", "l_suppkey", "l_returnflag")
    orders = _table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    rows = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    sup, cus, back = F.col("l_suppkey") * 2, F.col("o_custkey") * 2 + 1, F.col("l_returnflag") == "R"
    return _edges(rows.select(F.when(back, cus).otherwise(sup).alias("src"), F.when(back, sup).otherwise(cus).alias("dst")))


def word_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    tokens = F.filter(F.split(F.regexp_replace("text", "\n", " "), " "), lambda x: x != "")
    docs = _table(spark, sf_dir, "documents").select(tokens.alias("t")).where(F.size("t") > 1)
    pairs = docs.select(F.explode(F.arrays_zip(F.slice("t", F.lit(1), F.size("t") - 1).alias("src"), F.slice("t", F.lit(2), F.size("t") - 1).alias("dst"))).alias("p"))
    return pairs.select("p.src", "p.dst")


def words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token to the next token of its document, tokens by rank."""
    return _ranked(word_pairs(spark, sf_dir))


def basket(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines of an order with each other; an order's first to that of the customer's next order; back if both have a large return."""
    lines = _table(spark, sf_dir, "lineitem").select("l_orderkey", (F.col("l_orderkey") * 8 + F.col("l_linenumber")).alias("v"), ((F.col("l_returnflag") == "R") & (F.col("l_quantity") >= 40)).alias("r"))
    own = lines.select("l_orderkey", "v").distinct()
    inside = own.alias("a").join(own.alias("b"), "l_orderkey").select(F.col("a.v").alias("src"), F.col("b.v").alias("dst"))  # some seven lines an order
    heads = lines.groupBy("l_orderkey").agg(F.min("v").alias("v"), F.max("r").alias("r"))
    chain = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    orders = _table(spark, sf_dir, "orders").select("o_orderkey", F.lead("o_orderkey").over(chain).alias("next"))
    hops = orders.join(heads.alias("h"), F.col("o_orderkey") == F.col("h.l_orderkey")).join(heads.alias("t"), F.col("next") == F.col("t.l_orderkey"))
    hops = hops.select(F.col("h.v").alias("a"), F.col("t.v").alias("b"), (F.col("h.r") & F.col("t.r")).alias("r"))
    back = hops.where("r").select(F.col("b").alias("src"), F.col("a").alias("dst"))
    return _edges(inside.unionByName(hops.select(F.col("a").alias("src"), F.col("b").alias("dst"))).unionByName(back))


def state_pairs(spark: SparkSession, sf_dir: str, before: str | None = None) -> DataFrame:
    events = _table(spark, sf_dir, "events")
    if before:
        events = events.where(F.col("ts") < F.lit(before).cast("timestamp_ntz"))
    state = F.concat_ws(":", "event_type", F.get_json_object("props", "$.k"))
    return events.select(state.alias("src"), F.lead(state).over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("dst"))


def machine(spark: SparkSession, sf_dir: str, before: str | None = None) -> DataFrame:
    """State, event type and key, to the user's next state, by rank."""
    return _ranked(state_pairs(spark, sf_dir, before))


def nearest(spark: SparkSession, sf_dir: str, k: int = 3) -> DataFrame:
    """Vector to its k others of highest cosine, ties to the smaller id."""
    return _edges(nearest_pairs(_table(spark, sf_dir, "embeddings").select("vec_id", "embedding"), k))


def trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nation to nation where exports are over 1.2 times what comes back, in cents."""
    lines = _table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", F.round(F.col("l_extendedprice") * 100).cast("bigint").alias("cents"))
    rows = lines.join(_table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
    rows = rows.join(_table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    rows = rows.join(_table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    sums = stage(rows.groupBy(F.col("s_nationkey").alias("src"), F.col("c_nationkey").alias("dst")).agg(F.sum("cents").alias("cents")), "trade")
    back = sums.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.col("cents").alias("back"))
    return _edges(sums.join(back, ["src", "dst"], "left").where(F.col("cents") * 5 > F.coalesce("back", F.lit(0)) * 6))


def link_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = F.regexp_replace(F.regexp_replace("url", "^[a-z]+://[^/]*", ""), "[?#].*$", "")
    links = F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))
    return _table(spark, sf_dir, "pages").select(path.alias("src"), F.explode(links).alias("dst"))


def site(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Path of a page to the paths it links to, by rank."""
    return _ranked(link_pairs(spark, sf_dir))


def talk_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    following = F.lead("role").over(Window.partitionBy("conv_id").orderBy("turn"))
    return _table(spark, sf_dir, "conversations").select(F.col("role").alias("src"), following.alias("dst"))


def talk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Role to the role of the next turn, by rank."""
    return _ranked(talk_pairs(spark, sf_dir))


def copies(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Source of a document to the source of the next one with the same text, by their numbers."""
    number = F.substring("source", 4, 9).cast("bigint")
    following = F.lead(number).over(Window.partitionBy(F.xxhash64("text"), F.md5("text")).orderBy("doc_id"))
    return _edges(_table(spark, sf_dir, "documents").select(number.alias("src"), following.alias("dst")))


def thin(of_16: int) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: copurchase(spark, sf_dir, of_16)


BUILDERS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "copurchase": copurchase,
    **{f"thin{t}": thin(t) for t in (1, 2, 3, 4, 6, 8)},
    "flow": flow,
    "flowthin": lambda spark, sf_dir: flow(spark, sf_dir, 49),
    "words": words,
    "basket": basket,
    "machine": machine,
    "machine_day": lambda spark, sf_dir: machine(spark, sf_dir, "2024-01-02 00:00:00"),
    "nearest": nearest,
    "trade": trade,
    "site": site,
    "talk": talk,
    "copies": copies,
    "uniform": lambda spark, sf_dir: synthetic.uniform_graph(spark, 1500, 18_000).edges,
    "rmat": lambda spark, sf_dir: synthetic.rmat_graph(spark, 11, 12 * 2048).edges,
    "rmat_skewed": lambda spark, sf_dir: synthetic.rmat_graph(spark, 11, 12 * 2048, "skewed").edges,
    "clique": lambda spark, sf_dir: synthetic.clique_graph(spark, 400).edges,
}


def graph(spark: SparkSession, sf_dir: str, name: str) -> Graph:
    return Graph.of_edges(stage(BUILDERS[name](spark, sf_dir), name)).stored()


def _copurchase_sql(of_16: int = 16) -> str:
    order = ", ".join(LINE_ORDER)
    return f"""SELECT DISTINCT src, dst FROM (SELECT l_partkey AS src, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY {order}) AS dst
      FROM lineitem WHERE l_orderkey % 16 < {of_16}) WHERE dst IS NOT NULL AND src <> dst"""


def _flow_sql(least: int = 0) -> str:
    return f"""SELECT DISTINCT CASE WHEN l_returnflag = 'R' THEN o_custkey * 2 + 1 ELSE l_suppkey * 2 END AS src,
      CASE WHEN l_returnflag = 'R' THEN l_suppkey * 2 ELSE o_custkey * 2 + 1 END AS dst
      FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_quantity >= {least}"""


def _ranked_sql(pairs: str) -> str:
    return f"""SELECT DISTINCT a.id AS src, b.id AS dst FROM (WITH raw AS ({pairs}) SELECT * FROM raw WHERE dst IS NOT NULL AND src <> dst) p
      JOIN (WITH raw AS ({pairs}), p AS (SELECT * FROM raw WHERE dst IS NOT NULL AND src <> dst), k AS (SELECT src AS key FROM p UNION SELECT dst FROM p)
        SELECT key, row_number() OVER (ORDER BY key) - 1 AS id FROM k) a ON p.src = a.key
      JOIN (WITH raw AS ({pairs}), p AS (SELECT * FROM raw WHERE dst IS NOT NULL AND src <> dst), k AS (SELECT src AS key FROM p UNION SELECT dst FROM p)
        SELECT key, row_number() OVER (ORDER BY key) - 1 AS id FROM k) b ON p.dst = b.key"""


WORD_PAIRS_SQL = """SELECT t[i] AS src, t[i + 1] AS dst FROM (SELECT t, unnest(range(1, len(t))) AS i FROM (
      SELECT list_filter(string_split(replace(text, chr(10), ' '), ' '), lambda x: x <> '') AS t FROM documents WHERE text IS NOT NULL) WHERE len(t) > 1)"""

BASKET_SQL = """WITH own AS (SELECT DISTINCT l_orderkey AS o, l_orderkey * 8 + l_linenumber AS v FROM lineitem),
      heads AS (SELECT l_orderkey AS o, min(l_orderkey * 8 + l_linenumber) AS v, bool_or(l_returnflag = 'R' AND l_quantity >= 40) AS r FROM lineitem GROUP BY 1),
      chain AS (SELECT o_orderkey AS o, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS n FROM orders),
      hops AS (SELECT h.v AS a, t.v AS b, h.r AND t.r AS r FROM chain c JOIN heads h ON c.o = h.o JOIN heads t ON c.n = t.o)
      SELECT a.v AS src, b.v AS dst FROM own a JOIN own b ON a.o = b.o AND a.v <> b.v UNION SELECT a, b FROM hops UNION SELECT b, a FROM hops WHERE r"""


def _state_pairs_sql(before: str | None = None) -> str:
    state = "event_type || ':' || (props ->> '$.k')"
    return f"""SELECT {state} AS src, lead({state}) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst FROM events{f" WHERE ts < TIMESTAMP '{before}'" if before else ""}"""


NEAREST_SQL = """SELECT src, dst FROM (SELECT a.vec_id AS src, b.vec_id AS dst, row_number() OVER (PARTITION BY a.vec_id ORDER BY
      list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])) DESC, b.vec_id) AS r
      FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id) WHERE r <= 3"""

TRADE_SQL = """WITH s AS (SELECT s_nationkey AS i, c_nationkey AS j, sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS c FROM lineitem
      JOIN supplier ON l_suppkey = s_suppkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey GROUP BY 1, 2)
      SELECT CAST(x.i AS BIGINT) AS src, CAST(x.j AS BIGINT) AS dst FROM s x LEFT JOIN s y ON x.i = y.j AND x.j = y.i WHERE x.i <> x.j AND x.c * 5 > coalesce(y.c, 0) * 6"""

LINK_PAIRS_SQL = """SELECT regexp_replace(regexp_replace(url, '^[a-z]+://[^/]*', ''), '[?#].*$', '') AS src, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS dst FROM pages"""

TALK_PAIRS_SQL = "SELECT role AS src, lead(role) OVER (PARTITION BY conv_id ORDER BY turn) AS dst FROM conversations"

COPIES_SQL = """SELECT DISTINCT src, dst FROM (SELECT CAST(source[4:] AS BIGINT) AS src, lead(CAST(source[4:] AS BIGINT)) OVER (PARTITION BY text ORDER BY doc_id) AS dst
      FROM documents) WHERE dst IS NOT NULL AND src <> dst"""

#: src and dst of each graph, as DuckDB tells it.
EDGES_SQL = {
    "copurchase": _copurchase_sql(),
    **{f"thin{t}": _copurchase_sql(t) for t in (1, 2, 3, 4, 6, 8)},
    "flow": _flow_sql(),
    "flowthin": _flow_sql(49),
    "words": _ranked_sql(WORD_PAIRS_SQL),
    "basket": BASKET_SQL,
    "machine": _ranked_sql(_state_pairs_sql()),
    "machine_day": _ranked_sql(_state_pairs_sql("2024-01-02 00:00:00")),
    "nearest": NEAREST_SQL,
    "trade": TRADE_SQL,
    "site": _ranked_sql(LINK_PAIRS_SQL),
    "talk": _ranked_sql(TALK_PAIRS_SQL),
    "copies": COPIES_SQL,
    "uniform": synthetic.uniform_sql(1500, 18_000),
    "rmat": synthetic.rmat_sql(11, 12 * 2048),
    "rmat_skewed": synthetic.rmat_sql(11, 12 * 2048, "skewed"),
    "clique": synthetic.clique_sql(400),
}
