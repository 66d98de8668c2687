"""Mixing sources to target weights by weighted fair queueing: a source's shuffled documents get virtual finish
times, its cumulative tokens over its target; all are sorted by that time and cut at the total budget.

Prefix sums never put a source or the whole stream into one task: sums of hash prefixes (of virtual-time bins for
the whole stream) come first, and each window covers one prefix or bin."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from scc_engine.llm.common import WORD, stage, text_of

WEIGHTS = (5, 2, 1)
SEED = "mix"


def words(text: Column) -> Column:
    return F.regexp_count(text, F.lit(WORD)).cast("long")


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, repeats: int = 3) -> DataFrame:
    """Of rows (source, size): each source's place in code-point order (null last), source_size, and its target:
    its weight's share of all sizes, at most `repeats` times its own size, what is over being shared again by weight.

    With sources in the order of cap over weight, those that are capped come first; a source is capped if the rate
    that the ones before it leave for the rest exceeds its own ratio."""
    table = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    table = table.withColumn("place", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1)
    table = table.withColumn("weight", F.element_at(F.array(*[F.lit(w) for w in weights]), (F.col("place") % len(weights) + 1).cast("int")))
    table = table.withColumn("cap", F.col("source_size") * repeats).withColumn("ratio", F.col("cap").cast("double") / F.col("weight"))
    order, whole = Window.orderBy("ratio", "place"), Window.partitionBy()
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    table = (
        table.withColumn("total", F.sum("source_size").over(whole))
        .withColumn("weights", F.sum("weight").over(whole))
        .withColumn("left", F.col("total") - F.coalesce(F.sum("cap").over(before), F.lit(0)))
        .withColumn("weights_left", F.col("weights") - F.coalesce(F.sum("weight").over(before), F.lit(0)))
        .withColumn("capped", F.col("cap").cast("double") * F.col("weights_left") <= F.col("left").cast("double") * F.col("weight"))
        .withColumn("shared", F.col("total") - F.coalesce(F.sum(F.when(F.col("capped"), F.col("cap"))).over(whole), F.lit(0)))
        .withColumn("sharing", F.col("weights") - F.coalesce(F.sum(F.when(F.col("capped"), F.col("weight"))).over(whole), F.lit(0)))
    )
    target = F.when(F.col("capped"), F.col("cap").cast("double")).otherwise((F.col("weight") * F.col("shared")).cast("double") / F.col("sharing"))
    return table.select("source", "place", "source_size", target.alias("target"), F.col("total"))


@dataclass
class Mix:
    """rows: each document with size, source_size, target, part and nth (which name the row).
    taken: the stream's items in order of finish time, with epoch, words taken and that time."""

    rows: DataFrame
    taken: DataFrame

    def per_document(self) -> DataFrame:
        """rows with the words taken from each, over all its repeats."""
        key = ["place", "part", "nth"]
        kept = ["doc_id", "source", "of", "size", "source_size", "target"]
        none = self.rows.select(*key, *kept, F.lit(0).cast("long").alias("words"))
        some = self.taken.select(*key, *[F.lit(None).cast(self.rows.schema[c].dataType).alias(c) for c in kept], "words")
        both = none.unionByName(some).groupBy(*key)
        return both.agg(*[F.max(c).alias(c) for c in kept], F.sum("words").alias("taken"))


def mix(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, repeats: int = 3, seed: str = SEED, budget: int | None = None, rows_per_task: int = 50_000) -> Mix:
    """The mix of all documents by weighted fair queueing.

    A source's documents stand in the order of md5(seed|doc_id), gone through up to `repeats` times until the target is
    reached, the last document being cut there. budget: words in all, by default those of all documents.

    Edge cases: a null or empty text has no words and is never taken; a null source is the last source; equal
    doc_ids stand by size, then by text; no words at all give targets of 0; an empty table gives no rows; other columns
    are ignored.
    """
    sized = docs.select("doc_id", "source", words(text_of()).alias("size"), F.xxhash64(text_of()).alias("of"))
    sized = stage(sized.withColumn("key", F.md5(F.concat_ws("|", F.lit(seed), F.col("doc_id").cast("string")))), "sizes")
    many = sized.count()
    targets = stage(source_targets(sized, weights, repeats), "targets").alias("t")
    digits = next(d for d in range(1, 33) if 16**d * rows_per_task >= many)
    rows = sized.join(targets, sized["source"].eqNullSafe(F.col("t.source")), "inner").drop(F.col("t.source"))
    rows = rows.withColumn("part", F.substring("key", 1, digits))
    sums = rows.groupBy("place", "part").agg(F.sum("size").alias("sum"))
    sums = sums.withColumn("ahead", F.sum("sum").over(Window.partitionBy("place").orderBy("part")) - F.col("sum")).drop("sum")
    within = Window.partitionBy("place", "part").orderBy("key", "size", "of")
    rows = rows.join(sums, ["place", "part"])
    rows = rows.withColumn("nth", F.row_number().over(within)).withColumn("start", F.col("ahead") + F.sum("size").over(within.rowsBetween(Window.unboundedPreceding, 0)) - F.col("size"))
    rows = stage(rows.drop("ahead", "key"), "queue")

    quota = F.floor(F.col("target") + 0.5).cast("long")
    items = rows.where(F.col("size") > 0).withColumn("epoch", F.explode(F.sequence(F.lit(0), F.lit(repeats - 1))))
    items = items.withColumn("start", F.col("start") + F.col("epoch") * F.col("source_size")).where(F.col("start") < quota)
    items = items.withColumn("words", F.least("size", quota - F.col("start"))).withColumn("finish", (F.col("start") + F.col("words")) / F.col("target"))
    bins = max(1, many * repeats // rows_per_task)
    items = items.withColumn("bin", F.floor(F.col("finish") * bins).cast("long"))
    filled = items.groupBy("bin").agg(F.sum("words").alias("sum"))
    filled = filled.withColumn("ahead", F.sum("sum").over(Window.orderBy("bin")) - F.col("sum")).drop("sum")
    most = F.col("total") if budget is None else F.lit(budget)
    stream = Window.partitionBy("bin").orderBy("finish", "place", "epoch", "part", "nth")
    items = items.join(filled, "bin").withColumn("running", F.col("ahead") + F.sum("words").over(stream.rowsBetween(Window.unboundedPreceding, 0)) - F.col("words"))
    items = items.withColumn("words", F.greatest(F.lit(0), F.least("words", most - F.col("running")))).where(F.col("words") > 0)
    return Mix(rows, items.select("place", "part", "nth", "doc_id", "source", "of", "epoch", "words", "size", "finish", "running"))


def mixed_documents(docs: DataFrame, **how) -> DataFrame:
    """docs as the mix has them: a row for each time that a document is taken, in no order that is kept.

    A document that is cut has its first words, with one blank between them; others have their whole text.
    Rows that are the same in doc_id, source and text are drawn as often as there are of them.
    """
    plan = mix(docs, **how).taken.groupBy("doc_id", "source", "of").agg(F.collect_list(F.struct("words", "size")).alias("__takes"))
    plan = plan.select(F.col("doc_id").alias("__doc"), F.col("source").alias("__source"), F.col("of").alias("__of"), "__takes")
    whole = docs.withColumn("__text", F.xxhash64(text_of())).dropDuplicates(["doc_id", "source", "__text"])
    same = F.col("doc_id").eqNullSafe(F.col("__doc")) & F.col("source").eqNullSafe(F.col("__source")) & (F.col("__text") == F.col("__of"))
    rows = whole.join(plan, same).withColumn("__take", F.explode("__takes"))
    cut = F.array_join(F.slice(F.regexp_extract_all("text", F.lit(WORD), F.lit(0)), F.lit(1), F.col("__take.words").cast("int")), " ")
    rows = rows.withColumn("text", F.when(F.col("__take.words") < F.col("__take.size"), cut).otherwise(F.col("text")))
    if "n_chars" in docs.columns:
        rows = rows.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType))
    return rows.select(*docs.columns)
