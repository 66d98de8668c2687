"""Lines that stand in many documents: exploded, normalised, hashed and counted by document; those over a
threshold are dropped, but for the last document that holds them, and the rest is put together by position."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from scc_engine.llm.common import BLANKS, lower_ascii, stage, text_of


def line_key(line: Column) -> Column:
    return lower_ascii(F.btrim(line, F.lit(BLANKS)))


def _without_common(docs: DataFrame, min_documents: int, min_chars: int) -> DataFrame:
    """docs, a null text being empty, with __kept, __n_lines and __n_dropped."""
    own = docs.select("doc_id", text_of().alias("text")).withColumn("of", F.xxhash64("text"))
    lines = own.select("doc_id", "of", F.posexplode(F.split("text", "\n", -1)).alias("pos", "line")).withColumn("key", line_key(F.col("line")))
    lines = lines.where(F.char_length("key") >= min_chars)
    lines = stage(lines.select("doc_id", "of", "pos", F.xxhash64("key").alias("h1"), F.xxhash64(F.lit(1), "key").alias("h2")), "lines")
    common = lines.groupBy("h1", "h2").agg(F.countDistinct("doc_id").alias("n"), F.max("doc_id").alias("last"))
    common = stage(common.where(F.col("n") >= min_documents).select("h1", "h2", "last"), "common-lines")
    gone = lines.join(common, ["h1", "h2"]).where(~F.col("doc_id").eqNullSafe(F.col("last")))
    gone = gone.groupBy("doc_id", "of").agg(F.collect_set("pos").alias("gone"))
    gone = gone.select(F.col("doc_id").alias("__doc"), F.col("of").alias("__of"), F.col("gone").alias("__gone"))
    whole = docs.withColumn("text", text_of())
    joined = whole.join(gone, whole["doc_id"].eqNullSafe(F.col("__doc")) & (F.xxhash64(whole["text"]) == F.col("__of")), "left")
    parts = F.split("text", "\n", -1)
    joined = joined.withColumn("__lines", F.when(F.col("__gone").isNotNull(), parts))
    left = F.array_except(F.sequence(F.lit(0), F.size("__lines") - 1), F.col("__gone"))
    kept = F.array_join(F.transform(left, lambda i: F.col("__lines")[i]), "\n")
    return (
        joined.withColumn("__kept", F.when(F.col("__gone").isNull(), F.col("text")).otherwise(kept))
        .withColumn("__n_lines", F.size(F.split("text", "\n", -1)).cast("long"))
        .withColumn("__n_dropped", F.when(F.col("__gone").isNull(), F.lit(0)).otherwise(F.size("__gone")).cast("long"))
        .drop("__doc", "__of", "__gone", "__lines")
    )


def line_dedup(docs: DataFrame, min_documents: int = 3, min_chars: int = 20) -> DataFrame:
    """docs, each with n_lines, n_dropped and kept_text in place of text.

    A line's key is the line without white space at its ends and with A-Z in lower case. Keys of at least
    min_chars code points that stand in at least min_documents different doc_ids lose all their lines but
    those of the largest doc_id that holds them.

    Edge cases: a null or empty text is one empty line; a null doc_id is no document of its own and is never the
    largest; rows with the same doc_id are one document, each row keeping a text of its own; an empty table gives
    no rows; other columns pass through, but for any that have the names of the three new ones.
    """
    new = {"kept_text": "__kept", "n_lines": "__n_lines", "n_dropped": "__n_dropped"}
    rows = _without_common(docs, min_documents, min_chars)
    return rows.select(*[c for c in docs.columns if c != "text" and c not in new], *[F.col(own).alias(name) for name, own in new.items()])


def drop_common(docs: DataFrame, min_documents: int = 3, min_chars: int = 20) -> DataFrame:
    """docs with the texts that line_dedup() leaves; all other columns pass through, whatever their names."""
    rows = _without_common(docs, min_documents, min_chars)
    return rows.select(*[F.col("__kept").alias(c) if c == "text" else F.col(c) for c in docs.columns])
