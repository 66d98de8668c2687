"""From raw documents to packed sequences: five stages, each by an operator of scc_engine.llm.

A stage takes (spark, docs, sf_dir) and returns a DataFrame, which is written and read again as the next one's docs.
All but the last return the columns of documents; the last returns the pieces of packed sequences.

Edge cases, for every stage: a null text counts as empty and stays so, or becomes empty in line_dedup; a null source is a source; rows of one doc_id
are rows of their own until near_dedup, which keeps a repeated row once; mixing may repeat a document; an empty table gives an empty one; further
columns pass through all stages but the last, whatever their names."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from scc_engine.llm import line_dedup, mixing, near_dedup, packing, toxicity
from scc_engine.llm.common import read, stage


def _with_text(docs: DataFrame, changed: DataFrame) -> DataFrame:
    """changed, its text being new, with the columns of docs."""
    if "n_chars" in docs.columns:
        changed = changed.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType))
    return changed.select(*docs.columns)


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Without the documents that the model rejects; it learns from labels that aren't held out."""
    return toxicity.train(docs, read(spark, sf_dir, "labels")).keep(docs)


def drop_common_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Without lines that many documents share. A document that loses all its lines stays, with an empty text."""
    return _with_text(docs, line_dedup.drop_common(docs))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each component of near duplicates."""
    return near_dedup.keep_one(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The sources' mix: a row for each time that a document is taken."""
    return mixing.mixed_documents(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents, packed."""
    from scc_engine import _tokenizer_assets

    return packing.pack_documents(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_common_lines),
    ("near_dedup", drop_near_duplicates),
    ("mixing", mix_sources),
    ("packing", pack_sequences),
]

#: A learnt model and a tokenizer are beyond SQL; tests hold the stages against plain Python.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    for name, step in STAGES[:-1]:
        docs = stage(step(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
