"""Repeated rows, nulls and columns whose names are the operators' own."""

from collections import Counter

from pyspark.sql import functions as F

import corpus_pipeline
from scc_engine.llm import language_model, line_dedup, packing, toxicity
from scc_engine.llm.queries import tokenizer_path

LINE = "this line stands in three documents"


def test_line_dedup_beside_columns_of_its_own_names(make):
    docs = make([f"{LINE}\nown {i}" for i in range(4)]).withColumns({c: F.lit("mine") for c in ("kept_text", "n_lines", "n_dropped")})
    changed = line_dedup.drop_common(docs)
    assert changed.columns == docs.columns
    rows = sorted(changed.collect(), key=lambda r: r.doc_id)
    assert [r.text for r in rows] == ["own 0", "own 1", "own 2", f"{LINE}\nown 3"] and {r.kept_text for r in rows} == {"mine"}
    assert sorted((r.n_dropped, r.kept_text) for r in line_dedup.line_dedup(docs).collect())[0] == (0, f"{LINE}\nown 3")


def test_toxicity_of_repeated_documents(spark, make):
    texts = [(i % 300, "vile word" if i % 300 % 3 == 0 else f"kind word{i % 300 % 7}") for i in range(900)]
    labels = spark.createDataFrame([(i, int(i % 3 == 0)) for i in range(300)], "doc_id bigint, toxic int")
    once = toxicity.train(make(texts[:300]), labels)
    again = toxicity.train(make(texts).withColumn("toxic", F.lit("clash")).withColumn("features", F.lit("clash")), labels)
    assert once.bias == again.bias and (once.index == again.index).all() and (once.weight == again.weight).all()


def test_language_model_of_repeated_rows(make):
    rows = language_model.language_scores(make([(4, "a b c"), (4, "a b c"), (5, "a")]), own_words=4).collect()
    assert Counter((r.doc_id, r.n_tokens, r.n_known) for r in rows) == {(4, 4, 4): 2, (5, 2, 2): 1} and {r.train_tokens for r in rows} == {10}


def test_pack_passes_columns_through(make):
    pieces = packing.tokenise(make(["a b", "a b", None]), tokenizer_path()).withColumns({c: F.lit("mine") for c in ("n", "first", "times", "sequence", "rank")})
    rows = packing.pack(pieces).collect()
    assert len(rows) == 3 and {r.sequence_id for r in rows} == {0} and {r["n"] + r["rank"] for r in rows} == {"minemine"}


def test_pipeline_on_nulls_and_repeated_rows(spark, small, make):
    long = " ".join(f"w{i}" for i in range(60))
    docs = make([(0, None), (1, long), (1, long), (2, long + " end"), (3, ""), (None, "x y z")], {0: None, 3: None}).select("doc_id", "text", "lang", "source", "n_chars")
    for name, step in corpus_pipeline.STAGES[:-1]:
        docs = spark.createDataFrame(step(spark, docs, small).collect(), docs.schema)
        ids = Counter(r.doc_id for r in docs.collect())
        if name == "line_dedup":
            assert ids == {0: 1, 1: 2, 2: 1, 3: 1, None: 1}
        if name == "near_dedup":
            assert ids == {0: 1, 1: 1, 3: 1, None: 1}
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, small).collect()
    assert Counter(r.doc_id for r in packed) == Counter(r.doc_id for r in docs.collect())
