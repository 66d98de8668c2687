import pytest

SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint"


@pytest.fixture
def make(spark):
    """make(texts) or make([(doc_id, text), ...]): a documents table, with columns whose names clash with the operators' own."""

    def build(rows, sources=None):
        rows = [r if isinstance(r, tuple) else (i, r) for i, r in enumerate(rows)]
        full = [(i, t, "en", (sources or {}).get(i, "src0"), len(t) if t is not None else None) for i, t in rows]
        frame = spark.createDataFrame(full, SCHEMA)
        for name in ("n", "key", "size", "digest", "score", "line", "pos", "keep_id", "words", "rank"):
            frame = frame.selectExpr("*", f"'clash' AS {name}")
        return frame

    return build


@pytest.fixture(scope="session")
def small(spark):
    """The smallest given tables' folder."""
    return "/root/testdata/sf0.001"
