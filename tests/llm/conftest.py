import pytest

pytest.importorskip("axiscube.llm")

SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint"


@pytest.fixture(scope="session")
def make(spark):
    """A documents table of texts, ids from 0, or of (id, text) pairs."""

    def build(texts):
        pairs = [t if isinstance(t, tuple) else (i, t) for i, t in enumerate(texts)]
        return spark.createDataFrame([(i, t, "en", f"src{(i or 0) % 3}", len(t or "")) for i, t in pairs], SCHEMA)

    return build


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls in any column, empty and long texts, repeated rows, and columns of names that operators add."""
    long = "word " * 30_000
    rows = [
        (None, "a b c d", None, None, None),
        (1, None, "en", None, 0),
        (2, "", None, "src1", 0),
        (3, " \t\r\n ", "en", "src1", 5),
        (4, long, "en", "src1", len(long)),
        (5, "a b c d", "en", "src1", 7),
        (5, "a b c d", "en", "src1", 7),
        (6, "é ü 漢字   x", "fr", "src2", 9),
        (7, "\x00 null byte <|im_end|>", "fr", "src2", 9),
    ]
    df = spark.createDataFrame(rows, SCHEMA)
    from pyspark.sql import functions as F

    clash = ["n_lines", "n_dropped", "fingerprint", "component_id", "n_words", "n_hit", "items", "matches", "n_tokens", "epochs", "take_tokens", "media", "payload", "feature", "secrets", "toxic_score", "toxic_spans", "quality_score", "n_bytes", "_gone", "_twice", "_domain", "_lang", "_source", "_h", "_m", "_doc", "_text", "_id", "cut", "room", "h", "m", "doc", "id", "domain", "_lines", "_out", "count", "node", "first"]
    return df.withColumns({c: F.lit("old") for c in clash})


@pytest.fixture(scope="session")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)
