import pytest
from pyspark.sql import types as T

SCHEMA = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("lang", T.StringType()), T.StructField("source", T.StringType()), T.StructField("n_chars", T.LongType())])
#: Columns with names that operators might use for themselves.
CLASHING = ["words", "rank", "n", "key", "fp", "component_id", "severity", "digest", "row", "at", "copy", "score", "_u", "_n", "_key", "_parts", "_cdf", "cdf", "parts", "u", "own", "id", "nth", "th", "first", "root", "head", "node", "canon", "step", "passed", "stratum"]


@pytest.fixture(scope="session")
def docs(spark):
    """Rows (doc_id, text[, lang[, source]]) as a documents table; ``extra`` adds clashing columns."""

    def make(rows, extra=False):
        full = [(r[0], r[1], r[2] if len(r) > 2 else "en", r[3] if len(r) > 3 else "a", None if r[1] is None else len(r[1])) for r in rows]
        df = spark.createDataFrame(full, SCHEMA)
        if extra:
            for c in CLASHING:
                df = df.selectExpr("*", f"'other' AS `{c}`")
        return df

    return make


@pytest.fixture(scope="session")
def odd():
    """Nulls everywhere, empty and blank texts, a very long one, and rows that repeat."""
    long = " ".join(f"word{i % 977}x{i}" for i in range(30_000))
    return [(1, None), (2, ""), (3, "  \n\t "), (4, long), (5, "same text here for all"), (5, "same text here for all"), (6, "same text here for all"), (None, "no id at all"), (7, "only", None, None), (8, "ÄÖ ñandú 日本語 \x1c x\x85y  z")]
