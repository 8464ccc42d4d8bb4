import pytest

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"
#: Names that operators use inside.
CLASHES = ["key", "spans", "size", "target", "fp", "part", "block", "uid", "rep", "tokens", "hashes", "at", "id", "v", "norm", "rule", "host", "score", "is_file", "license", "t", "k", "y"]


@pytest.fixture(scope="session")
def documents(spark):
    def make(rows):
        """Rows of (doc_id, text[, source]) as documents with columns whose names clash."""
        full = [(r[0], r[1], "en", r[2] if len(r) > 2 else "s", None) for r in rows]
        frame = spark.createDataFrame(full, DOCS)
        return frame.selectExpr("*", *[f"'x' as `{c}`" for c in CLASHES])

    return make


@pytest.fixture(scope="session")
def odd(documents):
    """Nulls, empty, very long, repeated and tied rows."""
    long = "lorem ipsum dolor sit amet " * 20_000
    return documents([(None, None, None), (1, None), (2, ""), (3, long), (4, "a b c d e f g"), (4, "a b c d e f g"), (5, "a b c d e f g", None), (None, "tail"), (6, " \n\t ")])
