import pytest

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def docs_of(spark):
    """Documents from (doc_id, text, lang) or (doc_id, text), with columns that clash with inner names."""

    def make(rows, clash=False):
        full = [(r[0], r[1], r[2] if len(r) > 2 else "en", "s", len(r[1] or "")) for r in rows]
        df = spark.createDataFrame(full, DOCS)
        if clash:
            for c in ("id", "data", "n", "kept", "token", "tokens", "sig", "region", "label", "ranges", "bucket", "best", "len", "votes"):
                df = df.selectExpr("*", f"'x' AS `{c}`")
        return df

    return make
