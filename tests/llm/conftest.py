import pytest


@pytest.fixture(scope="session")
def frame(spark):
    """Documents from (doc_id, text[, lang, source]) rows."""

    def make(rows, extra=False):
        full = [(*r, *[None] * (4 - len(r)), None) for r in rows]
        df = spark.createDataFrame(full, "doc_id long, text string, lang string, source string, n_chars long")
        if extra:
            # columns that operators use names of
            for c in ("mark", "size", "word", "n", "sid", "row", "score", "_doc_id_", "held_out", "_doc_id", "_Mark", "_rows", "_source", "_times", "_time", "_letters", "_told"):
                df = df.selectExpr("*", f"'x' AS `{c}`")
        return df

    return make
