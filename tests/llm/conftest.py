import pytest


@pytest.fixture()
def docs_of(spark):
    """Documents from (doc_id, text, ...) rows, by default with the other columns filled in."""

    def make(rows, extra="lang string, source string, n_chars bigint"):
        full = [(i, t, "en", "src0", len(t) if t is not None else None) for i, t in rows]
        return spark.createDataFrame(full, "doc_id bigint, text string, " + extra)

    return make


#: Nulls in any column, empty and odd texts, ties and repeated rows.
ODD = [(1, None), (2, ""), (None, "words without an id"), (3, "\x00\x1f"), (4, "  \t\n "), (5, "a"), (5, "a"), (7, "日本語 テキスト 🙂"), (8, "x " * 3000), (9, "A"), (10, "é" * 500), (None, None)]


@pytest.fixture()
def odd():
    return ODD
