import pytest


@pytest.fixture(scope="session")
def make(spark):
    """Documents from texts, with nulls, repeats and an extra column whose name clashes with results."""

    def build(texts, sources=None, ids=None, parts=2):
        rows = [(ids[i] if ids else i, t, "en", sources[i] if sources else f"src{i % 3}", None if t is None else len(t), i) for i, t in enumerate(texts)]
        return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, kept long").repartition(parts)

    return build


ODD = [None, "", " \t\n\x0b\x0c\r", "one", "a b c d", "a b c d", "naïve café 東京 🙂 ok", "x" * 3000, ("word " * 400).strip(), "tie tie", "line\nline\n\nline", "  nbsp wide"]


@pytest.fixture
def odd(make):
    return make(ODD)
