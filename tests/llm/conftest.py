import pytest


@pytest.fixture(scope="session")
def docs_of(spark):
    """Rows (doc_id, text[, lang, source]) to a table, with columns that clash with names the operators use."""

    def make(texts, langs=None, source="src1"):
        rows = [(i, t, langs[i] if langs else "en", source, 0, 99, "x") for i, t in enumerate(texts)]
        return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, n_words long, key string")

    return make


@pytest.fixture(scope="session")
def odd_texts():
    long = " ".join(f"w{i % 977} v{i}" for i in range(20_000))
    return [None, "", "   \n\t ", "a", "one two three", "x" * 50_000, long, long, "ä ö ü ß 漢字 かな", "a  b\x0bc\x0cd\re", "rep eat " * 300, "line\nline\nline\n"]
