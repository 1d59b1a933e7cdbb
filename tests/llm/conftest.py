import pytest

DOC_SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, id long, size long, rk long, v long, n long, key string, host string, score double, items string, word string, path string, block long, p double, u long"

LOREM = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon phi chi psi omega"


def _row(doc_id, text, lang="en", source="a"):
    return (doc_id, text, lang, source, None if text is None else len(text), 7, 8, 9, 10, 11, "k", "h", 0.5, "i", "w", "p", 3, 0.1, 4)


@pytest.fixture
def odd_docs(spark):
    """Nulls, empty and very long texts, repeated rows, ties, clashing names."""
    rows = [
        _row(1, None), _row(2, ""), _row(3, LOREM), _row(3, LOREM), _row(4, LOREM + " extra"), _row(None, LOREM), _row(None, None, None, None), _row(5, (LOREM + "\n") * 20000), _row(6, "one"), _row(7, "one"),
        _row(8, "   \t\n "), _row(9, "12345 67 !!"), _row(10, "der die das und ist nicht ein", "de", None), _row(11, "\x00é中\U0001f600 İ", None, "b"),
    ]
    return spark.createDataFrame(rows, DOC_SCHEMA)


@pytest.fixture
def no_docs(spark):
    return spark.createDataFrame([], DOC_SCHEMA)
