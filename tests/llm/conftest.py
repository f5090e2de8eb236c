import pytest

LONG = "word " * 30_000 + "end"
ROWS = [
    (1, "The quick brown fox jumps over the lazy dog.\nA second line of words here.", "en"),
    (2, "The quick brown fox jumps over the lazy dog.\nA second line of words here.", "en"),
    (3, None, None),
    (4, "", "en"),
    (5, " \t\n ", None),
    (6, "1234 5678 !!!", "fr"),
    (7, "Le renard brun saute par-dessus le chien paresseux et dort sous un arbre.", "fr"),
    (7, "Le renard brun saute par-dessus le chien paresseux et dort sous un arbre.", "fr"),
    (8, LONG, "en"),
    (9, "x", None),
    (10, "été à l'école 中文字 🙂 ▁ mark", "fr"),
    (None, "row without an id but with a few words", "en"),
]
#: Further columns whose names clash with those the operators use inside.
EXTRA = "source string, n_chars long, score double, n long, t string, start long, `key` string, offset long, spans string, _id string, bands string, copy string, piece string"


@pytest.fixture(scope="session")
def edge(spark):
    schema = f"doc_id long, text string, lang string, {EXTRA}"
    return spark.createDataFrame([(i, t, lang, "s", len(t or ""), 0.5, 1, "t", 0, "k", 0, "s", "i", "b", "c", "p") for i, t, lang in ROWS], schema)


@pytest.fixture(scope="session")
def nothing(edge):
    return edge.limit(0)
