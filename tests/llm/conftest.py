import pytest


@pytest.fixture(autouse=True)
def workers(spark):
    from claimgraph.plans.workers import reach_workers

    reach_workers(spark)


CLASHING = ("x", "x", "x", "x", "x", "x", "x", "x", "x", "x", "x")
ODD = "doc_id long, text string, lang string, source string, n_chars long, size string, toxic string, _id string, id string, h string, score string, lang_pred string, word string, target string, docs string, u string"


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls, empty and long texts, repeated rows, ties and extra columns with the names that operators use inside."""
    text = "the quick brown fox jumps over the lazy dog and runs away from it all "
    rows = [(1, text * 5, "en", "a", 1), (1, text * 5, "en", "a", 1), (2, text * 5, "en", "b", 2), (3, None, None, None, None), (4, "", "de", "b", 0), (5, "  \n\t ", "de", "b", 0), (6, text * 20_000, "fr", None, 9), (7, "é 漢字 \U0001f600 ok", "fr", "c", 3), (None, "lost id", "en", "c", 3), (8, "word", "en", "c", 1)]
    return spark.createDataFrame([(*r, *CLASHING) for r in rows], ODD).repartition(3)


@pytest.fixture(scope="session")
def none(spark):
    return spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")
