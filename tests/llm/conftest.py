import pytest

EXTRA = "lang string, n long, sid long, key long, row long, w long, kind string, score double, part long, hits string, component long, quality_score double, quality_label int, doc long, component_id string"


@pytest.fixture
def documents(spark):
    """documents from (doc_id, text) pairs, with further columns whose names clash with inner ones."""

    def make(pairs, parts=3):
        df = spark.createDataFrame([(i, t, "en", 1, 2, 3, 4, 5, "k", 0.5, 6, "h", 7, 0.5, 1, 9, "m") for i, t in pairs], "doc_id long, text string, " + EXTRA)
        return df.repartition(parts)

    return make


@pytest.fixture
def awkward():
    """Nulls, empty and blank texts, repeats, a shared id, a long text and a long word."""
    long = " ".join(f"word{i % 701} of{i % 53}" for i in range(20_000))
    return [(1, None), (2, ""), (3, " \t\n"), (None, "one two three four five six"), (4, "one two three four five six"), (4, "one two three four five six"), (5, "one two"), (6, "ONE two"), (7, long), (8, long), (9, "x" * 300_000), (10, "é ß İ   日本 one"), (5, "another text under the same number, that is longer than fifty bytes in all")]
