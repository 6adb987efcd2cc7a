import pytest

DOC = "doc_id long, text string, lang string, source string, n_chars long, size string, score string, id string, block int, count int, n int, __y int"
BENCH = "one two three four five six seven eight nine ten eleven twelve"


def messy_rows():
    base = "The quick brown fox jumps over the lazy dog near the river bank today and then sleeps well"
    texts = {
        1: base, 2: base, 3: base + " again", 4: None, 5: "", 6: "   \n\t ", 7: "short text", 8: "x" * 30000,
        9: "word " * 8000, 10: f"before {BENCH} after", 11: f"see me@mail.com or 10.0.0.1 now {BENCH}", 12: "été ñandú größe 中文 текст", 13: base.upper(),
    }
    rows = [(i, t, "en" if i % 2 else None, None if i == 3 else "s", len(t) if t is not None else None, "a", "b", "c", 0, 1, 2, 3) for i, t in texts.items()]
    return rows + [rows[0], (None, base, None, None, None, None, None, None, None, None, None, None)]


@pytest.fixture(scope="session")
def messy(spark):
    return spark.createDataFrame(messy_rows(), DOC)


@pytest.fixture(scope="session")
def nothing(spark):
    return spark.createDataFrame([], DOC)


@pytest.fixture(scope="session")
def bench(spark):
    return spark.createDataFrame([(1, BENCH), (2, "short text"), (3, None), (None, "fox jumps"), (4, "...")], "item_id long, text string")


@pytest.fixture(scope="session")
def labels(spark):
    return spark.createDataFrame([(i, i % 2, int(i % 5 == 0)) for i in range(1, 13)] + [(None, 1, 1), (3, None, None)], "doc_id long, quality int, toxic int")
