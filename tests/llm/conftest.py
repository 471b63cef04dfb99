import pytest

LONG = " ".join(f"word{i % 977} and line\nbreak{i % 31}" for i in range(12_000))
ROWS = [
    (1, "The cat sat on the mat.\nIt was a very fine mat indeed.\nNobody asked the cat about it at all.", "en", "a"),
    (2, None, "en", "a"),
    (3, "", None, None),
    (4, LONG, "en", "b"),
    (5, "Same text here, again and again.", "en", "a"),
    (6, "Same text here, again and again.", "de", "b"),
    (7, "Same text here, again and again.", None, None),
    (7, "Same text here, again and again.", None, None),  # a repeated row
    (None, "A row without an id, like no other.", "en", "c"),
    (None, None, None, None),
    (8, " \t\n 123 !!! \n", "en", "a"),
    (9, "Grüße aus München, naïve façade: 日本語 \U0001f600 <|endoftext|> end", "de", "b"),
    (10, "x" * 5000, "en", "c"),
    (11, "one", "en", "b"),
]
#: Columns that operators use inside, in documents of their own.
CLASH = "size long, score double, fp long, row_key long, rk long, key long, n_lines long, spans string, bucket long, target double, start int, c0 string"


@pytest.fixture(scope="session")
def odd(spark):
    """Null in any column, empty and very long texts, ties, a repeated row, and extra columns with names that operators use."""
    extra = (1, 0.5, 2, 3, 4, 5, 6, "x", 7, 0.1, 8, "z")
    return spark.createDataFrame([(*r, None if r[1] is None else len(r[1]), *extra) for r in ROWS], f"doc_id long, text string, lang string, source string, n_chars long, {CLASH}").repartition(3)


@pytest.fixture(scope="session")
def none(odd):
    return odd.where("false")


@pytest.fixture(scope="session")
def docs(spark, small):
    return spark.read.parquet(f"{small}/documents.parquet")


def texts():
    return [(r[0], r[1]) for r in ROWS]


def key(r):
    return tuple((x is not None, x if x is not None else 0) if not isinstance(x, (list, dict)) else str(x) for x in r)
