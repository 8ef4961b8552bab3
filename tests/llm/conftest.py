import pytest

#: Nulls, empty and very long texts, ties, repeated rows, and columns whose names clash with the operators' own.
ODD = [
    (7, "one two three four five six", "x"),
    (3, None, "x"),
    (3, "", None),
    (9, "a", "x"),
    (9, "a", "x"),
    (None, "no id here but words enough to count", "y"),
    (1, "one two three four five six", "x"),
    (12, "   \n\t ", "x"),
    (20, "long " * 30000 + "\nend of it", "z"),
    (21, "Ünïcode 'tis don't <|endoftext|> we'll see   tabs\tand\r\nlines 12345 !!??", "z"),
]


@pytest.fixture(scope="session")
def odd(spark):
    rows = [(i, t, s, 1, 2, "k", 3) for i, t, s in ODD]
    return spark.createDataFrame(rows, "doc_id long, text string, source string, n int, start long, key string, fp int")


@pytest.fixture(scope="session")
def nothing(odd):
    return odd.limit(0)


@pytest.fixture(scope="session")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")
