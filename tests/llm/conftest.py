import pytest

DOCS = "doc_id long, text string, lang string, source string, n_chars long"

#: Null, empty and blank texts, ties, repeated rows, clashing extra columns.
EDGES = [
    (0, None, None, None, None),
    (1, "", "en", "s", 0),
    (2, " \t\n ", None, "s", 4),
    (3, "one", "en", "s", 3),
    (4, "The same text, again and again.\nLine two.", "en", "s", 40),
    (5, "The same text, again and again.\nLine two.", "en", "s", 40),
    (5, "The same text, again and again.\nLine two.", "en", "s", 40),
    (6, "x" * 70_000, "en", "s", 70_000),
    (7, "é ü ß — ünïcode   nbsp 🙂 \r\n", "de", None, 10),
]


@pytest.fixture(scope="session")
def edges(spark):
    from pyspark.sql import functions as F

    df = spark.createDataFrame(EDGES, DOCS)
    for name in ("fp", "key", "node", "component", "media", "ids", "h", "lines"):
        df = df.withColumn(name, F.lit("clash"))
    return df


@pytest.fixture(scope="session")
def no_docs(spark):
    return spark.createDataFrame([], DOCS)


@pytest.fixture(scope="session")
def docs(spark):
    return spark.read.parquet("/root/testdata/sf0.001/documents.parquet")


def rows(df, *columns):
    return sorted((tuple(r) for r in (df.select(*columns) if columns else df).collect()), key=repr)
