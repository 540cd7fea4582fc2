import duckdb
import pytest

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="session")
def docs_rows():
    return duckdb.sql(f"SELECT doc_id, text FROM '{SF}/documents.parquet' ORDER BY doc_id").fetchall()


@pytest.fixture(scope="session")
def con():
    c = duckdb.connect()
    for t in ("documents", "conversations", "embeddings", "labels", "benchmark"):
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


ODD_TEXTS = [
    (1, None),
    (2, ""),
    (3, "   \t\n"),
    (4, "one"),
    (5, "one two"),
    (6, "the same words are here and the same words are there for all of us to see today"),
    (7, "the same words are here and the same words are there for all of us to see today"),
    (8, "word " * 30_000),
    (9, "x" * 60_000),
    (10, "é中\U0001f600  \x0b tab\there <|endoftext|> " * 20),
    (6, "the same words are here and the same words are there for all of us to see today"),
    (None, "a row without an id but with quite a few words so that it has some windows too"),
]


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls, empty, very long and repeated texts, and columns that clash with the operators' own."""
    rows = [(i, t, "en", "s", None, 7, "clash", 1) for i, t in ODD_TEXTS]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, n_tokens int, component_id string, shard int")


@pytest.fixture(scope="session")
def none(odd):
    return odd.where("false")
