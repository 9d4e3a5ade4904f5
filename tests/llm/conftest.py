import pytest
from pyspark.sql import functions as F

LONG = "palabra larga de prueba " * 30_000
ODD = [
    (1, "Plain text with a few words.\nAnd a second line here.", "en", "a", 10),
    (2, None, "en", "a", None),
    (3, "", None, None, 0),
    (4, "   \n\t\n  ", "de", "b", 5),
    (None, "A row without an id, but with words in it.", "en", "b", 7),
    (5, "x", "fr", "c", 1),
    (6, "ÄÖ 漢字 😀 ▁ \x00 \x1c é <|endoftext|> <s> ﬁ", "de", "c", 9),
    (7, LONG, "es", "c", len(LONG)),
    (8, "w" * 70_000, "en", "d", 70_000),
    (9, "Plain text with a few words.\nAnd a second line here.", "en", "a", 10),
    (9, "Plain text with a few words.\nAnd a second line here.", "en", "a", 10),
]
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
CLASHES = ("ids", "decoded", "d", "h", "p", "fp", "score", "lang_pred", "secrets", "n_secrets", "length", "rank", "salt", "piece", "n_bytes", "bits", "cell", "depth", "component_id", "n_lines", "n_deleted", "runs", "kept", "media")


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls in any column, empty and very long texts, repeated rows, and extra columns with the operators' own names."""
    df = spark.createDataFrame(ODD, SCHEMA)
    return df.withColumns({c: F.lit("clash") for c in CLASHES})


@pytest.fixture(scope="session")
def empty(odd):
    return odd.where("false")
