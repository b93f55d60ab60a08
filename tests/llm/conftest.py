import re

import pytest

from tests.conftest import SMALL

SPACE = r"[\x20\x09-\x0D]+"
DOC = "doc_id long, text string, lang string, source string, n_chars long, `size` string, part string"


def words(text):
    return [w for w in re.split(SPACE, text or "") if w]


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls in every column, empty and blank texts, ties, repeated rows, a long text, columns with clashing names."""
    long = " ".join(f"word{i % 977} line{i % 13}" for i in range(9000))
    rows = [(1, None, "en", "a"), (2, "", None, None), (3, " \n\t ", "en", "a"), (4, "one two", "en", "b"), (4, "one two", "en", "b"), (5, "onetwo", None, "b"), (None, "one  two", "en", None), (None, None, None, None), (7, long, "de", "c"), (8, long + " x", "de", "c"), (9, "été <|endoftext|> don't, É!? ½", "fr", "a"), (10, "zero-width​ 　 wide", "ja", "é")]
    return spark.createDataFrame([(*r, 0, "x", "y") for r in rows], DOC)


@pytest.fixture(scope="session")
def none(spark):
    return spark.createDataFrame([], DOC)


@pytest.fixture(scope="session")
def documents(spark):
    return spark.read.parquet(f"{SMALL}/documents.parquet")
