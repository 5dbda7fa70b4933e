import zlib

import pandas as pd
import pytest


@pytest.fixture(scope="session")
def docs_pdf():
    return pd.read_parquet("/root/testdata/sf0.01/documents.parquet")


@pytest.fixture(scope="session")
def labels_pdf():
    return pd.read_parquet("/root/testdata/sf0.01/labels.parquet")


@pytest.fixture(scope="session")
def held():
    return lambda i, n, r: zlib.crc32(str(i).encode()) % n == r


#: doc_id, text: null, empty, white space, repeated rows, very long, odd characters; extra columns with names used inside.
ODD = [(1, None), (2, ""), (3, " \n\t"), (4, "one"), (5, "same text here for two rows"), (5, "same text here for two rows"), (6, "long " * 40_000), (7, "é　\x00😀 ▁ a  b\r\n"), (None, "no id")]


@pytest.fixture()
def odd(spark):
    return spark.createDataFrame([(*r, "x", 7, "src", "en") for r in ODD], "doc_id long, text string, h string, n int, source string, lang string")


@pytest.fixture()
def none(odd):
    return odd.where("false")
