import os
import sys

import pytest
from pyspark.sql import SparkSession

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__)))))


@pytest.fixture(scope="session")
def spark():
    made = SparkSession.builder.master("local[4]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "4").config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "4g").getOrCreate()
    made.sparkContext.setLogLevel("ERROR")
    yield made


@pytest.fixture(scope="session")
def rows():
    """Documents of the smallest table, and rows that are hard to handle: (doc_id, text, lang, source)."""
    import pyarrow.parquet as pq

    t = pq.read_table("/root/testdata/sf0.001/documents.parquet").to_pylist()
    out = [(r["doc_id"], r["text"], r["lang"], r["source"]) for r in t]
    long = " ".join(f"w{i % 977}x{i % 13}" for i in range(30_000))
    same = "one two three four five six seven eight nine ten " * 6
    hard = [None, "", " \t\n ", "x", "A b", "\n\n\n", long, long + " end", same, same, "É" * 30 + " ÀB ß\x00 z", "MIT License mit license, Apache\nLicense general public licensed general public license",
            "password: token: abcdefgh1 Token=='x' api_key = \"ABCDEFGH12\" secret:'short' AKIA1234567890ABCD é" + "0123456789abcdef" * 3, "key em space\x85nel\xa0nbsp", "<|endoftext|>It's we'll ÅÅ İ ΑΣ",
            "#*$ %&| <> !!! " * 20, "-----BEGIN RSA PRIVATE KEY----- ghp_" + "a1" * 20]
    out += [(9000 + i, x, "en", "src0") for i, x in enumerate(hard)]
    out += [(9000, "same id again", None, None), (9100, same, "en", None), (None, "no id here at all", None, "src1"), (9100, same, "en", None)]
    return out


@pytest.fixture(scope="session")
def docs(spark, rows):
    """The rows as a frame with further columns whose names operators use inside."""
    schema = "doc_id long, text string, lang string, source string, words int, size string, key int, row string, component int, cls string"
    frame = spark.createDataFrame([(*r, 1, "s", 2, "r", 3, "c") for r in rows], schema)
    return frame.repartition(3)
