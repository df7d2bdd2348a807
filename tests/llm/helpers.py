"""Fixtures that every operator gets: nulls, empty and long texts, repeated rows, clashing extra columns."""

from pyspark.sql import types as T

SCHEMA = T.StructType([
    T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("lang", T.StringType()),
    T.StructField("source", T.StringType()), T.StructField("n_chars", T.LongType()), T.StructField("kept", T.StringType()),
    T.StructField("host", T.LongType()), T.StructField("chunk", T.LongType()),
])


def docs(spark, texts, ids=None, source="s"):
    rows = [(i if ids is None else ids[i], t, "en", source, len(t or ""), "x", 7, 3) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, SCHEMA)


ODD = [None, "", " ", "\n\n", "one", "one two three", "a" * 5000, "one", "ÉTÉ İstanbul ΣΑΣ <|endoftext|> x<|startoftext|>y", "w1 w2 " * 3000, "tab\tsep\x1cnot\x85space　wide", "é don't we'll 12,345 $$$!!!"]
SF = "/root/testdata/sf0.001"
