"""SQL surface: views of segments and bitext, inlined SQL functions, Arrow functions and a table function."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.text import TOKEN
from .operators import bpe


def register(spark: SparkSession, segments: DataFrame | None = None, bitext: DataFrame | None = None) -> None:
    """Functions bf_tokenize, bf_alpha_share, bf_side_similarity, bf_ngrams and the given views."""
    token = TOKEN.replace("\\", "\\\\")
    spark.sql(f"create or replace temporary function bf_tokenize(t string) returns array<string> return regexp_extract_all(coalesce(t, ''), '{token}', 0)")
    spark.sql("create or replace temporary function bf_alpha_share(t string) returns double return case when length(coalesce(t, '')) = 0 then 0.0D else length(regexp_replace(t, '[^\\\\p{L}]', '')) / length(t) end")
    spark.sql("create or replace temporary function bf_side_similarity(a string, b string) returns double return 1 - levenshtein(coalesce(a, ''), coalesce(b, '')) / greatest(length(coalesce(a, '')), length(coalesce(b, '')), 1)")
    spark.sql("create or replace temporary function bf_ngrams(t array<string>, n int) returns array<string> return case when size(t) < n then array() else transform(sequence(1, size(t) - n + 1), i -> array_join(slice(t, i, n), ' ')) end")
    if segments is not None:
        segments.createOrReplaceTempView("segments")
    if bitext is not None:
        bitext.createOrReplaceTempView("bitext")


def register_segment(spark: SparkSession, table: dict[str, list[str]], name: str = "bf_segment") -> None:
    """Word to its morphs through a bounded table (a fitted segmentation's head)."""
    shared = spark.sparkContext.broadcast(table)

    @F.pandas_udf("array<string>")
    def run(words: pd.Series) -> pd.Series:
        return words.map(lambda w: shared.value.get(w, [w]))

    spark.udf.register(name, run)


def register_bpe(spark: SparkSession, model: DataFrame, name: str = "bf_bpe") -> None:
    ranks = {(r.left, r.right): r["rank"] for r in model.collect()}
    shared = spark.sparkContext.broadcast(ranks)

    @F.pandas_udf("array<string>")
    def run(words: pd.Series) -> pd.Series:
        return words.map(lambda w: bpe.apply_local(w, shared.value))

    spark.udf.register(name, run)


def register_candidates(spark: SparkSession, stems: dict[str, list[str]], chains: list[tuple[str, str, list[str]]], name: str = "bf_candidates") -> None:
    """Table function (word) -> (stem, morphs): dictionary splits of one word, for lateral joins. Both tables are bounded model metadata."""
    table = (stems, chains)

    @F.udtf(returnType="stem string, morphs string")
    class Candidates:
        def eval(self, word: str):
            listed, paths = table
            if word in listed:
                yield word, word
            for root, ending, chain in paths:
                stem = word[: len(word) - len(ending)]
                if word.endswith(ending) and root in listed.get(stem, ()):
                    yield stem, "+".join([stem, *chain])

    spark.udtf.register(name, Candidates)
