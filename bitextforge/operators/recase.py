"""Recasing: most frequent form of a word, or the form most likely after the previous word; sentence starts are capitalised."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import shifted


def tokens(c: str = "text"):
    return F.regexp_extract_all(c, F.lit(r"\p{L}+|[^\s\p{L}]"), F.lit(0))


def train(seg: DataFrame) -> DataFrame:
    """(lc, prev_lc, form, n) of words inside a segment; the first word is left out, its case says nothing."""
    return seg.select(F.explode(shifted(tokens(), 2)).alias("x")).where(F.col("x.1").rlike(r"^\p{L}")).groupBy(F.lower("x.1").alias("lc"), F.lower("x.0").alias("prev_lc"), F.col("x.1").alias("form")).agg(F.count("*").alias("n"))


def unigram(model: DataFrame) -> DataFrame:
    """(lc, form): the most frequent form, ties to the smaller."""
    n = model.groupBy("lc", "form").agg(F.sum("n").alias("n"))
    return n.groupBy("lc").agg(F.min_by("form", F.struct(-F.col("n"), F.col("form"))).alias("form"))


def apply_unigram(seg: DataFrame, model: DataFrame, key: str = "seg_id", col: str = "tokens") -> DataFrame:
    """(key, tokens) with each lowercased token in its most frequent form and the first one capitalised."""
    t = seg.select(key, F.posexplode(col).alias("i", "lc")).join(unigram(model), "lc", "left")
    form = F.coalesce("form", "lc")
    put = F.when(F.col("i") == 0, F.concat(F.upper(F.substring(form, 1, 1)), F.substring(form, 2, 1_000_000))).otherwise(form)
    return t.select(key, F.struct("i", put.alias("f")).alias("x")).groupBy(key).agg(F.transform(F.array_sort(F.collect_list("x")), lambda x: x["f"]).alias("tokens"))


def apply_context(seg: DataFrame, model: DataFrame, key: str = "seg_id", col: str = "tokens") -> DataFrame:
    """(key, tokens): the form most likely after the previous word (by its lowercase), words of one form in that form.

    Tokens are joined to the forms of their word and these to the counts after the previous word, so
    no table is held by a task, whatever its size.
    """
    forms = model.groupBy("lc", "form").agg(F.sum("n").alias("total"))
    after = model.groupBy("lc", "form", F.col("prev_lc").alias("prev")).agg(F.sum("n").alias("n"))
    t = seg.select(key, F.posexplode(col).alias("i", "lc"), col).withColumn("prev", F.when(F.col("i") > 0, F.get(col, F.col("i") - 1)).otherwise("")).drop(col)
    seen = t.select("lc", "prev").distinct().join(forms, "lc").join(after, ["lc", "form", "prev"], "left")
    score = F.round(F.log(1 + 4 * F.coalesce("n", F.lit(0))) + F.log(1 + F.col("total")), 9)
    best = seen.groupBy("lc", "prev").agg(F.min_by("form", F.struct(-score, F.col("form"))).alias("form"))
    put = t.join(best, ["lc", "prev"], "left").withColumn("form", F.coalesce("form", "lc"))
    shown = F.when(F.col("i") == 0, F.concat(F.upper(F.substring("form", 1, 1)), F.substring("form", 2, 1_000_000))).otherwise(F.col("form"))
    made = put.groupBy(key).agg(F.transform(F.array_sort(F.collect_list(F.struct("i", shown.alias("f")))), lambda x: x["f"]).alias("_made"))
    return seg.select(key).join(made, key, "left").select(key, F.coalesce("_made", F.array().cast("array<string>")).alias("tokens"))
