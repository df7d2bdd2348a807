"""The three compared preparations of bitext: plain sub-words, greedy paradigms first, dictionary-guided first."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import tokenize
from ..schema import DEFAULTS, LR
from . import bpe, dgs


def split_table(strategy: str, vocab: DataFrame, stems: DataFrame, rules: DataFrame, known: tuple[DataFrame, DataFrame, DataFrame] | None = None, **train) -> DataFrame:
    """(word, morphs) of the low-resource words under ``bpe``, ``greedy_bpe``, ``longest_bpe`` or ``dgs_bpe``; ``known`` as of ``dgs.looked_up``."""
    if strategy == "bpe":
        return vocab.select("word").distinct().select("word", F.array("word").alias("morphs"))
    if strategy in ("greedy_bpe", "longest_bpe"):
        return dgs.greedy(vocab, stems, rules, "frequent_stem" if strategy == "greedy_bpe" else "longest_stem", known=known).select("word", "morphs")
    return dgs.fit(vocab, stems, rules, known=known, **train)[0].select("word", "morphs")


def units(sides: list[tuple[DataFrame, str, bool]], table: DataFrame) -> DataFrame:
    """(unit, n) over all sides (frame, text column, is it low-resource); low-resource words count as their morphs.

    Words are counted before they are split, so the table is joined to the vocabulary and not to the corpus.
    """
    out = None
    for df, col, is_lr in sides:
        n = df.select(F.explode(tokenize(F.lower(col))).alias("word")).groupBy("word").agg(F.count("*").alias("n"))
        if is_lr:
            n = n.join(table, "word", "left").select(F.explode(F.coalesce("morphs", F.array("word"))).alias("word"), "n")
        out = n if out is None else out.unionByName(n)
    return out.groupBy(F.col("word").alias("unit")).agg(F.sum("n").alias("n"))


def pieces_of_words(vocab: DataFrame, table: DataFrame | None, segmented: DataFrame) -> DataFrame:
    """(word, pieces): the word's morphs (itself without a table), each cut into its sub-words."""
    m = vocab.select("word").distinct()
    m = m.join(table, "word", "left").withColumn("morphs", F.coalesce("morphs", F.array("word"))) if table is not None else m.withColumn("morphs", F.array("word"))
    x = m.select("word", F.posexplode("morphs").alias("i", "unit")).join(segmented, "unit", "left")
    s = x.select("word", F.struct("i", F.coalesce("pieces", F.array("unit")).alias("p")).alias("s"))
    return s.groupBy("word").agg(F.flatten(F.transform(F.array_sort(F.collect_list("s")), lambda y: y["p"])).alias("morphs"))


def prepare(bt: DataFrame, strategy: str, stems: DataFrame, rules: DataFrame, merges: int = DEFAULTS.merges, key: str = "pair_id", **train) -> DataFrame:
    """Bitext with ``src`` and ``tgt`` as rendered sub-words; one merge model is learned over both sides, after splitting."""
    lr_col, other = ("src", "tgt") if bt.where(F.col("src_lang") == LR).limit(1).count() else ("tgt", "src")
    words = lambda c: bt.select(F.explode(tokenize(F.lower(c))).alias("word"))
    vocab = words(lr_col).groupBy("word").agg(F.count("*").alias("n"))
    table = split_table(strategy, vocab.where(F.col("word").rlike(r"^\p{L}")), stems, rules, **train)
    all_units = units([(bt, lr_col, True), (bt, other, False)], table)
    segmented = bpe.segment_units(all_units, bpe.learn(all_units, merges))
    out = bt
    for col, t in ((lr_col, table), (other, None)):
        per_word = pieces_of_words(words(col), t, segmented).select("word", bpe.render("morphs").alias("p"))
        toks = bt.select(key, F.posexplode(tokenize(F.lower(col))).alias("i", "word")).join(per_word, "word", "left")
        made = toks.groupBy(key).agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("i", F.coalesce("p", "word").alias("p")))), lambda y: y["p"]), " ").alias(f"_{col}"))
        out = out.join(made, key, "left").withColumn(col, F.coalesce(f"_{col}", F.lit(""))).drop(f"_{col}")
    return out
