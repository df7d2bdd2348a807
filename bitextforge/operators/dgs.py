"""Dictionary-guided segmentation in four steps, the greedy baselines, and affix lists.

Words of one dictionary split are taken as they are (1); they and the corpus train the morph model (2);
words of several splits take the likeliest (3); words outside the dictionary take the likeliest split into
a free stem and the dictionary's suffixes (4).
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schema import DEFAULTS
from . import mdl, paradigm
from .durable import durable


def classify(cands: DataFrame, vocab: DataFrame) -> DataFrame:
    """(word, n_cands, status): unique, homograph or unknown by the number of distinct morph sequences."""
    n = cands.groupBy("word").agg(F.countDistinct("morphs").alias("n_cands"))
    all_ = vocab.select("word").distinct().join(n, "word", "left").withColumn("n_cands", F.coalesce("n_cands", F.lit(0)))
    return all_.withColumn("status", F.when(F.col("n_cands") == 0, "unknown").when(F.col("n_cands") == 1, "unique").otherwise("homograph"))


def step_unique(cands: DataFrame, classes: DataFrame) -> DataFrame:
    return cands.join(classes.where("status = 'unique'").select("word"), "word", "left_semi").select("word", "morphs").distinct()


def scored_by_table(cands: DataFrame, costs: DataFrame, unknown_cost: float) -> DataFrame:
    """Candidates with ``score``: minus the sum of (morph, cost); morphs outside the table cost the constant plus one per character."""
    parts = cands.select("word", "morphs", F.explode("morphs").alias("morph"))
    c = parts.join(costs, "morph", "left").groupBy("word", "morphs").agg((-F.sum(F.coalesce("cost", F.lit(unknown_cost) + F.length("morph")))).alias("score"))
    return c


def scored_by_model(cands: DataFrame, model: mdl.Model) -> DataFrame:
    shared = cands.sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("double")
    def score(m: pd.Series) -> pd.Series:
        return m.map(lambda x: shared.value.score(list(x)))

    return cands.select("word", "morphs").distinct().withColumn("score", score("morphs"))


def best(scored: DataFrame) -> DataFrame:
    """The split of highest score per word; ties to fewer morphs, the longer stem, then the smaller split."""
    order = F.struct(-F.round("score", 9), F.size("morphs"), -F.length(F.col("morphs")[0]), F.col("morphs"))
    return scored.groupBy("word").agg(F.min_by("morphs", order).alias("morphs"))


def step_homograph(cands: DataFrame, classes: DataFrame, scorer) -> DataFrame:
    return best(scorer(cands.join(classes.where("status = 'homograph'").select("word"), "word", "left_semi")))


def step_unknown(classes: DataFrame, chains: DataFrame, scorer, chain: str = "linked") -> DataFrame:
    return best(scorer(paradigm.free_candidates(classes.where("status = 'unknown'"), chains, chain)))


def looked_up(vocab: DataFrame, stems: DataFrame, rules: DataFrame, max_depth: int = DEFAULTS.chain_depth) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(chains, candidates, classes) of the words, written once: what every strategy starts with, and reads several times."""
    chains = durable(paradigm.closure(rules, max_depth), "chains")
    cands = durable(paradigm.candidates(vocab, stems, chains), "candidates")
    return chains, cands, durable(classify(cands, vocab), "classes")


def fit(vocab: DataFrame, stems: DataFrame, rules: DataFrame, max_depth: int = DEFAULTS.chain_depth, chain: str = "linked", known: tuple[DataFrame, DataFrame, DataFrame] | None = None, **train) -> tuple[DataFrame, mdl.Model]:
    """(word, morphs, status) of every word of (word, n), and the morph model; ``known`` is what ``looked_up`` gave."""
    chains, cands, classes = known or looked_up(vocab, stems, rules, max_depth)
    one = step_unique(cands, classes)
    model = mdl.train(vocab, one, **train)
    scorer = lambda c: scored_by_model(c, model)
    parts = one.unionByName(step_homograph(cands, classes, scorer)).unionByName(step_unknown(classes, chains, scorer, chain))
    return parts.join(classes.select("word", "status"), "word"), model


def stem_frequency(vocab: DataFrame, cands: DataFrame, how: str = "headed") -> DataFrame:
    """(stem, freq): tokens of the words that could carry the stem, or tokens equal to it."""
    n = vocab.groupBy("word").agg(F.sum("n").alias("n"))
    if how == "surface":
        return n.select(F.col("word").alias("stem"), F.col("n").alias("freq"))
    return cands.select("word", "stem").distinct().join(n, "word").groupBy("stem").agg(F.sum("n").alias("freq"))


def greedy(vocab: DataFrame, stems: DataFrame, rules: DataFrame, prefer: str = "frequent_stem", stem_freq: str = "headed", max_depth: int = DEFAULTS.chain_depth, chain: str = "linked", known: tuple[DataFrame, DataFrame, DataFrame] | None = None) -> DataFrame:
    """(word, morphs, status) by the most frequent or the longest stem; unique words as in the guided method."""
    chains, cands, classes = known or looked_up(vocab, stems, rules, max_depth)
    free = paradigm.free_candidates(classes.where("status = 'unknown'"), chains, chain)
    every = cands.unionByName(free)
    if prefer == "frequent_stem":
        ranked = every.join(stem_frequency(vocab, every, stem_freq), "stem", "left").withColumn("freq", F.coalesce("freq", F.lit(0)))
        order = F.struct(-F.col("freq"), -F.length("stem"), F.col("morphs"))
    else:
        ranked, order = every, F.struct(-F.length("stem"), F.size("morphs"), F.col("morphs"))
    return ranked.groupBy("word").agg(F.min_by("morphs", order).alias("morphs")).join(classes.select("word", "status"), "word")


def affix_split(vocab: DataFrame, prefixes: list[str], suffixes: list[str]) -> DataFrame:
    """(word, morphs) by lists alone: the longest listed prefix and suffix that leave two letters or more."""
    spark = vocab.sparkSession
    tables = []
    for name, items in (("prefix", prefixes), ("suffix", suffixes)):
        tables.append(spark.createDataFrame([(x,) for x in sorted(set(items))], f"{name} string"))
    w = vocab.select("word").distinct()
    far = [max(map(len, x), default=0) for x in (prefixes, suffixes)]
    heads = w.select("word", F.explode(F.expr(f"sequence(1, greatest(least(length(word), {far[0]}), 1))")).alias("k")).select("word", F.expr("substring(word, 1, k)").alias("prefix")).join(F.broadcast(tables[0]), "prefix")
    tails = w.select("word", F.explode(F.expr(f"sequence(1, greatest(least(length(word), {far[1]}), 1))")).alias("k")).select("word", F.expr("right(word, k)").alias("suffix")).join(F.broadcast(tables[1]), "suffix")
    longest = lambda df, c: df.groupBy("word").agg(F.max_by(c, F.length(c)).alias(c))
    x = w.join(longest(heads.where("length(word) - length(prefix) >= 2"), "prefix"), "word", "left").withColumn("prefix", F.coalesce("prefix", F.lit("")))
    x = x.join(longest(tails.where("length(word) - length(suffix) >= 2"), "suffix"), "word", "left").withColumn("suffix", F.coalesce("suffix", F.lit("")))
    x = x.withColumn("suffix", F.when(F.expr("length(word) - length(prefix) - length(suffix) >= 2"), F.col("suffix")).otherwise(""))
    core = F.expr("substring(word, length(prefix) + 1, length(word) - length(prefix) - length(suffix))")
    return x.select("word", F.filter(F.array("prefix", core, "suffix"), lambda m: m != "").alias("morphs"))


def apply(seg: DataFrame, table: DataFrame, key: str = "seg_id", tokens: str = "tokens", limit: int = DEFAULTS.broadcast_rows) -> DataFrame:
    """(key, pieces): each token replaced by its morphs; tokens outside the table stay whole.

    Distinct words only are joined when the table is large: the join's key space is the vocabulary, and
    frequent words are salted over the tasks of the corpus side by the adaptive skew join.
    """
    t = table.select(F.col("word").alias("tok"), "morphs")
    side = F.broadcast(t) if table.limit(limit + 1).count() <= limit else t
    x = seg.select(key, F.posexplode(tokens).alias("i", "tok")).join(side, "tok", "left")
    put = x.select(key, F.struct("i", F.coalesce("morphs", F.array("tok")).alias("m")).alias("s"))
    return put.groupBy(key).agg(F.flatten(F.transform(F.array_sort(F.collect_list("s")), lambda s: s["m"])).alias("pieces"))


def strategies(vocab: DataFrame, stems: DataFrame, rules: DataFrame) -> dict[str, DataFrame]:
    """(word, morphs) of the three compared strategies before sub-words: nothing, greedy, guided."""
    w = vocab.select("word").distinct()
    return {"bpe": w.select("word", F.array("word").alias("morphs")), "greedy_bpe": greedy(vocab, stems, rules).select("word", "morphs"), "dgs_bpe": fit(vocab, stems, rules)[0].select("word", "morphs")}


