"""Corpus resolution, union, language-pair choice and hold-out removal."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import ngrams, words

LIST_ITEMS = 2_000


def resolve_catalogue(cat: DataFrame, site_priority: list[str], deny: list[str] = ()) -> DataFrame:
    """One row per corpus: the site that comes first in ``site_priority`` (unlisted sites last), then the newest edition.

    ``deny`` lists LIKE patterns of sites whose corpora are too noisy.
    """
    for pattern in deny:
        cat = cat.where(~F.col("site").like(pattern))
    rank = F.lit(len(site_priority))
    for k in range(len(site_priority) - 1, -1, -1):
        rank = F.when(F.col("site").startswith(site_priority[k]), k).otherwise(rank)
    best = cat.withColumn("rank", rank).groupBy("corpus").agg(F.min_by(F.struct("site", "edition", "path"), F.struct("rank", -F.col("edition"), "path")).alias("x"))
    return best.select("corpus", "x.site", "x.edition", "x.path")


def union_corpora(*dfs: DataFrame, exempt: tuple[str, ...] = ()) -> DataFrame:
    """Union by name; corpora listed in ``exempt`` are marked to bypass cleaning."""
    both = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), dfs)
    return both.withColumn("exempt", F.coalesce(F.col("source").isin(list(exempt)), F.lit(False)))


def relevant_pairs(pairs: list[tuple[str, str]], goal: tuple[str, str], published: set[tuple[str, str]] | None = None) -> list[tuple[str, str]]:
    """Pairs that share the source or the target side with the goal and for which data exists."""
    return [p for p in pairs if (p[0] == goal[0] or p[1] == goal[1]) and (published is None or p in published)]


def drop_by_id(seg: DataFrame, held: DataFrame, key: str) -> DataFrame:
    return seg.join(held.select(key).distinct(), key, "left_anti")


def _containing(seg: DataFrame, talk: str, items: list[str]) -> DataFrame:
    """Ids of the talks with one of the texts; the list travels as a literal."""
    listed = F.array(*map(F.lit, items))
    return seg.where(F.exists(listed, lambda x: F.contains(F.col("text"), x))).select(talk)


def talks_with(seg: DataFrame, held: DataFrame, talk: str = "doc_id", mode: str = "contains", n: int = 8, min_hits: int = 1) -> DataFrame:
    """Ids of the talks that hold held-out text.

    ``exact``: an equal segment. ``contains``: a held-out text inside a segment; a held-out set of
    counted small size travels as a literal list, so the talk text is scanned once without a join.
    ``ngram``: at least ``min_hits`` distinct shared word n-grams.
    """
    if mode == "exact":
        return seg.join(held.select("text").distinct(), "text", "left_semi").select(talk).distinct()
    if mode == "contains":
        texts = held.select("text").where("text is not null and text <> ''").distinct()
        few = texts.limit(LIST_ITEMS + 1).count() <= LIST_ITEMS
        # texts too short for an inner run of words are looked for as they are, a bounded list at a time
        listed = texts if few else texts.where(F.size(words("text")) < 8)
        found, block = seg.select(talk).limit(0), []
        for r in listed.orderBy("text").toLocalIterator():
            block.append(r[0])
            if len(block) == LIST_ITEMS:
                found, block = found.union(_containing(seg, talk, block)), []
        found = (found.union(_containing(seg, talk, block)) if block else found).distinct()
        if few:
            return found
        # a verbatim passage brings its inner words along unbroken: join on an inner run of them, then check
        run = F.array_join(F.slice(words("text"), 2, 6), " ")
        keyed = held.where(F.size(words("text")) >= 8).select(F.col("text").alias("held_text"), run.alias("g"))
        return seg.select(talk, "text", F.explode(ngrams(words("text"), 6)).alias("g")).join(keyed, "g").where(F.contains("text", "held_text")).select(talk).union(found).distinct()
    grams = held.select(F.explode(ngrams(words("text"), n)).alias("g")).distinct()
    own = seg.select(talk, F.explode(ngrams(words("text"), n)).alias("g"))
    return own.join(grams, "g", "left_semi").groupBy(talk).agg(F.countDistinct("g").alias("hits")).where(F.col("hits") >= min_hits).select(talk)


def drop_by_content(seg: DataFrame, held: DataFrame, talk: str = "doc_id", **how) -> tuple[DataFrame, DataFrame]:
    """Whole talks that hold held-out text go: (kept, ids of the removed)."""
    gone = talks_with(seg, held, talk, **how)
    return seg.join(gone, talk, "left_anti"), gone


def funnel(stages: dict[str, DataFrame], by: str) -> DataFrame:
    """Rows per group after each stage, and the share kept of the first stage."""
    parts = [df.groupBy(by).agg(F.count("*").alias("n")).select(F.col(by).alias("grp"), F.lit(k).alias("step"), F.lit(name).alias("stage"), "n") for k, (name, df) in enumerate(stages.items())]
    every = reduce(DataFrame.unionByName, parts)
    first = F.first_value("n").over(Window.partitionBy("grp").orderBy("step").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    return every.select(F.col("grp").alias("pair"), "stage", "n", F.round(F.col("n") / first, 6).alias("kept_share"))
