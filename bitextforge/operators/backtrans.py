"""Back-translation through a pluggable translator: helper-language sources become synthetic low-resource sources of real English."""

from __future__ import annotations

import subprocess
from typing import Protocol

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import tokenize
from .durable import durable
from .lexicon import NULL


class Translator(Protocol):
    """Translates a batch of segments; instances are pickled to the workers."""

    def translate(self, texts: list[str]) -> list[str]: ...


class Lexical:
    """Word-by-word best translation of a pruned lexicon.

    A lexicon of up to ``most`` source words, counted, travels to the tasks; a larger one is joined by word.
    """

    def __init__(self, lexicon: DataFrame, most: int = 1_000_000):
        self.best = durable(lexicon.where(F.col("s") != NULL).groupBy("s").agg(F.min_by("t", F.struct(-F.round("p", 9), F.col("t"))).alias("t")), "best")
        self.table = {r.s: r.t for r in self.best.toLocalIterator()} if self.best.limit(most + 1).count() <= most else None

    def __getstate__(self):
        return {"table": self.table}

    def translate(self, texts: list[str]) -> list[str]:
        return [" ".join(self.table.get(w, w) for w in t.split()) for t in texts]


class Ensemble(Lexical):
    """Average of several lexicons' distributions, then the best word."""

    def __init__(self, *lexicons: DataFrame, most: int = 1_000_000):
        both = None
        for x in lexicons:
            both = x if both is None else both.unionByName(x)
        mean = both.groupBy("s", "t").agg((F.sum("p") / len(lexicons)).alias("p"))
        super().__init__(mean, most)


class External:
    """A command that reads one segment a line and writes one translation a line."""

    def __init__(self, command: list[str], timeout: int = 3600):
        self.command, self.timeout = command, timeout

    def translate(self, texts: list[str]) -> list[str]:
        flat = "\n".join(" ".join(t.split()) for t in texts)
        out = subprocess.run(self.command, input=flat + "\n", capture_output=True, text=True, timeout=self.timeout, check=True).stdout.split("\n")[: len(texts)]
        if len(out) != len(texts):
            raise ValueError("the translator gave another number of lines")
        return out


def translate_by_join(df: DataFrame, best: DataFrame, col: str, out: str) -> DataFrame:
    """Adds ``out``: each blank-separated word replaced by its best translation (s, t), for lexicons too large for a task."""
    rows = durable(df.withColumn("_row", F.monotonically_increasing_id()), "untranslated")
    toks = rows.select("_row", F.posexplode(F.filter(F.split(F.coalesce(F.col(col), F.lit("")), r"\s+"), lambda x: x != "")).alias("i", "s"))
    put = toks.join(best, "s", "left").groupBy("_row").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("i", F.coalesce("t", "s").alias("t")))), lambda x: x["t"]), " ").alias("_made"))
    return rows.join(put, "_row", "left").withColumn(out, F.coalesce("_made", F.lit(""))).drop("_row", "_made")


def translate(df: DataFrame, translator: Translator, col: str, out: str) -> DataFrame:
    """Adds ``out``; map-only unless a lexicon is too large, the other columns travel along."""
    if isinstance(translator, Lexical) and translator.table is None:
        return translate_by_join(df, translator.best, col, out)
    shared = df.sparkSession.sparkContext.broadcast(translator)

    @F.pandas_udf("string")
    def run(texts: pd.Series) -> pd.Series:
        return pd.Series(shared.value.translate([t or "" for t in texts]))

    return df.withColumn(out, run(F.col(col)))


def run(helper_en: DataFrame, selected: DataFrame, translator: Translator, lr: str = "es", tgt: str = "en", pivot: bool = True) -> DataFrame:
    """In-domain helper-English pairs and the selected ones, with synthetic low-resource sources; English is real.

    The helper side is translated; without ``pivot`` the English side is, by a translator out of English.
    """
    both = helper_en.unionByName(selected, allowMissingColumns=True).withColumn("src", F.array_join(tokenize(F.lower("src" if pivot else "tgt")), " "))
    return translate(both, translator, "src", "src").withColumn("src_lang", F.lit(lr)).withColumn("tgt_lang", F.lit(tgt)).withColumn("origin", F.lit("backtranslated"))


def sizes(in_domain: int, steps: list[int]) -> list[int]:
    """Back-translated rows per step: none, or the in-domain pairs and the k closest."""
    return [0 if k == 0 else in_domain + k for k in steps]
