"""Language detection by character n-grams with a reliability test, and by stop words."""

from __future__ import annotations

import math
from collections import Counter
from itertools import repeat

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import ngrams, words
from ..schema import DEFAULTS
from .durable import durable

ORDERS = (1, 2, 3, 4)


def grams(text: str, orders=ORDERS):
    low = " ".join(text.lower().split())
    for n in orders:
        for i in range(len(low) - n + 1):
            yield low[i : i + n]


def _normal():
    return F.regexp_replace(F.trim(F.lower("text")), r"\s+", " ")


def _char_grams(orders: tuple[int, ...]):
    chars = F.split(_normal(), "")
    return F.flatten(F.array(*(ngrams(F.filter(chars, lambda c: c != ""), n, "") for n in orders)))


def _windows(text: str, n: int):
    return text if n == 1 else map("".join, zip(*(text[k:] for k in range(n))))


def _counted(orders: tuple[int, ...], most: int = 2_000_000):
    """Counts (gram, lang, n) of a task's texts, given out whenever there are over ``most``."""

    def rows(counts):
        flat = [(g, lang, n) for lang, c in counts.items() for g, n in c.items()]
        return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*flat) if flat else ((), (), ()), (pa.string(), pa.string(), pa.int64()))], ["gram", "lang", "n"])

    def run(batches):
        counts: dict = {}
        for b in batches:
            for lang, text in zip(b["lang"].to_pylist(), b["text"].to_pylist()):
                c = counts.setdefault(lang, Counter())
                for n in orders:
                    c.update(_windows(text or "", n))
            if sum(map(len, counts.values())) > most:
                yield rows(counts)
                counts = {}
        yield rows(counts)

    return run


def train(seg: DataFrame, orders: tuple[int, ...] = ORDERS, min_n: int = 1) -> DataFrame:
    """(gram, lang, n): n-gram counts of labelled segments; grams rarer than ``min_n`` over all languages are left out."""
    made = seg.select("lang", _normal().alias("text")).mapInArrow(_counted(tuple(orders)), "gram string, lang string, n bigint")
    c = made.groupBy("gram", "lang").agg(F.sum("n").alias("n"))
    if min_n > 1:
        c = c.join(c.groupBy("gram").agg(F.sum("n").alias("all")).where(F.col("all") >= min_n).select("gram"), "gram", "left_semi")
    return c


class Detector:
    """Add-one naive Bayes over n-grams; a model of more than ``MOST`` grams, counted, is refused: prune it or use ``detect_by_join``."""

    MOST = 2_000_000

    def __init__(self, model: DataFrame, orders: tuple[int, ...] = ORDERS, margin: float = DEFAULTS.langid_margin, letters: int = DEFAULTS.langid_letters):
        self.orders, self.margin, self.letters = orders, margin, letters
        model = durable(model, "langid")  # read three times
        totals = {r.lang: r.n for r in model.groupBy("lang").agg(F.sum("n").alias("n")).collect()}
        types = model.select("gram").distinct().count()
        if types > self.MOST:
            raise ValueError(f"{types} n-grams are too many for a task: train with a higher min_n or use detect_by_join")
        self.langs = sorted(totals)
        wide = model.groupBy("gram").pivot("lang", self.langs).agg(F.first("n")).fillna(0)
        self.floor = [-math.log(totals[x] + types) for x in self.langs]
        self.table: dict[str, int] = {}  # gram to its row of logarithms; row 0 is of unknown grams
        logs = [[0.0] * len(self.langs)]
        for r in wide.toLocalIterator():
            self.table[r[0]] = len(logs)
            logs.append([math.log(n + 1) for n in r[1:]])
        self.logs = np.array(logs).reshape(len(logs), len(self.langs))

    def many(self, texts) -> list[tuple]:
        """Verdicts of texts; equal texts are judged once."""
        known: dict = {}
        for t in texts:
            if t not in known:
                known[t] = self.one(t)
        return [known[t] for t in texts]

    def one(self, text: str | None) -> tuple:
        low = " ".join((text or "").lower().split())
        seen = sum(max(len(low) - n + 1, 0) for n in self.orders)
        if not seen or not self.langs:
            return (None, 0.0, 0.0, False)
        find, found = self.table.get, []
        for n in self.orders:
            found += map(find, _windows(low, n), repeat(0))
        total = np.ones(len(found)) @ self.logs[np.array(found)]
        score = [float(s + seen * f) for s, f in zip(total, self.floor)]
        order = sorted(range(len(score)), key=lambda i: (-score[i], i))
        gap = score[order[0]] - score[order[1]] if len(order) > 1 else math.inf
        p = 1 / sum(math.exp(max(s - score[order[0]], -700)) for s in score)
        enough = sum(c.isalpha() for c in text) >= self.letters
        return (self.langs[order[0]], p, float(gap), bool(gap >= self.margin and enough))


VERDICT = "lang string, p double, margin double, reliable boolean"


def detect(df: DataFrame, detector: Detector, col: str = "text", out: str = "detected") -> DataFrame:
    """Adds the struct (lang, p, margin, reliable)."""
    shared = df.sparkSession.sparkContext.broadcast(detector)

    @F.pandas_udf(VERDICT)
    def run(texts: pd.Series) -> pd.DataFrame:
        return pd.DataFrame(shared.value.many(texts), columns=["lang", "p", "margin", "reliable"])

    return df.withColumn(out, run(F.col(col)))


def detect_by_join(seg: DataFrame, model: DataFrame, orders: tuple[int, ...], key: str = "seg_id") -> DataFrame:
    """(key, lang, score): the same verdict as joins and sums, for models too large to broadcast and for SQL checks."""
    totals = model.groupBy("lang").agg(F.sum("n").alias("total"))
    types = model.agg(F.countDistinct("gram").alias("types"))
    asked = seg.select(key, F.explode(_char_grams(orders)).alias("gram")).groupBy(key, "gram").agg(F.count("*").alias("m"))
    one = F.lit(1).alias("one")
    floor = totals.select("*", one).join(F.broadcast(types.select("*", one)), "one").select("lang", F.log(F.col("total") + F.col("types")).alias("floor"))
    per = asked.groupBy(key).agg(F.sum("m").alias("seen"))
    hit = asked.join(model, "gram").groupBy(key, "lang").agg(F.sum(F.col("m") * F.log(F.col("n") + 1)).alias("got"))
    base = per.select(key, "seen", F.explode(F.array(*(F.lit(r.lang) for r in totals.select("lang").orderBy("lang").collect()))).alias("lang")).join(F.broadcast(floor), "lang")
    score = base.join(hit, [key, "lang"], "left").select(key, "lang", F.round(F.coalesce("got", F.lit(0.0)) - F.col("seen") * F.col("floor"), 6).alias("score"))
    return score.groupBy(key).agg(F.min_by(F.struct("lang", "score"), F.struct(-F.col("score"), F.col("lang"))).alias("x")).select(key, "x.lang", "x.score")


STOPWORDS = 40


def stopword_lists(seg: DataFrame, top: int = STOPWORDS) -> dict[str, list[str]]:
    """The commonest words of each language."""
    n = seg.select("lang", F.explode(words("text")).alias("w")).groupBy("lang", "w").agg(F.count("*").alias("n"))
    r = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "w"))
    out: dict[str, list[str]] = {}
    for x in n.withColumn("r", r).where(F.col("r") <= top).orderBy("lang", "r").collect():
        out.setdefault(x.lang, []).append(x.w)
    return out


def detect_stopwords(df: DataFrame, lists: dict[str, list[str]], col: str = "text", out: str = "lang_guess") -> DataFrame:
    """The language with most distinct stop words in the text; none without any; ties to the first code."""
    hits = [F.struct(F.size(F.array_intersect(words(col), F.array(*map(F.lit, v)))).alias("n"), F.lit(k).alias("k")) for k, v in sorted(lists.items())]
    top = F.reduce(F.array(*hits), F.struct(F.lit(0).alias("n"), F.lit(None).cast("string").alias("k")), lambda a, x: F.when(x["n"] > a["n"], x).otherwise(a))
    return df.withColumn(out, top["k"])
