"""Word n-gram models with interpolated Witten-Bell smoothing (Kneser-Ney and add-k as variants), and cross-entropy."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import shifted

START, END = "<s>", "</s>"


def events(seg: DataFrame, order: int, key: str = "seg_id", tokens: str = "tokens") -> DataFrame:
    """(key, h, t): each token and the end mark with its full history of order-1 tokens (joined by blanks)."""
    padded = F.concat(F.array_repeat(F.lit(START), order - 1), tokens, F.array(F.lit(END)))
    made = seg.select(key, padded.alias("p"))
    one = made.select(key, F.explode(shifted("p", order)).alias("x"))
    return one.select(key, F.concat_ws(" ", *(F.col("x")[str(k)] for k in range(order - 1))).alias("h"), F.col("x")[str(order - 1)].alias("t"))


def shorten(h):
    """The history without its oldest token."""
    return F.when(F.instr(h, " ") > 0, F.regexp_replace(h, r"^\S+ ", "")).otherwise(F.lit(""))


def train(seg: DataFrame, order: int = 2, smoothing: str = "witten_bell", key: str = "seg_id", k: float = 0.5) -> dict[str, DataFrame]:
    """Count tables per order: ``n<i>`` (h, t, n), ``h<i>`` (h, total, kinds); ``v`` one row with the vocabulary size.

    Only counts are kept; a probability is formed where it is asked for.
    """
    full = events(seg, order, key).groupBy("h", "t").agg(F.count("*").alias("n"))
    tables: dict = {"order": order, "smoothing": smoothing, "k": k}
    level = full
    for i in range(order, 0, -1):
        tables[f"n{i}"] = level
        tables[f"h{i}"] = level.groupBy("h").agg(F.sum("n").alias("total"), F.count("*").alias("kinds"))
        if i > 1:
            counted = F.count("*") if smoothing == "kneser_ney" else F.sum("n")
            level = level.groupBy(shorten(F.col("h")).alias("h"), "t").agg(counted.cast("bigint").alias("n"))
    tables["v"] = level.agg(F.count("*").alias("v"))
    return tables


def probabilities(asked: DataFrame, lm: dict, name: str = "p") -> DataFrame:
    """Adds ``name`` = p(t | h) to distinct (h, t) rows; unseen histories back off fully, the floor is uniform."""
    v = lm["v"].withColumn("one", F.lit(1))
    out = asked.withColumn("one", F.lit(1)).join(F.broadcast(v), "one").withColumn(name, 1.0 / (F.col("v") + 1)).drop("one", "v")
    order, d = lm["order"], 0.75
    for i in range(1, order + 1):
        h = reduce(lambda x, _: shorten(x), range(order - i), F.col("h"))
        n = lm[f"n{i}"].select(F.col("h").alias("_h"), F.col("t"), "n")
        t = lm[f"h{i}"].select(F.col("h").alias("_h"), "total", "kinds")
        out = out.withColumn("_h", h).join(n, ["_h", "t"], "left").join(t, "_h", "left").drop("_h")
        c, total, kinds = (F.coalesce(x, F.lit(0)) for x in ("n", "total", "kinds"))
        if lm["smoothing"] == "witten_bell":
            p = (c + kinds * F.col(name)) / (total + kinds)
        elif lm["smoothing"] == "kneser_ney":
            p = (F.greatest(c - d, F.lit(0.0)) + d * kinds * F.col(name)) / total
        else:
            p = (c + F.lit(lm["k"]) * F.col(name)) / (total + F.lit(lm["k"]))
        out = out.withColumn(name, F.when(total > 0, p).otherwise(F.col(name))).drop("n", "total", "kinds")
    return out


def cross_entropy(seg: DataFrame, lm: dict, key: str = "seg_id", name: str = "ce") -> DataFrame:
    """(key, name): mean negative log-likelihood per token, the end mark included, in nats.

    Distinct events are scored once and joined back, so frequent n-grams cost one row per task before the join.
    """
    ev = events(seg, lm["order"], key).groupBy(key, "h", "t").agg(F.count("*").alias("m"))
    scored = probabilities(ev, lm)
    return scored.groupBy(key).agg((-F.sum(F.col("m") * F.log("p")) / F.sum("m")).alias(name))


def perplexity(seg: DataFrame, lm: dict, key: str = "seg_id") -> DataFrame:
    ev = events(seg, lm["order"], key).groupBy("h", "t").agg(F.count("*").alias("m"))
    return probabilities(ev, lm).agg(F.exp(-F.sum(F.col("m") * F.log("p")) / F.sum("m")).alias("perplexity"), F.sum("m").alias("tokens"))
