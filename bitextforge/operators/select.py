"""Cross-entropy selection: matched sample, difference of two models, the N lowest, controls and recall."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import ngram

BINS = 4096
SMALL = 100_000


def draw(key: str, seed: str) -> Column:
    """Reproducible random order: md5 of seed and key."""
    return F.md5(F.concat(F.lit(seed), F.col(key).cast("string")).cast("binary"))


def lowest_n(df: DataFrame, by: str, n: int, tie: str, small: int = SMALL) -> DataFrame:
    """The n rows of smallest (by, tie). Small n: top-k per task. Large n: two scans.

    A histogram of at most ``BINS`` cells finds the cell with the n-th row; rows below it are kept
    outright and only rows inside the cell, refined while it is crowded, are ranked. No global sort.
    """
    if n <= 0:
        return df.limit(0)
    if n <= small:
        return df.orderBy(by, tie).limit(n)
    lo, hi, total = df.agg(F.min(by), F.max(by), F.count(by)).first()
    if total <= n:
        return df
    below = 0
    for _ in range(40):
        if not hi > lo:
            break
        cell = F.least(F.floor((F.col(by) - lo) / (hi - lo) * BINS), F.lit(BINS - 1))
        inside = df.where((F.col(by) >= lo) & (F.col(by) <= hi))
        counts = inside.groupBy(cell.alias("c")).agg(F.count("*").alias("n"), F.min(by).alias("lo"), F.max(by).alias("hi")).orderBy("c").collect()
        for r in counts:
            if below + r.n >= n:
                lo, hi, crowd = r.lo, r.hi, r.n
                break
            below += r.n
        if crowd <= small:
            break
    edge = df.where((F.col(by) >= lo) & (F.col(by) <= hi)).orderBy(by, tie).limit(n - below)
    return df.where(F.col(by) < lo).unionByName(edge)


def matched_sample(pool: DataFrame, n: int, key: str = "seg_id", seed: str = "s") -> DataFrame:
    """n rows by hash order."""
    return lowest_n(pool.withColumn("_draw", F.conv(F.substring(draw(key, seed), 1, 13), 16, 10).cast("double")), "_draw", n, key).drop("_draw")


def ced(pool: DataFrame, lm_in: dict, lm_out: dict, key: str = "seg_id") -> DataFrame:
    """(key, ced): cross-entropy under the in-domain model minus that under the general one; lower is closer.

    Both models score distinct events, and only a key and 96 bits of each event meet their scores: no model is joined to the pool.
    """
    ev = ngram.events(pool, lm_in["order"], key)
    told = lambda: (F.xxhash64("h", "t").alias("_x"), F.hash("t", "h").alias("_y"))
    both = ngram.probabilities(ngram.probabilities(ev.select("h", "t").distinct(), lm_in, "p_in"), lm_out, "p_out")
    gain = both.select(*told(), (F.log("p_out") - F.log("p_in")).alias("gain"))
    return ev.select(key, *told()).join(gain, ["_x", "_y"]).groupBy(key).agg((F.sum("gain") / F.count("*")).alias("ced"))


def ced_both_sides(pool: DataFrame, src_models: tuple, tgt_models: tuple, key: str = "pair_id", src: str = "src_tokens", tgt: str = "tgt_tokens") -> DataFrame:
    a = ced(pool.withColumn("tokens", F.col(src)), *src_models, key=key)
    b = ced(pool.withColumn("tokens", F.col(tgt)), *tgt_models, key=key).withColumnRenamed("ced", "other")
    return a.join(b, key).select(key, (F.col("ced") + F.col("other")).alias("ced"))


def recall_at(ranked: DataFrame, by: str, tie: str, label: str, shares: list[float]) -> DataFrame:
    """Share of the labelled rows among the lowest part of the ranking, for several parts."""
    total, good = ranked.agg(F.count("*"), F.count_if(F.col(label))).first()
    out = None
    for s in shares:
        n = int(total * s)
        r = lowest_n(ranked, by, n, tie).agg(F.lit(s).alias("share"), F.lit(n).cast("bigint").alias("n"), F.round(F.count_if(F.col(label)) / F.lit(max(good, 1)), 6).alias("recall"))
        out = r if out is None else out.unionByName(r)
    return out
