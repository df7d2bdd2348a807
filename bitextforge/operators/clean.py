"""Shallow and aggressive cleaning: every rule in one projection, then one shuffle to deduplicate."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import rules
from ..functions.text import tokenize
from ..schema import DEFAULTS, Defaults, require_columns


def dedup(bt: DataFrame, on: tuple[str, ...] = ("src", "tgt"), key: str = "pair_id", mode: str = "exact") -> DataFrame:
    """The row of smallest key of each group of equal sides.

    Only a 128-bit digest and the key are shuffled, pre-aggregated per task; rows come back by a semi-join on the key.
    """
    norm = (lambda c: F.regexp_replace(F.trim(F.lower(F.coalesce(c, F.lit("")))), r"\s+", " ")) if mode == "normalised" else (lambda c: F.coalesce(c, F.lit("")))
    digest = F.md5(F.concat_ws("\x1f", *(norm(F.col(c)) for c in on)))
    keep = bt.select(digest.alias("h"), F.col(key).alias("k")).groupBy("h").agg(F.min("k").alias(key))
    # the digest is part of the join, so another text under the same key goes with its own group
    return bt.join(keep, bt[key].eqNullSafe(keep[key]) & (digest == keep["h"]), "left_semi")


def shallow_rules(d: Defaults = DEFAULTS, src: str = "src", tgt: str = "tgt", detected: tuple[Column, Column] | None = None, langs: tuple[str, str] = ("src_lang", "tgt_lang")) -> dict[str, Column]:
    s, t = F.col("src_tokens"), F.col("tgt_tokens")
    out = {
        "alpha": rules.low_alpha(src, d.alpha_share) | rules.low_alpha(tgt, d.alpha_share),
        "short": rules.too_short(s, d.min_tokens) | rules.too_short(t, d.min_tokens),
        "long": rules.too_long(s, d.max_tokens) | rules.too_long(t, d.max_tokens),
        "similar": rules.similar_sides(src, tgt, d.side_distance),
    }
    if detected:
        out["language"] = rules.wrong_language(detected[0], langs[0]) | rules.wrong_language(detected[1], langs[1])
    return out


def aggressive_rules(d: Defaults = DEFAULTS, src: str = "src", tgt: str = "tgt") -> dict[str, Column]:
    s, t = F.col(src), F.col(tgt)
    return shallow_rules(d, src, tgt) | {
        "encoding": rules.encoding_error(s) | rules.encoding_error(t),
        "ratio": rules.length_ratio("src_tokens", "tgt_tokens", d.length_ratio),
    } | {k: f(s, t) for k, f in rules.EXTRA.items()}


def flag(bt: DataFrame, named: dict[str, Column], src: str = "src", tgt: str = "tgt") -> DataFrame:
    """Adds ``fired``: the names of the rules a pair breaks. Tokens are made once."""
    require_columns(bt, src, tgt)
    toks = bt.withColumn("src_tokens", tokenize(src)).withColumn("tgt_tokens", tokenize(tgt))
    fired = F.filter(F.array(*(F.when(c, F.lit(k)) for k, c in named.items())), lambda x: x.isNotNull())
    return toks.withColumn("fired", fired).drop("src_tokens", "tgt_tokens")


def unflagged(bt: DataFrame, named: dict[str, Column], src: str = "src", tgt: str = "tgt") -> DataFrame:
    """Pairs for which ``flag`` names no rule; the edit distance, which grows with the square of a line, is for those that break no other one."""
    require_columns(bt, src, tgt)
    toks = bt.withColumn("src_tokens", tokenize(src)).withColumn("tgt_tokens", tokenize(tgt))
    kept = [~F.coalesce(named[k], F.lit(False)) for k in sorted(named, key=lambda k: k == "similar")]
    return toks.where(reduce(lambda a, b: a & b, kept)).drop("src_tokens", "tgt_tokens")


def shallow(bt: DataFrame, d: Defaults = DEFAULTS, order: str = "rules_first", detected=None) -> DataFrame:
    """Pairs that break no shallow rule, once each; pairs marked ``exempt`` pass rules and deduplication."""
    free = bt.where("exempt") if "exempt" in bt.columns else None
    work = bt.where("not exempt") if free is not None else bt
    work = dedup(work) if order == "dedup_first" else work
    work = unflagged(work, shallow_rules(d, detected=detected))
    work = work if order == "dedup_first" else dedup(work)
    return work.unionByName(free) if free is not None else work


def aggressive(bt: DataFrame, d: Defaults = DEFAULTS, model=None, threshold: float = 0.5) -> DataFrame:
    """Deduplicate, apply the rule superset, then the misalignment classifier on the survivors."""
    left = unflagged(dedup(bt), aggressive_rules(d))
    return model.keep(left, threshold) if model is not None else left


def rule_counts(flagged: DataFrame, by: list[str]) -> DataFrame:
    """Pairs per group and rule that fired."""
    return flagged.select(*by, F.explode("fired").alias("rule")).groupBy(*by, "rule").agg(F.count("*").alias("n"))
