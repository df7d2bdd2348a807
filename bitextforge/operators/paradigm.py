"""Inflection paradigms: affix files, closure of suffix chains, generation, analysis of observed words."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schema import DEFAULTS
from .durable import durable

_HEAD = re.compile(r"^SFX\s+(\S+)\s+[YN]\s+\d+\s*$")
_RULE = re.compile(r"^SFX\s+(\S+)\s+(\S+)\s+([^\s/]+)(?:/(\S+))?(?:\s+(\S+))?")
RULES = "paradigm string, strip string, suffix string, cond string, next_paradigm string"
STEMS = "stem string, paradigm string"


def parse_affix(lines: list[str], flag: str = "char") -> list[tuple]:
    """Suffix rules of an affix file: strip, suffix, condition, and continuation flags. Prefix rules and tags are ignored.

    ``flag`` is how continuation flags are written: one character each, ``num`` (comma-separated numbers) or ``long`` (two characters).
    """
    out = []
    for line in lines:
        if _HEAD.match(line):
            continue
        if m := _RULE.match(line):
            name, strip, suffix, more, cond = m.groups()
            strip, suffix = ("" if x == "0" else x for x in (strip, suffix))
            for nxt in split_flags(more, flag) or [None]:
                out.append((name, strip, suffix, cond or ".", nxt))
    return out


def split_flags(flags: str | None, flag: str) -> list[str]:
    if not flags:
        return []
    if flag == "num":
        return flags.split(",")
    step = 2 if flag == "long" else 1
    return [flags[i : i + step] for i in range(0, len(flags), step)]


def read_affix(spark: SparkSession, aff: str, dic: str) -> tuple[DataFrame, DataFrame]:
    """(stems, rules) of a spell checker's affix and word files; the word file is read in parallel."""
    lines = [r[0] for r in spark.read.text(aff).collect()]
    kind = next((x.split()[1] for x in lines if x.startswith("FLAG ")), "char")
    rules = spark.createDataFrame(parse_affix(lines, kind), RULES)
    words = spark.read.text(dic).where(~F.col("value").rlike(r"^\d+$") & (F.col("value") != ""))
    entry = F.split(F.regexp_extract("value", r"^(\S+)", 1), "/")
    flags = F.coalesce(F.get(entry, F.lit(1)), F.lit(""))
    parts = F.split(flags, ",") if kind == "num" else F.regexp_extract_all(flags, F.lit(".." if kind == "long" else "."), F.lit(0))
    stems = words.select(entry[0].alias("stem"), F.explode_outer(parts).alias("paradigm"))
    return stems.withColumn("paradigm", F.coalesce("paradigm", F.lit(""))).distinct(), rules


def closure(rules: DataFrame, max_depth: int = DEFAULTS.chain_depth) -> DataFrame:
    """(root, chain, strips, conds, ending, depth): every path of suffix rules from a paradigm; cycles end at ``max_depth``.

    A chain may stop after any suffix. ``ending`` is the surface it leaves when no later rule strips more than it added.
    """
    r = rules.select("paradigm", "strip", "suffix", "cond", "next_paradigm")
    level = r.select(F.col("paradigm").alias("root"), F.array("suffix").alias("chain"), F.array("strip").alias("strips"), F.array("cond").alias("conds"), F.col("suffix").alias("ending"), F.col("next_paradigm").alias("at"), F.lit(1).alias("depth"))
    every, out = level, [level]
    for k in range(2, max_depth + 1):
        nxt = level.where("at is not null").join(r, F.col("at") == F.col("paradigm"))
        fits = F.length("ending") >= F.length("strip")
        level = durable(nxt.where(fits & F.expr("endswith(ending, strip)")).select(
            "root", F.concat("chain", F.array("suffix")).alias("chain"), F.concat("strips", F.array("strip")).alias("strips"), F.concat("conds", F.array("cond")).alias("conds"),
            F.concat(F.expr("substring(ending, 1, length(ending) - length(strip))"), "suffix").alias("ending"), F.col("next_paradigm").alias("at"), F.lit(k).alias("depth")), "closure")
        if level.isEmpty():
            break
        out.append(level)
    for x in out[1:]:
        every = every.unionByName(x)
    return every.drop("at").distinct()


def attested(rules: DataFrame, stems: DataFrame, vocab: DataFrame) -> DataFrame:
    """Rules whose form of some stem of their paradigm is a word; of a paradigm without stems (a continuation), those whose suffix ends a longer word."""
    w = vocab.select("word").distinct()
    made = stems.join(F.broadcast(rules), "paradigm").where(F.expr("endswith(stem, strip)") & _holds("stem", "cond"))
    made = made.withColumn("word", F.expr("concat(substring(stem, 1, length(stem) - length(strip)), suffix)"))
    own = made.join(w, "word", "left_semi").select(*rules.columns).distinct()
    free = rules.join(stems.select("paradigm").distinct(), "paradigm", "left_anti")
    ends = w.join(F.broadcast(free), F.expr("length(word) > length(suffix) and endswith(word, suffix)")).select(*rules.columns).distinct()
    return durable(own.unionByName(ends), "attested")


def _holds(stem: str, cond: str):
    return (F.col(cond) == ".") | F.expr(f"regexp({stem}, concat({cond}, '$'))")


def generate(stems: DataFrame, chains: DataFrame) -> DataFrame:
    """(surface, stem, morphs) of every stem with every chain of its paradigm, and the bare stems."""
    bare = stems.select(F.col("stem").alias("surface"), "stem", F.array("stem").alias("morphs"))
    first = F.expr("substring(stem, 1, length(stem) - length(strips[0]))")
    made = stems.join(F.broadcast(chains), stems["paradigm"] == chains["root"]).where(F.expr("endswith(stem, strips[0])") & _condition("stem", "conds"))
    return bare.unionByName(made.select(F.concat(first, "ending").alias("surface"), "stem", F.concat(F.array("stem"), "chain").alias("morphs"))).distinct()


def _condition(stem: str, conds: str):
    return (F.col(conds)[0] == ".") | F.expr(f"regexp({stem}, concat({conds}[0], '$'))")


def candidates(vocab: DataFrame, stems: DataFrame, chains: DataFrame) -> DataFrame:
    """(word, stem, morphs) of observed words only: endings are looked up in a broadcast table, the rest among the stems.

    Equals generation restricted to the words, without generating: work is words times their endings.
    """
    w = vocab.select("word").distinct()
    bare = w.join(stems.select("stem").distinct(), F.col("word") == F.col("stem")).select("word", "stem", F.array("stem").alias("morphs"))
    longest = chains.agg(F.max(F.length("ending"))).first()[0] or 0
    cut = F.explode(F.sequence(F.greatest(F.length("word") - longest, F.lit(1)), F.length("word"))).alias("cut")
    parts = w.where(F.length("word") > 1).select("word", cut).select("word", F.expr("substring(word, 1, cut)").alias("head"), F.expr("substring(word, cut + 1)").alias("ending"))
    hit = parts.join(F.broadcast(chains), "ending").withColumn("stem", F.concat("head", F.col("strips")[0]))
    both = hit.join(stems.withColumnRenamed("paradigm", "root"), ["stem", "root"]).where(_condition("stem", "conds"))
    return bare.unionByName(both.select("word", "stem", F.concat(F.array("stem"), "chain").alias("morphs"))).distinct()


def free_candidates(vocab: DataFrame, chains: DataFrame, chain: str = "linked") -> DataFrame:
    """Candidates of words outside the dictionary: any stem with a chain of its suffixes, or no suffix at all.

    ``linked`` follows the paradigms' continuations; ``free`` takes any single suffix of any paradigm.
    """
    w = vocab.select("word").distinct()
    ends = chains.select("ending", F.when(F.lit(chain == "free"), F.array("ending")).otherwise(F.col("chain")).alias("chain")).distinct()
    longest = ends.agg(F.max(F.length("ending"))).first()[0] or 0
    cut = F.explode(F.sequence(F.greatest(F.length("word") - longest, F.lit(1)), F.length("word") - 1)).alias("cut")
    parts = w.where(F.length("word") > 1).select("word", cut).select("word", F.expr("substring(word, 1, cut)").alias("stem"), F.expr("substring(word, cut + 1)").alias("ending"))
    made = parts.join(F.broadcast(ends), "ending").select("word", "stem", F.concat(F.array("stem"), "chain").alias("morphs"))
    return w.select("word", F.col("word").alias("stem"), F.array("word").alias("morphs")).unionByName(made).distinct()
