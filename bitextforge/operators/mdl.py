"""Morph lexicons by minimum description length: cost, batch Viterbi training, sequential local search, segmentation.

Cost of a lexicon with counts c over K morphs, N their sum: the corpus part N ln N - sum c ln c, and the
lexicon part: every form's characters and end under character frequencies, ln C(N-1, K-1) for the counts,
- ln K! for the order. Annotated words keep their splits and weigh ``beta``, all others ``alpha``.
"""

from __future__ import annotations

import math
from collections import Counter

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schema import DEFAULTS
from .durable import durable

EOM = "\x03"


def damp(n, mode: str):
    """Weight of a type that occurs n times."""
    return {"tokens": n, "log": F.round(1 + F.log(n)).cast("bigint"), "types": F.lit(1).cast("bigint")}[mode]


def char_costs(vocab: DataFrame) -> dict[str, float]:
    """Code length of each character and of the end mark, from the word list (bounded by the alphabet)."""
    rows = vocab.select(F.explode(F.concat(F.split("word", ""), F.array(F.lit(EOM)))).alias("c")).where("c <> ''").groupBy("c").agg(F.count("*").alias("n")).collect()
    total = sum(r.n for r in rows)
    return {r.c: -math.log(r.n / total) for r in rows}


def form_cost(morph: str, chars: dict[str, float]) -> float:
    top = max(chars.values(), default=1.0) + 1.0
    return sum(chars.get(c, top) for c in morph) + chars.get(EOM, top)


def cost(morphs: DataFrame, chars: dict[str, float]) -> DataFrame:
    """One row: corpus, lexicon and total code length in nats of (morph, n)."""
    spark = morphs.sparkSession
    table = spark.createDataFrame([(c, float(v)) for c, v in sorted(chars.items())] or [("", 0.0)], "c string, v double")
    forms = morphs.select(F.explode(F.concat(F.split("morph", ""), F.array(F.lit(EOM)))).alias("c")).where("c <> ''").groupBy("c").agg(F.count("*").alias("m"))
    form = forms.join(F.broadcast(table), "c").agg(F.coalesce(F.sum(F.col("m") * F.col("v")), F.lit(0.0)).alias("forms"))
    sums = morphs.agg(F.sum("n").alias("total"), F.count("*").alias("kinds"), F.sum(F.col("n") * F.log("n")).alias("nln"))
    one = F.lit(1).alias("one")
    x = sums.select("*", one).join(F.broadcast(form.select("*", one)), "one")

    @F.pandas_udf("double")
    def lg(v: pd.Series) -> pd.Series:
        return v.map(math.lgamma)

    corpus = F.col("total") * F.log("total") - F.col("nln")
    counts = lg(F.col("total").cast("double")) - lg(F.col("kinds").cast("double")) - lg((F.col("total") - F.col("kinds") + 1).cast("double"))
    lexicon = F.col("forms") + counts - lg((F.col("kinds") + 1).cast("double"))
    return x.select(F.col("kinds"), F.col("total"), F.round(corpus, 6).alias("corpus"), F.round(lexicon, 6).alias("lexicon"), F.round(corpus + lexicon, 6).alias("cost"))


def viterbi(word: str, costs: dict[str, float], unknown, cap: int = DEFAULTS.morph_cap) -> list[str]:
    """Cheapest split into known morphs, single characters or the whole word at the unknown cost; ties to fewer morphs."""
    best: list[tuple[float, int, int]] = [(0.0, 0, 0)]
    for j in range(1, len(word) + 1):
        options = []
        for i in range(max(0, j - cap), j):
            c = costs.get(word[i:j])
            if c is None:
                if 1 < j - i < len(word):
                    continue
                c = unknown(word[i:j])
            options.append((best[i][0] + c, best[i][1] + 1, i))
        if j == len(word) and len(word) > cap:
            options.append((costs.get(word, unknown(word)), 1, 0))
        best.append(min(options))
    out, j = [], len(word)
    while j:
        i = best[j][2]
        out.append(word[i:j])
        j = i
    return out[::-1]


class Model:
    """Morph counts (driver-side metadata of a model, bounded by the lexicon) with the costs they imply."""

    def __init__(self, counts: dict[str, float], chars: dict[str, float]):
        self.counts, self.chars = counts, chars
        self.total = sum(counts.values())

    def costs(self) -> dict[str, float]:
        return {m: -math.log(n / self.total) for m, n in self.counts.items() if n > 0}

    def unknown(self, morph: str) -> float:
        return form_cost(morph, self.chars) + math.log(self.total + 1)

    def score(self, morphs: list[str]) -> float:
        """Log-likelihood; a morph outside the lexicon pays for being added."""
        return sum(math.log(self.counts[m] / self.total) if self.counts.get(m, 0) > 0 else -self.unknown(m) for m in morphs)

    def description_length(self) -> float:
        k, n = len(self.counts), self.total
        corpus = n * math.log(n) - sum(c * math.log(c) for c in self.counts.values())
        forms = sum(form_cost(m, self.chars) for m in self.counts)
        return corpus + forms + math.lgamma(n) - math.lgamma(k) - math.lgamma(n - k + 1) - math.lgamma(k + 1)


def segment(vocab: DataFrame, model: Model, cap: int = DEFAULTS.morph_cap, own: str | None = None) -> DataFrame:
    """(word, morphs) without a dictionary, by the model alone.

    In training, ``own`` names the weight with which a word itself stands in the lexicon: left out of its
    own count, a word that nothing else supports pays for its entry and is split when parts are cheaper.
    """
    shared = vocab.sparkSession.sparkContext.broadcast(model)
    words = vocab.select("word", F.col(own).cast("double").alias("own") if own else F.lit(0.0).alias("own")).where("word <> ''")
    words = words if own else words.distinct()

    def run(batches):
        m = shared.value
        costs = m.costs()

        def split(w: str, weight: float) -> list[str]:
            kept = costs.get(w)
            if weight and kept is not None:
                left = m.counts[w] - weight
                costs[w] = -math.log(left / m.total) if left > 1e-9 else m.unknown(w)
            out = viterbi(w, costs, m.unknown, cap)
            if weight and kept is not None:
                costs[w] = kept
            return out

        for pdf in batches:
            yield pd.DataFrame({"word": pdf["word"], "morphs": [split(w, x) for w, x in zip(pdf["word"], pdf["own"])]})

    return words.mapInPandas(run, "word string, morphs array<string>")


def _seeds(work: DataFrame, alpha: float) -> DataFrame:
    """(m, w): all types, and the prefixes and suffixes of two to six letters that several types share: without them no split is ever cheaper than the whole word."""
    parts = F.expr("flatten(transform(sequence(2, least(length(word) - 2, 6)), i -> array(right(word, i), left(word, i))))")
    short = work.where(F.length("word") >= 4).select(F.explode(parts).alias("m")).select("m", F.lit(0.01 * alpha).alias("w"))
    return work.select(F.col("word").alias("m"), (F.col("w") * alpha).alias("w")).unionByName(short).groupBy("m").agg(F.sum("w").alias("w")).where(F.col("w") >= 0.015 * alpha)


def _collected(counts: DataFrame, fixed: Counter, most: int) -> Counter:
    """The lexicon on the driver, the fixed counts added; its size is counted before it is fetched."""
    kept = durable(counts, "lexicon")
    if kept.limit(most + 1).count() > most:
        raise ValueError(f"more than {most} morphs: leave out the rarest types")
    out = Counter(fixed)
    got = kept.select("m", F.col("w").cast("double").alias("w")).toArrow()
    for x in got.to_batches():
        for m, w in zip(x["m"].to_pylist(), x["w"].to_pylist()):
            out[m] = out.get(m, 0) + w
    return out


def train(vocab: DataFrame, annotated: DataFrame | None = None, alpha: float = DEFAULTS.mdl_alpha, beta: float = DEFAULTS.mdl_beta, count_mode: str = "log", epsilon: float = DEFAULTS.mdl_epsilon, rounds: int = DEFAULTS.mdl_rounds, algo: str = "viterbi_batch", cap: int = DEFAULTS.morph_cap, most: int = 5_000_000) -> Model:
    """Semi-supervised lexicon from (word, n) and fixed splits (word, morphs); the round of least cost is returned.

    Each round splits all types under the current costs in parallel and recounts; seeds and counts are
    summed on the cluster. The driver sees the lexicon alone, one row per morph, and refuses more than ``most``
    of them (leave out the rarest types then). ``recursive_split`` searches in one task instead.
    """
    types = vocab.groupBy("word").agg(F.sum("n").alias("n")).where("word <> ''")
    chars = char_costs(types)
    weighted = types.select("word", damp(F.col("n"), count_mode).alias("w"))
    fixed: Counter = Counter()
    if annotated is not None:
        got = annotated.join(weighted, "word").select(F.explode("morphs").alias("m"), (F.col("w") * beta).alias("w")).groupBy("m").agg(F.sum("w").alias("w"))
        got = got.select("m", F.col("w").cast("double").alias("w")).toArrow()
        fixed = Counter(dict(zip(got["m"].to_pylist(), got["w"].to_pylist())))
        weighted = weighted.join(annotated.select("word"), "word", "left_anti")
    work = durable(weighted, "types")
    if algo == "recursive_split":
        return _recursive(work, fixed, chars, alpha)
    counts = _collected(_seeds(work, alpha), fixed, most)
    best = (math.inf, Model(dict(counts), chars))
    last = math.inf
    for _ in range(rounds):
        split = segment(work.withColumn("own", F.col("w") * alpha), Model(dict(counts), chars), cap, "own").join(work, "word")
        new = split.select(F.explode("morphs").alias("m"), (F.col("w") * alpha).alias("w")).groupBy("m").agg(F.sum("w").alias("w"))
        counts = _collected(new, fixed, most)
        if not counts:
            return Model({"": 1.0}, chars)
        model = Model(dict(counts), chars)
        now = model.description_length()
        if now < best[0]:
            best = (now, model)
        if abs(last - now) <= epsilon * abs(now):
            break
        last = now
    return best[1]


def _recursive(work: DataFrame, fixed: Counter, chars: dict[str, float], alpha: float, epochs: int = 3) -> Model:
    """Sequential search in one task: every word is re-split at the cut that lowers the cost, recursively. For small lexicons."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        counts = Counter(fixed)
        splits = {w: [w] for w in sorted(pdf["word"])}
        weight = {w: alpha * float(n) for w, n in zip(pdf["word"], pdf["w"])}
        for w in splits:
            counts[w] += weight[w]

        size = sum(counts.values())  # kept up to date, so that a price costs no more than a look-up

        def price(m: str, n: float) -> float:
            t = size + n
            c = counts.get(m, 0.0)
            return -n * math.log((c + n) / t) + (form_cost(m, chars) if c <= 0 else 0.0)

        def best(m: str, n: float) -> list[str]:
            whole, cut = price(m, n), None
            for i in range(1, len(m)):
                p = price(m[:i], n) + price(m[i:], n)
                if p < whole - 1e-9:
                    whole, cut = p, i
            return [m] if cut is None else best(m[:cut], n) + best(m[cut:], n)

        for _ in range(epochs):
            for w in splits:
                for m in splits[w]:
                    counts[m] -= weight[w]
                    size -= weight[w]
                    if counts[m] <= 1e-9:
                        del counts[m]
                splits[w] = best(w, weight[w])
                for m in splits[w]:
                    counts[m] += weight[w]
                    size += weight[w]
        return pd.DataFrame({"m": list(counts), "w": list(counts.values())})

    rows = work.groupBy(F.lit(0).alias("all")).applyInPandas(run, "m string, w double").collect()
    return Model({r.m: r.w for r in rows} or dict(fixed) or {"": 1.0}, chars)
