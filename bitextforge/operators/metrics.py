"""Corpus BLEU, TER, boundary scores and binary reports."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import ngrams
from .durable import durable


def bleu(df: DataFrame, hyp: str, ref: str, key: str, group: list[str] | None = None, max_n: int = 4, smooth: float = 0.0) -> DataFrame:
    """One row per group: clipped precisions p1..p4, brevity penalty and score over token arrays ``hyp`` and ``ref``."""
    group = group or []
    lens = df.groupBy(*group).agg(F.sum(F.size(hyp)).alias("hyp_len"), F.sum(F.size(ref)).alias("ref_len"))
    parts = None
    for n in range(1, max_n + 1):
        h = df.select(*group, F.col(key), F.explode(ngrams(hyp, n)).alias("g"), F.lit(1).alias("h"), F.lit(0).alias("r"))
        r = df.select(*group, F.col(key), F.explode(ngrams(ref, n)).alias("g"), F.lit(0).alias("h"), F.lit(1).alias("r"))
        one = h.unionByName(r).groupBy(*group, key, "g").agg(F.sum("h").alias("h"), F.sum("r").alias("r")).select(*group, F.lit(n).alias("n"), "h", F.least("h", "r").alias("clip"))
        parts = one if parts is None else parts.unionByName(one)
    sums = parts.groupBy(*group).agg(*(F.sum(F.when(F.col("n") == n, F.col(c)).otherwise(0)).alias(f"{c}{n}") for n in range(1, max_n + 1) for c in ("h", "clip")))
    both = sums.join(lens, group) if group else sums.withColumn("_one", F.lit(1)).join(F.broadcast(lens.withColumn("_one", F.lit(1))), "_one").drop("_one")
    return _score(both, group, max_n, smooth)


def bleu_of_rows(df: DataFrame, hyp: str, ref: str, group: list[str], max_n: int = 4, smooth: float = 0.0, lists: bool = False) -> DataFrame:
    """``bleu`` where each row has a key of its own: n-grams are counted inside the row and not shuffled. ``lists``: a row has several token arrays a side."""
    names = ["hyp_len", "ref_len", *(f"{c}{n}" for n in range(1, max_n + 1) for c in ("h", "clip"))]

    def counted(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 1000):
                x = batch.slice(at, 1000)
                made = _row_counts(x["_h"], x["_r"], max_n, lists)
                yield pa.RecordBatch.from_arrays([*(x[g] for g in group), *map(pa.array, made)], names=[*group, *names])

    shape = ", ".join([*(f"{g} {df.schema[g].dataType.simpleString()}" for g in group), *(f"{c} bigint" for c in names)])
    rows = df.select(*group, F.col(hyp).alias("_h"), F.col(ref).alias("_r")).mapInArrow(counted, shape)
    return _score(rows.groupBy(*group).agg(*(F.sum(c).alias(c) for c in names)), group, max_n, smooth)


def _row_counts(hyp: pa.Array, ref: pa.Array, max_n: int, lists: bool) -> list[np.ndarray]:
    """Tokens of both sides, then for each order the n-grams of ``hyp`` and those also in ``ref``, row by row."""
    n, words, owner, line = len(hyp), [], [], []
    for side in (hyp, ref):
        mine = np.arange(n)
        if lists:
            mine, side = np.repeat(mine, _lengths(side)), side.flatten()
        size = _lengths(side)
        words.append(side.flatten())
        owner.append(np.repeat(mine, size))
        line.append(np.repeat(np.arange(len(size)) * 2 + len(line), size))
    made = [np.bincount(x, minlength=n) for x in owner]
    ids = pc.fill_null(pa.concat_arrays(words).dictionary_encode().indices, -1).to_numpy(zero_copy_only=False).astype(np.int64) + 1
    owner, line = np.concatenate(owner), np.concatenate(line)
    at, gram, first = np.arange(len(ids)), owner, ids
    for k in range(max_n):  # a gram is a shorter one of its row and the next word
        inside = at + k < len(ids)
        inside[inside] = line[at[inside] + k] == line[at[inside]]
        at, gram = at[inside], gram[inside]
        kinds, where, gram = np.unique(gram * (len(ids) + 1) + first[at + k], return_index=True, return_inverse=True)
        mine = line[at] % 2 == 0
        clip = np.minimum(*(np.bincount(gram[x], minlength=len(kinds)) for x in (mine, ~mine)))
        made += [np.bincount(owner[at[mine]], minlength=n), np.bincount(owner[at[where]], clip, n).astype(np.int64)]
    return made


def _lengths(lists: pa.Array) -> np.ndarray:
    return pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False)


def bleu_by_key(df: DataFrame, hyp: str, ref: str, key: str, group: list[str], most: int = 100_000) -> DataFrame:
    """``bleu`` of a table that is read twice: keys alone are shuffled, and the tokens of those with several rows in a group."""
    on = [*group, key]
    several = durable(df.groupBy(*on).agg(F.count("*").alias("_n")).where("_n > 1").select(*(F.col(c).alias(f"_{c}") for c in on), F.lit(True).alias("_several")), "several")
    n = several.count()
    if not n:
        return bleu_of_rows(df, hyp, ref, group).where("hyp_len + ref_len > 0")
    same = reduce(lambda a, b: a & b, (F.col(c).eqNullSafe(F.col(f"_{c}")) for c in on))
    both = df.join(F.broadcast(several) if n <= most else several, same, "left").select(*on, hyp, ref, "_several")
    one = both.where(F.col("_several").isNull()).select(*on, F.array(hyp).alias("_hs"), F.array(ref).alias("_rs"))
    pooled = both.where("_several").groupBy(*on).agg(F.collect_list(hyp).alias("_hs"), F.collect_list(ref).alias("_rs"))
    return bleu_of_rows(one.unionByName(pooled), "_hs", "_rs", group, lists=True).where("hyp_len + ref_len > 0")


def _score(both: DataFrame, group: list[str], max_n: int, smooth: float) -> DataFrame:
    ps = [(F.col(f"clip{n}") + smooth) / F.greatest(F.col(f"h{n}") + smooth, F.lit(1e-12)) for n in range(1, max_n + 1)]
    bp = F.least(F.lit(1.0), F.exp(1 - F.col("ref_len") / F.greatest(F.col("hyp_len"), F.lit(1))))
    positive = ps[0] > 0
    total = F.log(ps[0])
    for p in ps[1:]:
        positive, total = positive & (p > 0), total + F.log(p)
    score = F.when(positive, 100 * bp * F.exp(total / max_n)).otherwise(0.0)
    return both.select(*group, *(F.round(p, 6).alias(f"p{n}") for n, p in enumerate(ps, 1)), F.round(bp, 6).alias("bp"), "hyp_len", "ref_len", F.round(score, 6).alias("bleu"))


def edit_distance(a: list, b: list) -> int:
    """Insertions, deletions and replacements; a column of the table is two numbers of one bit a token, its rises and falls."""
    if not a or not b:
        return len(a) + len(b)
    where: dict = {}
    for i, x in enumerate(a):
        where.setdefault(x, []).append(i)
    wide = len(a) // 8 + 1
    bits = {}
    for x in {y for y in b if y in where}:
        raw = bytearray(wide)
        for i in where[x]:
            raw[i >> 3] |= 1 << (i & 7)
        bits[x] = int.from_bytes(raw, "little")
    every, top = (1 << len(a)) - 1, 1 << (len(a) - 1)
    up, down, out = every, 0, len(a)
    for x in b:
        same = bits.get(x, 0)
        keep = same | down
        across = (((same & up) + up) ^ up) | same
        rise, fall = down | (every & ~(across | up)), up & across
        if rise & top:
            out += 1
        elif fall & top:
            out -= 1
        rise, fall = ((rise << 1) | 1) & every, (fall << 1) & every
        up, down = fall | (every & ~(keep | rise)), rise & keep
    return out


def edits_with_shifts(hyp: list[str], ref: list[str], span: int = 10, reach: int = 50) -> int:
    """Edits after greedily taking, while it helps, the block move that lowers the edit distance most (one edit each)."""
    hyp, moves, now = list(hyp), 0, edit_distance(hyp, ref)
    spots: dict[str, list[int]] = {}
    for j, t in enumerate(ref):
        spots.setdefault(t, []).append(j)
    while now > 0:
        best, put = now - 1, None
        for i in range(len(hyp)):
            for j in spots.get(hyp[i], ()):
                if i == j or abs(i - j) > reach:
                    continue
                k = 1
                while k < span and i + k < len(hyp) and j + k < len(ref) and hyp[i + k] == ref[j + k]:
                    k += 1
                for m in {1, k}:
                    rest = hyp[:i] + hyp[i + m :]
                    tried = rest[:j] + hyp[i : i + m] + rest[j:]
                    d = edit_distance(tried, ref)
                    if d < best:
                        best, put = d, tried
        if put is None:
            break
        hyp, now, moves = put, best, moves + 1
    return moves + now


def ter(df: DataFrame, hyp: str, ref: str, group: list[str] | None = None, shifts: bool = True) -> DataFrame:
    """100 * edits / reference tokens per group over token arrays."""
    run = edits_with_shifts if shifts else edit_distance
    group = group or []

    def edits(batches):
        for pdf in batches:
            out = pdf[group].copy()
            out["edits"] = [run(list(h), list(r)) for h, r in zip(pdf["_h"], pdf["_r"])]
            out["ref_len"] = [len(r) for r in pdf["_r"]]
            yield out

    shape = ", ".join([*(f"{g} {df.schema[g].dataType.simpleString()}" for g in group), "edits bigint", "ref_len bigint"])
    one = df.select(*group, F.col(hyp).alias("_h"), F.col(ref).alias("_r")).mapInPandas(edits, shape)
    return one.groupBy(*group).agg(F.sum("edits").alias("edits"), F.sum("ref_len").alias("ref_len")).withColumn("ter", F.round(100 * F.col("edits") / F.greatest("ref_len", F.lit(1)), 6))


def cuts(morphs):
    """Positions of the boundaries inside a word."""
    inner = F.slice(morphs, 1, F.greatest(F.size(morphs) - 1, F.lit(0)))
    return F.aggregate(inner, F.struct(F.lit(0).alias("at"), F.array().cast("array<int>").alias("all")), lambda s, m: F.struct((s["at"] + F.length(m)).alias("at"), F.concat(s["all"], F.array(s["at"] + F.length(m))).alias("all")))["all"]


def boundary_prf(seg: DataFrame, gold: DataFrame, group: tuple[str, ...] = ()) -> DataFrame:
    """Precision, recall and F1 of cut positions, and the share of words split exactly as in ``gold``; both (word, morphs), ``seg`` also by ``group``."""
    both = gold.select("word", cuts(F.col("morphs")).alias("g")).join(seg.select(*group, "word", cuts(F.col("morphs")).alias("s")), "word")
    hit = F.size(F.array_intersect("g", "s"))
    sums = both.groupBy(*group).agg(F.sum(hit).alias("hit"), F.sum(F.size("s")).alias("made"), F.sum(F.size("g")).alias("wanted"), F.count("*").alias("words"), F.count_if(F.col("g") == F.col("s")).alias("exact"))
    p, r = F.col("hit") / F.greatest("made", F.lit(1)), F.col("hit") / F.greatest("wanted", F.lit(1))
    return sums.select(*group, "words", F.round(p, 6).alias("precision"), F.round(r, 6).alias("recall"), F.round(2 * p * r / F.greatest(p + r, F.lit(1e-12)), 6).alias("f1"), F.round(F.col("exact") / F.greatest("words", F.lit(1)), 6).alias("exact_share"))


def binary_report(df: DataFrame, score: str, label: str, threshold: float = 0.5) -> DataFrame:
    yes, true = F.col(score) >= threshold, F.col(label)
    s = df.agg(F.count_if(yes & true).alias("tp"), F.count_if(yes & ~true).alias("fp"), F.count_if(~yes & true).alias("fn"), F.count_if(~yes & ~true).alias("tn"))
    return s.withColumn("precision", F.round(F.col("tp") / F.greatest(F.col("tp") + F.col("fp"), F.lit(1)), 6)).withColumn("recall", F.round(F.col("tp") / F.greatest(F.col("tp") + F.col("fn"), F.lit(1)), 6))


def compare(results: DataFrame, base: str, by: list[str] = ("regime",)) -> DataFrame:
    """Each row's BLEU and TER minus those of the row named ``base`` in its regime."""
    b = results.where(F.col("name") == base).select(*by, F.col("bleu").alias("b0"), F.col("ter").alias("t0"))
    return results.join(F.broadcast(b), list(by)).select(*by, "name", "bleu", "ter", F.round(F.col("bleu") - F.col("b0"), 6).alias("delta_bleu"), F.round(F.col("ter") - F.col("t0"), 6).alias("delta_ter"))


