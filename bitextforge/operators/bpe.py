"""Byte-pair sub-words over weighted units: learning on types, applying to distinct units, vocabulary.

A unit is a surface piece; its symbols are its characters, the last with an end mark. The best pair has
the highest weighted count, ties to the smaller (left, right). ``learn`` is exact and works on distinct
units in one task with an index from symbols to places, so its input is the vocabulary, never the corpus.
``learn_by_rounds`` gives the same merges by one aggregation each, for few merges over very many units;
its ``batch`` takes several pairs without a common symbol a round, which is near but not equal to it.
"""

from __future__ import annotations

import heapq

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import shifted
from ..schema import DEFAULTS
from .durable import durable

END = "</u>"
MARK = "@@"


def merge_symbols(symbols: tuple[str, ...], left: str, right: str) -> tuple[str, ...]:
    """Left to right, without overlap."""
    out, i = [], 0
    while i < len(symbols):
        if i + 1 < len(symbols) and symbols[i] == left and symbols[i + 1] == right:
            out.append(left + right)
            i += 2
        else:
            out.append(symbols[i])
            i += 1
    return tuple(out)


def split_unit(unit: str) -> tuple[str, ...]:
    return (*unit[:-1], unit[-1] + END) if unit else ()


class _Corpus:
    """Distinct units as one array of symbols with links to the neighbours, and what each pair weighs.

    A symbol knows where it was made; these places are checked when a pair of it is merged, and the dead ones forgotten.
    """

    def __init__(self, units: dict[str, int]):
        words = sorted(u for u in units if u)
        at = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), np.uint32)
        size = np.fromiter(map(len, words), np.int64, len(words))
        end = np.cumsum(size) - 1
        chars, code = np.unique(at, return_inverse=True)
        last = np.zeros(len(at), bool)
        last[end] = True
        kinds, self.sym = np.unique(code.astype(np.int32) * 2 + last, return_inverse=True)
        self.sym = self.sym.astype(np.int32)
        self.text = [chr(chars[k >> 1]) + (END if k & 1 else "") for k in kinds.tolist()]
        self.ids = {x: k for k, x in enumerate(self.text)}
        self.weight = np.repeat(np.array([units[u] for u in words], np.int64), size)
        place = np.arange(len(at), dtype=np.int32)
        self.next = np.where(last, -1, place + 1).astype(np.int32)
        self.prev = np.concatenate((np.full(1, -1), self.next[:-1] - 1)).astype(np.int32) if len(at) else place
        self.prev[self.prev < 0] = -1
        order = np.argsort(self.sym, kind="stable").astype(np.int32)
        self.places = [[x] for x in np.split(order, np.cumsum(np.bincount(self.sym, minlength=len(kinds)))[:-1])] if len(at) else []
        self.size = [len(x[0]) for x in self.places]  # at most so many places
        self.merged = np.zeros(len(at), bool)
        left = np.flatnonzero(~last)
        keys, n = self._summed((self.sym[left].astype(np.int64) << 32) | self.sym[left + 1], self.weight[left])
        self.count = dict(zip(keys, n))

    @staticmethod
    def _summed(keys: np.ndarray, n: np.ndarray) -> tuple[list[int], list[int]]:
        if len(keys) < 2:
            return keys.tolist(), n.tolist()
        order = np.argsort(keys, kind="stable")
        keys, n = keys[order], n[order]
        first = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1])))
        return keys[first].tolist(), np.add.reduceat(n, first).tolist()

    def _of(self, k: int) -> np.ndarray:
        """Where a symbol stands now."""
        x = self.places[k]
        x = x[0] if len(x) == 1 else np.concatenate(x)
        x = x[self.sym[x] == k]
        if len(self.places[k]) > 1:  # a place left and made anew is there twice
            x = np.unique(x)
        self.places[k], self.size[k] = [x], len(x)
        return x

    def merge(self, a: int, b: int) -> list[int]:
        """Merges a pair everywhere, left to right without overlap; gives the pairs that gained."""
        sym, nxt, prv = self.sym, self.next, self.prev
        if self.size[b] < self.size[a]:
            q = self._of(b)
            at = prv[q]
            at = at[at >= 0]
            at = at[sym[at] == a]
        else:
            at = self._of(a)
            at = at[nxt[at] >= 0]
            at = at[sym[nxt[at]] == b]
        if a == b:  # of a run, every second one
            free, taken = [], set()
            for x in np.sort(at).tolist():
                if x not in taken:
                    free.append(x)
                    taken.add(int(nxt[x]))
            at = np.array(free, np.int32)
        name = self.text[a] + self.text[b]
        c = self.ids.get(name)
        if c is None:
            c = self.ids[name] = len(self.text)
            self.text.append(name)
            self.places.append([])
            self.size.append(0)
        w, gone = self.weight[at], nxt[at]
        after, before = nxt[gone], prv[at]
        right = after >= 0
        sym_right = sym[after[right]]
        sym[gone] = -1
        left = before >= 0
        left[left] = sym[before[left]] >= 0  # else it is the other end of a neighbour that is merged too
        minus_keys = np.concatenate(((sym[before[left]].astype(np.int64) << 32) | a, (np.int64(b) << 32) | sym_right))
        minus = np.concatenate((w[left], w[right]))
        sym[at] = c
        nxt[at] = after
        prv[after[right]] = at[right]
        self.merged[at] = True
        before = prv[at]
        left = before >= 0
        left[left] = ~self.merged[before[left]]
        self.merged[at] = False
        plus_keys = np.concatenate(((sym[before[left]].astype(np.int64) << 32) | c, (np.int64(c) << 32) | sym[after[right]]))
        plus = np.concatenate((w[left], w[right]))
        self.places[c].append(at)
        self.size[c] += len(at)
        count = self.count
        count.pop((a << 32) | b, None)
        gained = []
        keys, n = self._summed(np.concatenate((minus_keys, plus_keys)), np.concatenate((-minus, plus)))
        for k, d in zip(keys, n):
            if d > 0:
                count[k] = count.get(k, 0) + d
                gained.append(k)
            elif d < 0 and k in count:
                now = count[k] + d
                if now > 0:
                    count[k] = now
                else:
                    del count[k]
        return gained


def learn_local(units: dict[str, int], merges: int, min_n: int = 2) -> list[tuple[str, str, int]]:
    """The merges in order; what a merge costs are the places of the rarer symbol, in whole arrays."""
    x = _Corpus(units)
    text, count = x.text, x.count
    entry = lambda k: (-count[k], text[k >> 32], text[k & 0xFFFFFFFF], k)
    heap = [entry(k) for k, n in count.items() if n >= min_n]
    heapq.heapify(heap)
    out = []
    while heap and len(out) < merges:
        c, left, right, k = heapq.heappop(heap)
        now = count.get(k, 0)
        if -c != now:
            if now >= min_n:
                heapq.heappush(heap, entry(k))
            continue
        out.append((left, right, now))
        for g in x.merge(k >> 32, k & 0xFFFFFFFF):
            if count[g] >= min_n:
                heapq.heappush(heap, entry(g))
    return out


MODEL = "rank int, left string, right string, n bigint"


def learn(units: DataFrame, merges: int = DEFAULTS.merges, min_n: int = 2) -> DataFrame:
    """(rank, left, right, n) from (unit, n); units rarer than ``min_n`` can still lift a pair and are kept."""
    return learn_each(units.withColumn("name", F.lit("")), merges, min_n).drop("name")


def learn_each(units: DataFrame, merges: int = DEFAULTS.merges, min_n: int = 2) -> DataFrame:
    """(name, rank, left, right, n) from (name, unit, n): the merges of every name, side by side."""

    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        got = learn_local(dict(zip(pdf["unit"], pdf["n"].astype(int))), merges, min_n)
        return pd.DataFrame([(key[0], i + 1, a, b, c) for i, (a, b, c) in enumerate(got)], columns=["name", "rank", "left", "right", "n"])

    return units.groupBy("name", "unit").agg(F.sum("n").alias("n")).groupBy("name").applyInPandas(run, f"name string, {MODEL}")


def learn_by_rounds(units: DataFrame, merges: int, min_n: int = 2, batch: int = 1) -> DataFrame:
    """(rank, left, right, n): the best pair of each round by aggregation, no task holds the vocabulary.

    ``batch`` pairs of a round that share no symbol are taken at once, best first.
    """
    spark = units.sparkSession
    last = F.size("symbols") - 1
    state = units.where("unit <> ''").groupBy("unit").agg(F.sum("n").alias("n")).withColumn("symbols", F.filter(F.split("unit", ""), lambda c: c != ""))
    state = durable(state.select("n", F.transform("symbols", lambda x, i: F.when(i == last, F.concat(x, F.lit(END))).otherwise(x)).alias("symbols")), "bpe")
    rows: list[tuple[int, str, str, int]] = []
    while len(rows) < merges:
        pair = F.explode(shifted("symbols", 2)).alias("p")
        counts = state.where(F.size("symbols") > 1).select("n", pair).groupBy(F.col("p.0").alias("left"), F.col("p.1").alias("right")).agg(F.sum("n").alias("n")).where(F.col("n") >= min_n)
        best = counts.orderBy(F.desc("n"), "left", "right").limit(4 * batch).collect()
        used: set[str] = set()
        chosen = []
        for r in best:
            if len(chosen) < min(batch, merges - len(rows)) and not {r.left, r.right} & used:
                chosen.append((r.left, r.right))
                used |= {r.left, r.right}
                rows.append((len(rows) + 1, r.left, r.right, r.n))
        if not chosen:
            break

        def run(batches, chosen=tuple(chosen)):
            for pdf in batches:
                for a, b in chosen:
                    pdf["symbols"] = [merge_symbols(tuple(s), a, b) for s in pdf["symbols"]]
                pdf["symbols"] = [list(s) for s in pdf["symbols"]]
                yield pdf

        state = durable(state.mapInPandas(run, "n bigint, symbols array<string>"), "bpe")
    return spark.createDataFrame(rows, MODEL)


def apply_local(unit: str, ranks: dict[tuple[str, str], int]) -> list[str]:
    s = list(split_unit(unit))
    none = 1 << 60
    r = [ranks.get(p, none) for p in zip(s, s[1:])]  # of each symbol with its successor
    while r and (best := min(r)) < none:
        i = r.index(best)
        while i >= 0:  # all places of the pair before the next one is chosen
            s[i : i + 2] = [s[i] + s[i + 1]]
            del r[i]
            if i:
                r[i - 1] = ranks.get((s[i - 1], s[i]), none)
            if i < len(r):
                r[i] = ranks.get((s[i], s[i + 1]), none)
            try:
                i = r.index(best, i + 1)
            except ValueError:
                i = -1
    return [x.removesuffix(END) for x in s]


def segment_units(units: DataFrame, model: DataFrame) -> DataFrame:
    """(unit, pieces) of the distinct units; the merges, as many as were asked of ``learn``, are broadcast."""
    return segment_each(units.select(F.lit("").alias("name"), "unit"), model.withColumn("name", F.lit(""))).drop("name")


def segment_each(units: DataFrame, model: DataFrame) -> DataFrame:
    """(name, unit, pieces) of the distinct units, each by the merges of its name."""
    rows = model.select("name", "left", "right", "rank").orderBy("rank").toArrow()
    ranks: dict[str, dict[tuple[str, str], int]] = {}
    for name, left, right, rank in zip(*(rows[c].to_pylist() for c in ("name", "left", "right", "rank"))):
        ranks.setdefault(name, {})[left, right] = rank
    shared = units.sparkSession.sparkContext.broadcast(ranks)

    def run(batches):
        every = shared.value
        for pdf in batches:
            yield pdf.assign(pieces=[apply_local(u, every.get(name, {})) for name, u in zip(pdf["name"], pdf["unit"])])

    return units.select("name", "unit").distinct().mapInPandas(run, "name string, unit string, pieces array<string>")


def vocabulary(units: DataFrame, segmented: DataFrame) -> DataFrame:
    """(piece, n) over the weighted units; a piece inside a unit carries the boundary mark."""
    return units.join(segmented, "unit").select(F.explode(marked("pieces")).alias("piece"), "n").groupBy("piece").agg(F.sum("n").alias("n"))


def marked(pieces: str):
    """Pieces of a unit, each but the last with the boundary mark."""
    last = F.size(pieces) - 1
    return F.transform(pieces, lambda x, i: F.when(i < last, F.concat(x, F.lit(MARK))).otherwise(x))


def render(pieces, mark: str = MARK):
    """Pieces joined by blanks, each attached to its successor by the mark; removing mark and blank restores the token."""
    return F.array_join(pieces, mark + " ")


def restore(text, mark: str = MARK):
    return F.regexp_replace(text, mark + " ", "")
