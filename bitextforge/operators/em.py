"""Expectation-maximisation of a word lexicon in blocks of target words.

What one target word takes from the words of its pairs needs those pairs and its own probabilities alone. So pairs travel to
blocks of target words as packed ids, each block forms its cells (source word, target word) in pieces and adds them up, and only
sums leave it. Blocks hold a bounded number of cells; a target word with more has several, over which its pairs are dealt.
"""

from __future__ import annotations

import pickle

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .durable import discard, durable

CELLS = 12_000_000  # of a block
PIECE = 500_000  # cells formed at once
DENSE = 6  # places of source words for each cell, up to which cells are summed by place
BLOCKS = 12  # at least, where cells suffice
LEAST = 100_000  # cells that a block of its own is worth
PACKED = "block int, kind int, data binary"
_NAMES = ("block", "kind", "data")


def pack(*arrays: np.ndarray) -> bytes:
    """Arrays of numbers, their bytes transposed, as one compressed string with its length in front."""
    flat = [(a.dtype.str, np.ascontiguousarray(a.view(np.uint8).reshape(len(a), a.dtype.itemsize).T).tobytes()) for a in map(np.ascontiguousarray, arrays)]
    raw = pickle.dumps(flat, 5)
    return len(raw).to_bytes(8, "little") + pa.compress(raw, codec="zstd", asbytes=True)


def unpack(data: bytes) -> list[np.ndarray]:
    raw = pa.decompress(data[8:], decompressed_size=int.from_bytes(data[:8], "little"), codec="zstd", asbytes=True)
    out = []
    for kind, x in pickle.loads(raw):
        width = np.dtype(kind).itemsize
        out.append(np.ascontiguousarray(np.frombuffer(x, np.uint8).reshape(width, -1).T).view(kind).reshape(-1))
    return out


def ranges(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """All numbers of the ranges one after another."""
    ends = np.cumsum(sizes)
    return np.arange(ends[-1] if len(ends) else 0) + np.repeat(starts - (ends - sizes), sizes)


def runs(x: np.ndarray) -> np.ndarray:
    """Where runs of equal neighbours begin."""
    return np.flatnonzero(np.concatenate(([True], x[1:] != x[:-1]))) if len(x) else np.zeros(0, np.int64)


def _rows(rows: list[tuple]) -> dict:
    return {n: pa.array([r[k] for r in rows], t) for k, (n, t) in enumerate(zip(_NAMES, (pa.int32(), pa.int32(), pa.binary())))}


def dealt(block: np.ndarray, kind: int, *arrays: np.ndarray) -> list[tuple]:
    """Rows (block, kind, data) of arrays dealt by ``block``."""
    order = np.argsort(block, kind="stable")
    b, arrays = block[order], [a[order] for a in arrays]
    first = runs(b)
    return [(int(b[i]), kind, pack(*(a[i:j] for a in arrays))) for i, j in zip(first, [*first[1:], len(b)])]


class Plan:
    """Vocabularies by falling load, each target word's blocks, and the first round's totals of source words."""

    def __init__(self, s: pa.Table, t: pa.Table):
        s, t = s.sort_by([("n", "descending")]), t.sort_by([("load", "descending")])
        self.s, self.t = (x["word"].combine_chunks().cast(pa.string()) for x in (s, t))
        self.total = s["total"].to_numpy()
        load = t["load"].to_numpy()
        room = int(min(CELLS, max(LEAST, load.sum() / BLOCKS))) if len(load) else LEAST
        self.parts = np.maximum(1, -(-load // room)).astype(np.int32)
        heavy = int((self.parts > 1).sum())  # the first ones
        own = np.cumsum(self.parts[:heavy])
        rest = np.cumsum(load[heavy:]) // room
        self.base = np.concatenate((own - self.parts[:heavy], (own[-1] if heavy else 0) + rest)).astype(np.int32)
        self.blocks = int(self.base[-1] + self.parts[-1]) if len(load) else 1

    def __getstate__(self):  # strings as buffers
        return self.__dict__ | {k: pa.table({"x": getattr(self, k)}) for k in "st"}

    def __setstate__(self, state):
        self.__dict__ |= state | {k: state[k]["x"].combine_chunks() for k in "st"}


def ids(lists: pa.Array, words: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, id, count) of the distinct words of each row."""
    if isinstance(lists, pa.ChunkedArray):
        lists = lists.combine_chunks()
    found = pc.index_in(lists.flatten().cast(pa.string()), value_set=words)
    rows = np.repeat(np.arange(len(lists), dtype=np.int64), pc.list_value_length(lists).to_numpy(zero_copy_only=False))
    got = pc.fill_null(found, -1).to_numpy(zero_copy_only=False).astype(np.int64)
    key, n = np.unique((rows[got >= 0] << 32) | got[got >= 0], return_counts=True)
    return key >> 32, (key & 0xFFFFFFFF).astype(np.int32), n.astype(np.int32)


def encode(shared):
    """Pairs (s, t, w) to each block of their target words."""

    def run(batches):
        plan = shared.value
        for x in batches:
            if not x.num_rows:
                continue
            sp, s, m = ids(x["s"], plan.s)
            tp, t, k = ids(x["t"], plan.t)
            w = x["w"].to_numpy(zero_copy_only=False)
            size = np.bincount(sp, minlength=x.num_rows)
            start = np.cumsum(size) - size
            block = plan.base[t] + (tp % plan.parts[t]).astype(np.int32)
            order = np.argsort(block.astype(np.int64) * x.num_rows + tp, kind="stable")
            block, tp, t, k = block[order], tp[order], t[order], k[order]
            first, out = runs(block), []
            for i, j in zip(first, [*first[1:], len(block)]):
                at = runs(tp[i:j])
                pairs, many = tp[i:j][at], np.diff([*at, j - i])
                take = ranges(start[pairs], size[pairs])
                out.append((int(block[i]), 0, pack(size[pairs].astype(np.int32), s[take], m[take], many.astype(np.int32), t[i:j], k[i:j], w[pairs])))
            yield pa.RecordBatch.from_pydict(_rows(out))

    return run


def entries(shared):
    """Entries (s, t, p) of a given lexicon to the blocks of their target words."""

    def run(batches):
        plan = shared.value
        for x in batches:
            s, t = (pc.fill_null(pc.index_in(x[c].cast(pa.string()), value_set=v), -1).to_numpy(zero_copy_only=False).astype(np.int32) for c, v in (("s", plan.s), ("t", plan.t)))
            both = (s >= 0) & (t >= 0)
            if both.any():
                yield pa.RecordBatch.from_pydict(_rows(to_targets(plan, s[both], t[both], x["p"].to_numpy(zero_copy_only=False)[both])))

    return run


def to_targets(plan: Plan, s: np.ndarray, t: np.ndarray, p: np.ndarray) -> list[tuple]:
    many = plan.parts[t]
    pick = np.repeat(np.arange(len(t)), many)
    return dealt(ranges(plan.base[t], many).astype(np.int32), 1, s[pick], t[pick], p[pick])


def together(data: list[bytes], kinds: str) -> list[np.ndarray]:
    parts = [unpack(x) for x in data]
    return [np.concatenate([x[k] for x in parts]) if parts else np.zeros(0, kind) for k, kind in enumerate(kinds.split())]


def sums(shared, known: bool, prune: float):
    """A block's expected counts (s, t, c), dealt by source word; ``known`` where a lexicon came along, else from a uniform start."""

    def run(table: pa.Table) -> pa.Table:
        plan = shared.value
        kind, data = table["kind"].to_pylist(), table["data"].to_pylist()
        size, s, m, many, t, k, w = together([d for d, x in zip(data, kind) if x == 0], "i4 i4 i4 i4 i4 i4 f8")
        ls, lt, lp = together([d for d, x in zip(data, kind) if x == 1], "i4 i4 f8")
        del data, table
        lex = (lt.astype(np.int64) << 32) | ls
        order = np.argsort(lex)
        lex, lp = lex[order], lp[order]
        pair = np.repeat(np.arange(len(size)), many)
        order = np.argsort(t, kind="stable")
        t, k, pair = t[order], k[order], pair[order]
        start = np.cumsum(size) - size
        wide = size[pair].astype(np.int64)
        upto = np.cumsum(wide)
        made, i = [], 0
        heads = runs(t)  # pieces end where a target word does
        while i < len(t):
            j = int(np.searchsorted(upto, (upto[i - 1] if i else 0) + PIECE, "right"))
            at = int(np.searchsorted(heads, j, "right")) - 1
            j = int(heads[at]) if j < len(t) and heads[at] > i else len(t) if j >= len(t) else int(heads[at + 1]) if at + 1 < len(heads) else len(t)
            n, pr = wide[i:j], pair[i:j]
            off = np.cumsum(n) - n
            take = ranges(start[pr], n)
            x = m[take].astype(np.float64)
            at = runs(t[i:j])
            if len(at) * len(plan.s) <= DENSE * len(x):  # sums by place, without sorting
                own = t[i:j][at]
                key = np.repeat(np.repeat(np.arange(len(at)) * len(plan.s), np.diff(np.append(at, j - i))), n) + s[take]
                if known:
                    lo, hi = np.searchsorted(lex, [own[0].astype(np.int64) << 32, (own[-1].astype(np.int64) + 1) << 32])
                    line = np.minimum(np.searchsorted(own, lex[lo:hi] >> 32), len(own) - 1)
                    mine = own[line] == lex[lo:hi] >> 32
                    p = np.zeros(len(at) * len(plan.s))
                    p[line[mine] * len(plan.s) + (lex[lo:hi] & 0xFFFFFFFF)[mine]] = lp[lo:hi][mine]
                    x *= p[key]
                    del p
                z = np.add.reduceat(x, np.cumsum(n) - n)
                x *= np.repeat(np.where(z > 0, w[pr] * k[i:j] / np.where(z > 0, z, 1.0), 0.0), n)
                c = np.bincount(key, x, len(at) * len(plan.s))
                key = np.flatnonzero(c)
                c, cs, ct = c[key], (key % len(plan.s)).astype(np.int32), own[key // len(plan.s)]
                keep = slice(None) if known else (plan.parts[ct] > 1) | (c >= prune * (1 - 1e-9) * plan.total[cs])
                made.append((cs[keep], ct[keep], c[keep]))
                i = j
                continue
            key = (np.repeat(t[i:j].astype(np.int64), n) << 32) | s[take]
            order = np.argsort(key)
            key = key[order]
            first = runs(key)
            key = key[first]
            if known:
                at = np.minimum(np.searchsorted(lex, key), max(len(lex) - 1, 0))
                hit = (lex[at] == key) if len(lex) else np.zeros(len(key), bool)
                p = np.where(hit, lp[at], 0.0) if len(lex) else np.zeros(len(key))
                spread = np.empty(len(x))
                spread[order] = np.repeat(p, np.diff(np.append(first, len(x))))
                x *= spread
            z = np.add.reduceat(x, off)
            x *= np.repeat(np.where(z > 0, w[pr] * k[i:j] / np.where(z > 0, z, 1.0), 0.0), n)
            c = np.add.reduceat(x[order], first)
            cs, ct = (key & 0xFFFFFFFF).astype(np.int32), (key >> 32).astype(np.int32)
            # a sum over all pairs that is surely below the limit need not travel; totals of the first round are known
            keep = hit if known else (plan.parts[ct] > 1) | (c >= prune * (1 - 1e-9) * plan.total[cs])
            made.append((cs[keep], ct[keep], c[keep]))
            i = j
        cs, ct, c = (np.concatenate(x) for x in zip(*made)) if made else (np.zeros(0, np.int32), np.zeros(0, np.int32), np.zeros(0))
        return pa.table(_rows(dealt(cs % np.int32(plan.blocks), 2, cs, ct, c)))

    return run


def shares(shared, known: bool, prune: float, last: bool):
    """Probabilities p(t|s) of some source words from their counts: packed for the next round, or as words."""

    def run(table: pa.Table) -> pa.Table:
        plan = shared.value
        s, t, c = together(table["data"].to_pylist(), "i4 i4 f8")
        key = (s.astype(np.int64) << 32) | t
        order = np.argsort(key, kind="stable")
        key, c = key[order], c[order]
        first = runs(key)
        key, c = key[first], np.add.reduceat(c, first) if len(c) else c
        s, t = (key >> 32).astype(np.int32), (key & 0xFFFFFFFF).astype(np.int32)
        at = runs(s)
        total = np.repeat(np.add.reduceat(c, at), np.diff(np.append(at, len(s)))) if known and len(s) else plan.total[s]
        p = c / total
        keep = p >= prune
        s, t, p = s[keep], t[keep], p[keep]
        if last:
            return pa.table({"s": plan.s.take(pa.array(s)), "t": plan.t.take(pa.array(t)), "p": pa.array(p)})
        return pa.table(_rows(to_targets(plan, s, t, p)))

    return run


def learn(tokens: DataFrame, iters: int, prune: float = 1e-4, start: DataFrame | None = None, most: int = 4_000_000) -> DataFrame | None:
    """(s, t, p) of pairs (s array, t array, w): the source side holds the null word. None where either side has over ``most`` words, counted.

    The last round is not written: who reads the result more than once keeps it.
    """
    tokens = durable(tokens.where((F.size("t") > 0) & (F.size("s") > 0)), "tokens")
    n, m = F.size("s"), F.size("t")
    s = tokens.select(F.explode("s").alias("word"), (F.col("w") * m / n).alias("x")).groupBy("word").agg(F.count("*").alias("n"), F.sum("x").alias("total"))
    t = tokens.select(F.explode(F.array_distinct("t")).alias("word"), n.alias("x")).groupBy("word").agg(F.sum("x").cast("bigint").alias("load"))
    s, t = durable(s, "words"), durable(t, "words")
    if max(s.count(), t.count()) > most:
        return None
    plan = Plan(s.toArrow(), t.toArrow())
    sc = tokens.sparkSession.sparkContext
    shared = sc.broadcast(plan)
    lex = None if start is None else start.select("s", "t", "p").mapInArrow(entries(shared), PACKED)
    for k in range(iters):
        pairs = tokens.select("s", "t", "w").mapInArrow(encode(shared), PACKED)
        known = lex is not None
        both = pairs if lex is None else pairs.unionByName(lex)
        counted = both.groupBy("block").applyInArrow(sums(shared, known, prune), PACKED)
        last = k == iters - 1
        before, lex = lex, counted.groupBy("block").applyInArrow(shares(shared, known, prune, last), "s string, t string, p double" if last else PACKED)
        if not last:  # one round's shuffle at a time, and one round's lexicon
            lex = durable(lex, "round")
            if k:
                discard(before)
    return lex


def offers(shared):
    """Entries (fold, s, t, p) of a lexicon to the blocks of their source words; the plan's targets are those."""

    def run(batches):
        plan = shared.value[0]
        for x in batches:
            s, t = (pc.fill_null(pc.index_in(x[c].cast(pa.string()), value_set=v), -1).to_numpy(zero_copy_only=False).astype(np.int32) for c, v in (("s", plan.t), ("t", plan.s)))
            both = (s >= 0) & (t >= 0)
            if both.any():
                many = plan.parts[s[both]]
                pick = np.flatnonzero(both)[np.repeat(np.arange(len(many)), many)]
                p, fold = (x[c].to_numpy(zero_copy_only=False)[pick] for c in ("p", "fold"))
                yield pa.RecordBatch.from_pydict(_rows(dealt(ranges(plan.base[s[both]], many).astype(np.int32), 1, s[pick], t[pick], p, fold.astype(np.int8))))

    return run


def covered(shared, least: float):
    """(row, n, hit, p, lift): a block's source words of each pair, and sums of the best that the pair's target side offers them."""

    def run(table: pa.Table) -> pa.Table:
        plan, null = shared.value
        kind, data = table["kind"].to_pylist(), table["data"].to_pylist()
        size, t, _, many, s, _, row = together([d for d, x in zip(data, kind) if x == 0], "i4 i4 i4 i4 i4 i4 i8")
        ls, lt, lp, lf = together([d for d, x in zip(data, kind) if x == 1], "i4 i4 f8 i1")
        del data, table
        ll = np.maximum(np.log(lp / null[lf, lt]), 0.0)
        lex = ls.astype(np.int64) * 2 + lf
        order = np.argsort(lex, kind="stable")
        lex, lt, lp, ll = lex[order], lt[order], lp[order], ll[order]
        pair = np.repeat(np.arange(len(size)), many)
        own = s.astype(np.int64) * 2 + (row[pair] & 1)
        order = np.argsort(own, kind="stable")
        own, pair = own[order], pair[order]
        start = np.cumsum(size) - size
        wide = np.cumsum(size[pair].astype(np.int64))
        heads = runs(own)
        lo, hi = np.searchsorted(lex, own[heads]), np.searchsorted(lex, own[heads], "right")
        dense = np.zeros(len(plan.s)), np.zeros(len(plan.s))
        best = np.zeros(len(own)), np.zeros(len(own))
        for i, end, a, b in zip(heads, [*heads[1:], len(own)], lo, hi):
            if a == b:
                continue
            for d, x in zip(dense, (lp, ll)):
                d[lt[a:b]] = x[a:b]
            while i < end:
                j = min(end, max(i + 1, int(np.searchsorted(wide, (wide[i - 1] if i else 0) + PIECE, "right"))))
                n = size[pair[i:j]]
                at, off = t[ranges(start[pair[i:j]], n)], np.cumsum(n) - n
                for d, x in zip(dense, best):
                    x[i:j] = np.maximum.reduceat(d[at], off)
                i = j
            for d in dense:
                d[lt[a:b]] = 0.0
        sums = [np.bincount(pair, x, len(size)) for x in (best[0] >= least, *best)]
        return pa.table({"row": row >> 1, "n": many.astype(np.int64), **dict(zip(("hit", "p", "lift"), sums))})

    return run


def cover(tokens: DataFrame, lex: DataFrame, least: float, null: str, floor: float = 1e-4, most: int = 4_000_000) -> DataFrame | None:
    """(row, hit, p, lift) of pairs (row, fold, s, t), means over the distinct source words: whether the best p(t|s) of the pair reaches
    ``least``, that p, and the best log of p over the ``null`` word's (``floor`` where it has none), 0 at least, from the entries
    (fold, s, t, p) of the pair's fold, 0 or 1. Pairs with an empty side are left out. None where a side has over ``most`` words, counted."""
    tokens = tokens.where((F.size("t") > 0) & (F.size("s") > 0))
    s = tokens.select(F.explode(F.array_distinct("s")).alias("word"), F.size(F.array_distinct("t")).alias("x")).groupBy("word").agg(F.sum("x").cast("bigint").alias("load"))
    t = tokens.select(F.explode("t").alias("word")).groupBy("word").agg(F.count("*").alias("n"), F.lit(0.0).alias("total"))
    s, t = durable(s, "words"), durable(t, "words")
    if max(s.count(), t.count()) > most:
        return None
    plan = Plan(t.toArrow(), s.toArrow())
    often = lex.where(F.col("s") == null).select("fold", "t", "p").toArrow()
    at = pc.index_in(often["t"].combine_chunks().cast(pa.string()), value_set=plan.s)
    seen = pc.is_valid(at).to_numpy(zero_copy_only=False)
    base = np.full((2, len(plan.s)), floor)
    base[often["fold"].to_numpy()[seen], pc.fill_null(at, 0).to_numpy(zero_copy_only=False)[seen]] = often["p"].to_numpy()[seen]
    sc = tokens.sparkSession.sparkContext
    own, shared = sc.broadcast(plan), sc.broadcast((plan, base))
    pairs = tokens.select(F.col("t").alias("s"), F.col("s").alias("t"), (F.col("row") * 2 + F.col("fold")).alias("w")).mapInArrow(encode(own), PACKED)
    both = pairs.unionByName(lex.select("fold", "s", "t", "p").mapInArrow(offers(shared), PACKED))
    sums = both.groupBy("block").applyInArrow(covered(shared, least), "row bigint, n bigint, hit double, p double, lift double")
    return durable(sums.groupBy("row").agg(*((F.sum(c) / F.sum("n")).alias(c) for c in ("hit", "p", "lift"))), "cover")
