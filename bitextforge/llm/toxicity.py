"""Toxicity by the nearest labelled examples under exact weighted TF-IDF cosine, found with a block-max inverted index.

Examples are a bounded sample of labelled rows (``EXAMPLES``, by hash of id) outside the held-out fold.
All their words are the vocabulary; both sides are TF-IDF vectors of unit length over it, inverse
document frequencies taken from all documents. A word's weight grows with its association with toxic
examples (root of chi-square per example) and is never zero. Texts are searched in groups: words of more
than one example in ``WIDE`` are dense rows, whose part of every cosine is one matrix product. The other words'
postings are cut into blocks of ``BLOCK`` examples with the largest weight of each word in each block; a block's
bound is its largest part so far and those weights. The ``FIRST`` blocks of highest bound are scored, then every
block whose bound reaches the k-th best so far, so the neighbours are those of a full scan. Cosines are rounded
to 12 decimals. Votes are weighted by similarity and mapped to a score by a calibration learned on the
examples, each without itself.

Null and empty texts, and texts that share no word with an example, score the rate of toxic rows among
examples that share none with another (of all examples where there are none). Ties go to the example of
smaller number (fewer distinct words, then smaller id); without labels every score is 0; other columns are never looked at.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterable, Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from xxhash import xxh3_128_digest

from .common import arrow_batch, ddl, fold, fold_of, table, texts

EXAMPLES, NEIGHBOURS, BLOCK, FIRST, WIDE, KNOWN = 6000, 9, 64, 4, 16, 20_000
#: Texts searched together, their bytes, and the postings looked at together (one text at least).
GROUP, GROUP_BYTES, READS = 128, 1 << 22, 1 << 18
#: What every word's share of the labels' variance (chi-square per example) is raised by.
FLOOR = 1e-5
_STRIP = bytes(b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else b + 32 if 65 <= b <= 90 else 32 for b in range(256))


def terms(text: bytes) -> list[bytes]:
    return text.translate(_STRIP).split()


def _entries(starts: np.ndarray, ts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Positions from ``starts[t]`` to ``starts[t + 1]`` for each t, and the number of positions of each."""
    first = starts[ts]
    many = starts[ts + 1] - first
    ends = np.cumsum(many, dtype=np.int32)
    out = np.repeat(first - ends + many, many)
    out += np.arange(len(out), dtype=np.int32)
    return out, many


class Neighbours:
    """Vocabulary, block-max index, labels and calibration; picklable and bounded by the sample."""

    def __init__(self, rows: list[tuple[bytes, int, object]], df: dict[bytes, int] | None = None, n_docs: int | None = None, k: int = NEIGHBOURS, block: int = BLOCK):
        """``df``: of ``n_docs`` documents, how many have the word; by default the examples are all documents."""
        self.k, self.block = k, block
        self.labels = np.array([r[1] for r in rows], float)
        self.ids = [r[2] for r in rows]
        self.n, p = len(rows), float(self.labels.sum())
        self.n_blocks = -(-self.n // block)
        # words are numbered commonest first, so that frequent look-ups stay close together
        having = Counter(w for text, _, _ in rows for w in dict.fromkeys(terms(text)))
        self.vocab: dict[bytes, int] = {w: i for i, w in enumerate(sorted(having, key=having.get, reverse=True))}
        size, n = len(self.vocab), self.n
        del having
        bags = [self._bags(terms(text) for text, _, _ in rows[i : i + GROUP]) for i in range(0, max(1, n), GROUP)]
        whose = np.concatenate([b[0] + i * GROUP for i, b in enumerate(bags)])
        which, tf = np.concatenate([b[1] for b in bags]), np.concatenate([b[2] for b in bags])
        del bags
        d = np.bincount(which, minlength=size).astype(float)
        a = np.bincount(which, self.labels[whose], minlength=size)
        den = p * (n - p) * d * (n - d)
        share = np.where((den > 0) & (a * n > d * p), (a * (n - p - d + a) - (p - a) * (d - a)) ** 2 / np.where(den > 0, den, 1), 0.0)
        every = d if df is None else np.array([max(1, df.get(w, 0)) for w in self.vocab], float)
        self.idf = (np.log((1 + (n if n_docs is None else n_docs)) / (1 + every)) + 1) * np.sqrt(share + FLOOR)
        weights = self._unit(whose, which, tf, n)
        # words of more than one example in WIDE, which have the smallest numbers, are rows over all examples
        self.wide = int((d * WIDE > n).sum())
        self.rows = np.zeros((self.wide, self.n_blocks * block))
        often = which < self.wide
        self.rows[which[often], whose[often]] = weights[often]
        # per other word: its blocks; per word and block: the largest weight and the postings
        part = np.flatnonzero(~often)
        order = part[np.lexsort((whose[part], which[part]))]
        self.docs, self.weights = whose[order].astype(np.int32), weights[order]
        pair = which[order] * max(1, self.n_blocks) + self.docs // block
        at = np.flatnonzero(np.append(True, pair[1:] != pair[:-1])) if len(pair) else np.zeros(0, int)
        self.posts = np.append(at, len(pair)).astype(np.int32)
        self.block_of = (pair[at] % max(1, self.n_blocks)).astype(np.int32)
        self.most = np.maximum.reduceat(self.weights, at) if len(at) else np.zeros(0)
        self.starts = np.searchsorted(pair[at] // max(1, self.n_blocks), np.arange(size + 1)).astype(np.int32)
        self.void = p / n if n else 0.0
        votes, alone = np.zeros(n), np.zeros(n, bool)
        for i in range(0, n, GROUP):
            some = slice(*np.searchsorted(whose, (i, min(i + GROUP, n))))
            size = min(GROUP, n - i)
            starts, near, sims = self._search(size, whose[some] - i, which[some], weights[some], np.arange(i, i + size))
            votes[i : i + size], alone[i : i + size] = self._votes(starts, near, sims), starts[1:] == starts[:-1]
        if alone.any():
            self.void = float(self.labels[alone].mean())
        self._calibrate(votes[~alone], self.labels[~alone])

    def _bags(self, bags: Iterable[list[bytes]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Of each bag of words, in order: its number, the numbers of its known words, ascending, and their counts."""
        size = len(self.vocab) + 1
        parts = [np.fromiter(map(self.vocab.get, b, repeat(size - 1)), np.int64, len(b)) for b in bags]
        key = np.concatenate(parts or [np.zeros(0, np.int64)]) + np.repeat(np.arange(len(parts)) * size, [len(x) for x in parts])
        key.sort()
        at = np.flatnonzero(np.append(True, key[1:] != key[:-1])) if len(key) else np.zeros(0, int)
        tf = np.diff(np.append(at, len(key)))
        whose, which = np.divmod(key[at], size)
        known = which < size - 1
        return whose[known], which[known], tf[known].astype(float)

    def _unit(self, whose: np.ndarray, which: np.ndarray, tf: np.ndarray, n: int) -> np.ndarray:
        ws = (1 + np.log(tf)) * self.idf[which]
        return ws / np.sqrt(np.bincount(whose, ws * ws, n))[whose]

    def vector(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        whose, which, tf = self._bags([words])
        return which, self._unit(whose, which, tf, 1)

    def nearest(self, ts: np.ndarray, ws: np.ndarray, without: int = -1) -> tuple[np.ndarray, np.ndarray]:
        """Numbers and cosines of the k best examples with a positive cosine, exact, best first."""
        return self._search(1, np.zeros(len(ts), int), ts, ws, np.array([without]) if without >= 0 else None)[1:]

    def _search(self, n: int, whose: np.ndarray, which: np.ndarray, ws: np.ndarray, without: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """``nearest`` of n texts at once: where each one's begin, and all numbers and cosines.

        Cosines are rounded, so that they do not depend on the texts that are searched together.
        """
        wide = which < self.wide
        query = np.zeros((n, self.wide))
        query[whose[wide], which[wide]] = ws[wide]
        sums = query @ self.rows
        whose, which, ws = whose[~wide], which[~wide], ws[~wide]
        # a few texts at a time, so that what is read of the index stays bounded and near
        reads = np.append(0, np.cumsum(self.posts[self.starts[which + 1]] - self.posts[self.starts[which]], dtype=np.int64))
        ends = reads[np.searchsorted(whose, np.arange(n + 1))]
        found, i = [], 0
        while i < n:
            j = max(i + 1, int(np.searchsorted(ends, ends[i] + READS, "right")) - 1)
            some = slice(*np.searchsorted(whose, (i, j)))
            row, d, s = self._few(sums[i:j], whose[some] - i, which[some], ws[some], None if without is None else without[i:j])
            found.append((row + i, d, s))
            i = j
        row, d, s = (np.concatenate(x) for x in zip(*found)) if found else (np.zeros(0, int),) * 3
        return np.searchsorted(row, np.arange(n + 1)), d, s

    def _few(self, sums: np.ndarray, whose: np.ndarray, which: np.ndarray, ws: np.ndarray, without: np.ndarray | None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Text, number and cosine of the k best of each row of ``sums``, which has the widespread words' part already."""
        n, blocks = len(sums), sums.reshape(len(sums), self.n_blocks, self.block)
        at, many = _entries(self.starts, which)
        w, cell = np.repeat(ws, many), np.repeat(whose * self.n_blocks, many)
        cell += self.block_of[at]
        bound = blocks.max(2, initial=0.0) + np.bincount(cell, w * self.most[at], n * self.n_blocks).reshape(n, self.n_blocks)
        best = np.argpartition(-bound, min(FIRST, self.n_blocks) - 1, 1)[:, :FIRST] if self.n_blocks else np.zeros((n, 0), int)
        first = np.zeros(bound.shape, bool)
        np.put_along_axis(first, best, True, 1)
        self._add(sums, at, w, cell, first)
        if without is not None:
            sums[np.arange(n), without] = 0.0
        so_far = np.take_along_axis(blocks, best[:, :, None], 1).reshape(n, -1)
        least = np.partition(so_far, -self.k, 1)[:, -self.k, None] - 1e-11 if so_far.shape[1] >= self.k else np.zeros((n, 1))
        self._add(sums, at, w, cell, ~first & (bound > 0) & (bound >= least))
        if without is not None:
            sums[np.arange(n), without] = 0.0
        # an example outside the chosen blocks has a part of its sum, which is below the least as the whole is
        row, d = np.nonzero((sums > 0) & (sums >= least))
        s = np.round(sums[row, d], 12)
        order = np.lexsort((d, -s, row))
        row, d, s = row[order], d[order], s[order]
        top = (np.arange(len(row)) - np.searchsorted(row, row) < self.k) & (s > 0)
        return row[top], d[top], s[top]

    def _add(self, sums: np.ndarray, at: np.ndarray, w: np.ndarray, cell: np.ndarray, chosen: np.ndarray) -> None:
        """Adds the postings of the entries ``at`` whose text and block are chosen."""
        take = chosen.ravel()[cell]
        post, many = _entries(self.posts, at[take])
        x = np.repeat(w[take], many)
        x *= self.weights[post]
        where = np.repeat(cell[take] // self.n_blocks * sums.shape[1] if self.n_blocks else cell, many)
        where += self.docs[post]
        sums += np.bincount(where, x, sums.size).reshape(sums.shape)

    def _votes(self, starts: np.ndarray, d: np.ndarray, s: np.ndarray) -> np.ndarray:
        """Share of toxic examples among each text's neighbours, by cosine; the constant without any."""
        n = len(starts) - 1
        row = np.repeat(np.arange(n), np.diff(starts))
        total = np.bincount(row, s, n)
        return np.where(total > 0, np.bincount(row, s * self.labels[d], n) / np.where(total > 0, total, 1), self.void)

    def _calibrate(self, votes: np.ndarray, labels: np.ndarray) -> None:
        """Isotonic map from vote to rate (pool adjacent violators), with a little smoothing to the mean."""
        self.knots, self.rates = np.array([0.0, 1.0]), np.array([0.0, 1.0])
        if not len(votes):
            return
        pools: list[list[float]] = []
        for v in np.unique(np.round(votes, 3)):
            m = np.round(votes, 3) == v
            pools.append([labels[m].sum() + 0.1 * v, m.sum() + 0.1, v])
            while len(pools) > 1 and pools[-2][0] / pools[-2][1] >= pools[-1][0] / pools[-1][1]:
                b = pools.pop()
                a = pools[-1]
                pools[-1] = [a[0] + b[0], a[1] + b[1], (a[2] * a[1] + b[2] * b[1]) / (a[1] + b[1])]
        self.knots, self.rates = np.array([p[2] for p in pools]), np.array([p[0] / p[1] for p in pools])

    def score(self, text: bytes) -> tuple[float, list, list[float]]:
        """Score and its evidence: ids of the nearest examples and their cosines."""
        return self.scores([text])[0]

    def scores(self, texts: list[bytes]) -> list[tuple[float, list, list[float]]]:
        """``score`` of each text; those of a group are searched together."""
        out = []
        for some in _groups(texts):
            whose, which, tf = self._bags(map(terms, some))
            starts, d, s = self._search(len(some), whose, which, self._unit(whose, which, tf, len(some)))
            votes = self._votes(starts, d, s)
            rates = np.where(starts[1:] > starts[:-1], np.interp(votes, self.knots, self.rates), votes)
            ids, sims = [self.ids[i] for i in d.tolist()], s.tolist()
            out += [(r, ids[a:b], sims[a:b]) for r, a, b in zip(np.clip(rates, 0, 1).tolist(), starts.tolist(), starts[1:].tolist())]
        return out


def _groups(texts: list[bytes]) -> Iterator[list[bytes]]:
    """Runs of at most GROUP texts and about GROUP_BYTES bytes (one text at least)."""
    some, size = [], 0
    for t in texts:
        if some and (len(some) == GROUP or size + len(t) > GROUP_BYTES):
            yield some
            some, size = [], 0
        some.append(t)
        size += len(t)
    if some:
        yield some


COUNTED = {"word": pa.int32(), "n": pa.int64()}


def document_counts(docs: DataFrame, words: list[bytes]) -> dict[bytes, int]:
    """Of all documents, how many have each of the words; a task sums its own before anything is shuffled."""
    shared = docs.sparkSession.sparkContext.broadcast(words)

    def run(batches):
        number = {w: i for i, w in enumerate(shared.value)}
        counts = np.zeros(len(number) + 1, np.int64)  # the last for words that are not asked for
        for b in batches:
            for t in texts(b):
                words = set(terms(t))
                counts[np.fromiter(map(number.get, words, repeat(-1)), np.int64, len(words))] += 1
        seen = np.flatnonzero(counts[:-1])
        for k in range(0, len(seen), 1 << 15):
            part = seen[k : k + (1 << 15)]
            yield arrow_batch({"word": pa.array(part, pa.int32()), "n": pa.array(counts[part], pa.int64())}, COUNTED)

    rows = docs.select("text").mapInArrow(run, ddl(COUNTED)).groupBy("word").agg(F.sum("n").alias("n")).toArrow()
    return {words[i]: n for i, n in zip(rows.column("word").to_pylist(), rows.column("n").to_pylist())}


def fit(docs: DataFrame, labels: DataFrame, examples: int = EXAMPLES) -> Neighbours:
    """At most about ``examples`` labelled rows (twice that is never passed), none of the held-out fold."""
    marked = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull()).select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("toxic").cast("int").alias("toxic")).where(fold(F.col("doc_id")) != 0)
    share = min(1.0, examples / max(1, marked.count()))
    few = marked.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) < int(share * (1 << 20))).groupBy("doc_id").agg(F.max("toxic").alias("toxic")).orderBy(F.xxhash64("doc_id")).limit(2 * examples)
    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text")).join(F.broadcast(few), "doc_id").orderBy("doc_id", "text").toLocalIterator()
    examples_ = [(r.text.encode(), r.toxic, r.doc_id) for r in rows]
    # by size: long examples hold small weights, so blocks of one size have tight bounds
    examples_.sort(key=lambda r: len(set(terms(r[0]))))
    # commonest first, so that frequent look-ups stay close together
    seen = Counter(w for t, _, _ in examples_ for w in terms(t))
    words = sorted(seen, key=seen.get, reverse=True)
    del seen
    return Neighbours(examples_, document_counts(docs, words), docs.count()) if words else Neighbours(examples_)


SCORES = {"doc_id": pa.int64(), "held_out": pa.bool_(), "score": pa.float64(), "predicted": pa.int32(), "evidence": pa.list_(pa.int64())}


def scores(docs: DataFrame, model: Neighbours) -> DataFrame:
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        known: dict[bytes, tuple] = {}  # texts of this task by digest, so that copies are searched once

        for b in batches:
            here = texts(b)
            keys = [xxh3_128_digest(t) for t in here]
            if len(known) >= KNOWN:
                known.clear()
            new = {k: t for k, t in zip(keys, here) if k not in known}
            known.update(zip(new, shared.value.scores(list(new.values()))))
            got = [known[k] for k in keys]
            ids = b.column(0)
            yield arrow_batch({"doc_id": ids, "held_out": [fold_of(i) == 0 for i in ids.to_pylist()], "score": [g[0] for g in got], "predicted": [int(g[0] >= 0.5) for g in got], "evidence": [g[1] for g in got]}, SCORES)

    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").mapInArrow(run, ddl(SCORES))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return scores(docs, fit(docs, table(spark, sf_dir, "labels")))
