"""Word and window fingerprints of whole batches of texts, and exact shingle numbers for small ones.

A word's fingerprint is a seeded 128-bit digest of its bytes. A window's is built by doubling: windows of
one length are mixed with the neighbours that follow them into windows of twice that length, and the
binary digits of the wanted length pick what is joined. The mixing is not linear, so no pattern of words
cancels out; equal content gives equal values in every process. Both halves of the digest give
fingerprints that do not depend on each other.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from itertools import repeat

import numpy as np
from xxhash import xxh3_128_digest

_U = np.uint64
_SPACE = re.compile(rb"[ \t-\r]")
_SEED, _PIECE = 0x5DEECE66D1A4F, 1 << 20


def scramble(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> _U(27))) * _U(0x94D049BB133111EB)
    return h ^ (h >> _U(31))


def mix(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """One fingerprint of two that follow each other."""
    return scramble((a ^ (a >> _U(29))) * _U(0x9E3779B97F4A7C15) + b * _U(0xD1342543DE82EF95) + _U(0x632BE59BD9B4E019))


def pieces(text: bytes, most: int = _PIECE) -> Iterator[bytes]:
    """The text in runs of about ``most`` bytes, cut at white space."""
    at = 0
    while len(text) - at > most:
        m = _SPACE.search(text, at + most)
        end = m.start() if m else len(text)
        yield text[at:end]
        at = end
    yield text[at:] if at else text


class Words:
    """Words of several texts in one row of arrays: ``doc`` (text number), fingerprints, and ``counts`` per text."""

    def __init__(self, texts: list[bytes], lower: bytes | None = None):
        runs, counts = [], []
        for t in texts:
            n = 0
            for part in pieces(t.translate(lower) if lower else t):
                words = part.split()
                n += len(words)
                runs.append(b"".join(map(xxh3_128_digest, words, repeat(_SEED))))
            counts.append(n)
        both = np.frombuffer(b"".join(runs), "<u8").reshape(-1, 2)
        self.hash, self.other = np.ascontiguousarray(both[:, 0]), np.ascontiguousarray(both[:, 1])
        self.counts = np.array(counts, np.int64)
        self.doc = np.repeat(np.arange(len(texts)), self.counts)
        self.firsts = np.cumsum(self.counts) - self.counts

    def windows(self, n: int, other: bool = False) -> np.ndarray:
        """Fingerprints of the windows of ``n`` words by first word, without regard to text ends; the last n-1 are missing."""
        have, out, done, k = self.other if other else self.hash, None, 0, 1
        total = len(have)
        if total < n:
            return np.zeros(0, np.uint64)
        while True:
            if n & k:
                out = have if out is None else mix(out[: total - done - k + 1], have[done:])
                done += k
            if done == n:
                return out
            have = mix(have[:-k], have[k:])
            k *= 2

    def inside(self, n: int) -> np.ndarray:
        """Whether a window of ``n`` words stays in its text."""
        m = len(self.hash)
        return self.doc[n - 1 :] == self.doc[: m - n + 1] if m >= n else np.zeros(0, bool)


def sliding(x: np.ndarray, n: int, pick=np.minimum) -> np.ndarray:
    """Minimum (or maximum) over each ``n`` neighbours, by doubling."""
    have, k = x, 1
    while k * 2 <= n:
        have = pick(have[:-k], have[k:]) if len(have) > k else have[:0]
        k *= 2
    return pick(have[: len(x) - n + 1], have[n - k : n - k + len(x) - n + 1]) if len(x) >= n else x[:0]


def groups(texts: list[bytes], most: int = 1 << 21, rows: int = 1 << 16) -> Iterator[tuple[int, int]]:
    """Ranges of at most ``rows`` texts of about ``most`` bytes (one text at least)."""
    a, size = 0, 0
    for i, t in enumerate(texts):
        if i > a and (size + len(t) > most or i - a >= rows):
            yield a, i
            a, size = i, 0
        size += len(t)
    if a < len(texts):
        yield a, len(texts)


def shingles(texts: list[bytes], n: int, lower: bytes | None = None) -> list[np.ndarray]:
    """Sorted distinct fingerprints of each text's ``n``-word shingles; a shorter text is one shingle, none without words."""
    w = Words(texts, lower)
    sizes, first = w.counts.tolist(), w.firsts.tolist()
    of = {k: w.windows(k) for k in {min(c, n) for c in sizes if c}}
    return [np.unique(of[min(c, n)][a : a + max(1, c - n + 1)]) if c else np.zeros(0, np.uint64) for a, c in zip(first, sizes)]


def exact_shingles(texts: list[bytes], n: int, lower: bytes | None = None) -> list[np.ndarray]:
    """As ``shingles``, but numbered among these texts: equal numbers mean equal words, without any digest.

    Windows are ranked level by level: the rank pair of two neighbours is one number, ranked again.
    """
    number: dict[bytes, int] = {}
    short: dict[tuple[bytes, ...], int] = {}
    runs, sets = [], []
    for t in texts:
        words = (t.translate(lower) if lower else t).split()
        few = 0 < len(words) < n
        sets.append(np.array([-1 - short.setdefault(tuple(words), len(short))], np.int64) if few else None)
        runs.append([] if few else [number.setdefault(w, len(number)) for w in words])
    have = np.array([x for r in runs for x in r], np.int64)
    out, done, k, total = None, 0, 1, len(have)
    while total >= n and done < n:
        if n & k:
            if out is None:
                out = have
            else:
                out = np.unique(out[: total - done - k + 1] * (have.max() + 1) + have[done:], return_inverse=True)[1]
            done += k
        if done < n:
            have = np.unique(have[:-k] * (have.max() + 1) + have[k:], return_inverse=True)[1]
            k *= 2
    at = 0
    for i, r in enumerate(runs):
        if sets[i] is None:
            sets[i] = np.unique(out[at : at + len(r) - n + 1]) if r else np.zeros(0, np.int64)
        at += len(r)
    return sets
