import math
import re
import zlib
from collections import Counter

import numpy as np
import pytest

from bitextforge.llm import lm

from .helpers import ODD, SF, docs


def toks(t):
    return [*re.findall(rb"[^\x20\x09-\x0D]+", (t or "").encode().translate(bytes(b + 32 if 65 <= b <= 90 else b for b in range(256)))), None]


@pytest.mark.parametrize("order", [2, 3])
def test_counts_and_probabilities_against_plain(spark, order):
    texts = [*ODD, *("the cat sat on the mat " * (i % 3 + 1) + f"w{i % 7}" for i in range(60))]
    got = {r.doc_id: r for r in lm.scored(docs(spark, texts), order, chunk_bytes=4000, gathered=9000).collect()}
    assert len(got) == len(texts)
    crc = [zlib.crc32(str(i).encode()) for i in range(len(texts))]
    train = [toks(t) for t, c in zip(texts, crc) if c % 5 != 1]
    rest = [toks(t) for t, c in zip(texts, crc) if c % 5 != 1 and c // 5 % 10 != 0]
    gone = [toks(t) for t, c in zip(texts, crc) if c % 5 != 1 and c // 5 % 10 == 0]
    grams = lambda d, k: [tuple((["<s>"] * (k - 1) + d)[i : i + k]) for i in range(len(d))]
    def model(ds):
        cs = [Counter(g for d in ds for g in grams(d, k)) for k in range(1, order + 1)]
        # a context at a text's start is the start alone, whatever the order
        ctx = [None] + [Counter(g[:-1] for d in ds for g in grams(d, k)) for k in range(2, order + 1)]
        return cs, ctx, sum(cs[0].values())
    def est(m, gs, i):
        cs, ctx, n = m
        out, c = [], n
        for k in range(1, order + 1):
            g = gs[k - 1][i]
            c = n if k == 1 else ctx[k - 1][g[:-1]]
            out.append(cs[k - 1][g] / max(c, 1))
        return min(math.ceil(math.log2(c + 1)), lm.BUCKETS - 1), out
    small, full = model(rest), model(train)
    e = [est(small, gs, i) for d in gone for gs in [[grams(d, k) for k in range(1, order + 1)]] for i in range(len(d))]
    code, n = np.unique(lm.cells(np.array([b for b, _ in e]), np.array([x for _, x in e]).T), return_counts=True)
    w = lm.learn(code, n, order, 1 / (sum(v > 0 for v in small[0][0].values()) + 1))
    cs, _, total = full
    v = len(cs[0])
    for i, t in enumerate(texts):
        d = toks(t)
        r = got[i]
        known = sum((x,) in cs[0] for x in d)
        base = sum(math.log10((cs[0][(x,)] + 0.5) / (total + 0.5 * (v + 1))) for x in d)
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (crc[i] % 5 == 1, len(d), known, total)
        assert math.isclose(r.base_score, base, rel_tol=1e-9)
        want, gs = 0.0, [grams(d, k) for k in range(1, order + 1)]
        for j in range(len(d)):
            b, p = est(full, gs, j)
            want += math.log10(w[b, 0] / (v + 1) + sum(w[b, k + 1] * p[k] for k in range(order)))
        assert math.isclose(r.score, want, rel_tol=1e-6, abs_tol=1e-9), (i, r.score, want)


def test_probabilities_sum_to_one():
    w = lm.learn(np.array([5 * lm.BINS + 9, 5 * lm.BINS + 20]), np.array([3, 1]), 1, 1e-3)
    assert np.allclose(w.sum(axis=1), 1)


def test_held_out_text_is_likelier_than_by_the_base(spark):
    r = lm.scored(spark.read.parquet(f"{SF}/documents.parquet")).where("held_out").groupBy().sum("score", "base_score", "n_tokens").first()
    assert r[0] > r[1] and r[2] > 0


def test_empty(spark):
    assert lm.scored(docs(spark, [])).count() == 0
    assert lm.scored(docs(spark, [None])).first().n_tokens == 1
