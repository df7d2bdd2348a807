import hashlib
import random
from collections import Counter

import pytest

from bitextforge.llm import substring

from .helpers import ODD, docs


def plain(texts, n):
    words = [(t or "").encode().split() for t in texts]
    count = Counter(tuple(w[i : i + n]) for w in words for i in range(len(w) - n + 1))
    for w in words:
        gone = {j for i in range(len(w) - n + 1) if count[tuple(w[i : i + n])] > 1 for j in range(i, i + n)}
        kept = b" ".join(x for j, x in enumerate(w) if j not in gone)
        yield len(w), len(gone), hashlib.sha256(kept).hexdigest()


@pytest.mark.parametrize("n", [2, 5, 8, 35])
def test_against_plain_counting(spark, n):
    rnd = random.Random(n)
    passage = [f"p{i}" for i in range(60)]
    texts = list(ODD)
    for k in range(40):
        w = [rnd.choice("abcde") for _ in range(rnd.randrange(0, 30))] if k % 2 else [f"u{k}_{i}" for i in range(50)]
        a = rnd.randrange(0, 30)
        texts.append(" ".join(w[:10] + passage[a : a + rnd.randrange(1, 45)] + w[10:]))
    texts += texts[-3:]
    got = {r.doc_id: r for r in substring.repeats(docs(spark, texts), n, chunk_bytes=300 if n % 2 else 1 << 20, gathered=2000).collect()}
    assert len(got) == len(texts)
    for i, want in enumerate(plain(texts, n)):
        assert (got[i].n_words, got[i].n_removed, got[i].kept_sha256) == want, (i, texts[i][:80])


def test_empty_and_null_ids(spark):
    assert substring.repeats(docs(spark, [])).count() == 0
    rows = substring.repeats(docs(spark, ["a b", "a b"], ids=[None, None]), 2, with_text=True).collect()
    assert [(r.doc_id, r.n_removed, r.kept_text) for r in rows] == [(None, 2, "")] * 2


def test_documents_are_shuffled_once(spark):
    plan = substring.repeats(docs(spark, ["a b c"] * 9), 2)
    plan.collect()
    text = plan._jdf.queryExecution().executedPlan().toString()
    assert text.count("ReusedExchange") + text.count("ReusedQueryStage") >= 1 or "Reused" in text


def test_patterned_words_do_not_repeat(spark):
    bits = [bin(i).count("1") & 1 for i in range(1024)]
    words = ["".join(w[b] for b in bits) for w in ("ab", "ba")]
    texts = [" ".join(f"{x}{i}" if i % 2 else x for i in range(40)) for x in words] + [" ".join([words[0]] * 20 + [words[k]] + ["z"] * 20) for k in (0, 1)]
    got = {r.doc_id: r for r in substring.repeats(docs(spark, texts)).collect()}
    for i, want in enumerate(plain(texts, 35)):
        assert (got[i].n_words, got[i].n_removed, got[i].kept_sha256) == want
