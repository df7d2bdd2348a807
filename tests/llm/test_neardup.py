import random

import numpy as np
import pytest

from bitextforge.llm import neardup
from bitextforge.llm.common import ASCII_LOWER

from .helpers import ODD, docs


def plain(texts):
    words = [(t or "").encode().translate(ASCII_LOWER).split() for t in texts]
    sets = [{tuple(w[i : i + 5]) for i in range(len(w) - 4)} or ({tuple(w)} if w else set()) for w in words]
    root = list(range(len(texts)))
    def find(i):
        while root[i] != i:
            i = root[i]
        return i
    for i in range(len(texts)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and 100 * both >= 75 * len(sets[i] | sets[j]):
                a, b = sorted((find(i), find(j)))
                root[b] = a
    return [len(s) for s in sets], [find(i) for i in range(len(texts))]


def corpus(seed):
    rnd = random.Random(seed)
    out = list(ODD)
    for g in range(4):
        base = [f"g{g}w{i}" for i in range(120)]
        for _ in range(25):  # a chain of copies that drift apart, so that ends are linked through the middle only
            w = list(base)
            for _ in range(rnd.randrange(0, 6)):
                w[rnd.randrange(len(w))] = f"x{rnd.random()}"
            out.append(" ".join(w) if rnd.random() < 0.8 else " ".join(w).upper())
            if rnd.random() < 0.3:
                base = w
    rnd.shuffle(out)
    return out


@pytest.mark.parametrize("seed", [1, 2])
def test_classes_against_all_pairs(spark, seed):
    texts = corpus(seed)
    sizes, comp = plain(texts)
    got = {r.doc_id: r for r in neardup.classes(docs(spark, texts)).collect()}
    assert len(got) == len(texts)
    for i in range(len(texts)):
        assert (got[i].n_shingles, got[i].component_id, got[i].kept) == (sizes[i], comp[i], comp[i] == i), i


def test_small_blocks_give_the_same(spark, monkeypatch):
    texts = corpus(3)
    want = plain(texts)[1]
    monkeypatch.setattr(neardup, "BLOCK", 5)
    assert [r.component_id for r in neardup.classes(docs(spark, texts)).orderBy("doc_id").collect()] == want


@pytest.mark.parametrize("size", [40, 300, 700, 6000])
def test_odd_sketch_estimates_high_similarity(size):
    rng = np.random.default_rng(5)
    for share in (0.75, 0.9, 1.0):
        errors = []
        for _ in range(60):
            x = rng.integers(1, 2**63, size, dtype=np.uint64)
            n = int(size * (1 - share) / (1 + share))
            cut = int(rng.integers(0, n + 1))  # sizes differ too
            y = np.concatenate([x[n:], rng.integers(1, 2**63, n - cut, dtype=np.uint64)])
            _, s = neardup.signatures([np.sort(x), np.sort(y)])
            est, may = neardup.similarity(s.view(np.uint64), np.array([len(x), len(y)]), 0, np.array([1]))
            true = (size - n) / (size + n - cut)
            errors.append(est[0] - true)
            assert true < 0.75 or may[0]
        assert abs(np.mean(errors)) < 0.01 and np.max(np.abs(errors)) < (0.06 if size <= 512 else 0.09)


def test_whole_sets_just_under_the_bar_are_ruled_out_and_none_on_it():
    rng = np.random.default_rng(6)
    for size in (7, 70, 350):
        for own, expected in ((size // 7, True), (size // 5, False)):  # similarity 6/8, and under 0.67
            for _ in range(200):
                x = rng.integers(1, 2**63, size, dtype=np.uint64)
                y = np.concatenate([x[own:], rng.integers(1, 2**63, own, dtype=np.uint64)])
                _, s = neardup.signatures([np.sort(x), np.sort(y)])
                may = neardup.similarity(s.view(np.uint64), np.array([size, size]), 0, np.array([1]))[1][0]
                assert may if expected else size < 70 or not may


def test_components_of_a_path_and_empty(spark):
    path = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 101)], "a long, b long")
    for most in (10**6, 10):
        got = {r.node: r.component for r in neardup.components(path, most).collect()}
        assert got == {i: 0 for i in range(41)} | {100: 100, 101: 100}
    assert neardup.components(path.limit(0)).count() == 0 == neardup.components(path.limit(0), -1).count()


def test_empty_and_keep_one(spark):
    assert neardup.classes(docs(spark, [])).count() == 0
    both = docs(spark, ["a b c", "A b  c", None, None, "q"], ids=[5, 3, 9, 10, 11])
    left = neardup.keep_one(both)
    assert left.columns == both.columns and sorted(r.doc_id for r in left.collect()) == [3, 9, 10, 11]


def _alternating(n):
    """The parity sequence of length n over two letters, and its complement."""
    bits = [bin(i).count("1") & 1 for i in range(n)]
    return "".join("ab"[b] for b in bits), "".join("ba"[b] for b in bits)


def test_patterned_words_stay_apart(spark):
    x, y = _alternating(1024)
    got = neardup.classes(docs(spark, [f"{x} A", f"{y} A", f"{x} A", f"{y} {x}"])).orderBy("doc_id").collect()
    assert [r.component_id for r in got] == [0, 1, 0, 3]


def test_texts_of_one_id_are_linked_each(spark):
    rows = [(1, "a b c d e f g h"), (1, "z y x w v u t s"), (2, "z y x w v u t s r"), (None, "z y x w v u t s r"), (7, "q1 q2 q3 q4 q5"), (8, "q1 q2 q3 q4 q5")]
    got = neardup.classes(docs(spark, [t for _, t in rows], ids=[i for i, _ in rows])).collect()
    assert sorted((r.doc_id or 0, r.component_id) for r in got) == [(0, 1), (1, 1), (1, 1), (2, 1), (7, 7), (8, 7)]


def test_hot_bucket_over_salts(spark, monkeypatch):
    """One large group whose members meet their salt's head first, and outsiders of the same buckets."""
    rnd = random.Random(9)
    base = [f"w{i}" for i in range(80)]
    texts = []
    for k in range(120):
        w = list(base)
        for _ in range(rnd.randrange(0, 4) if k % 6 else 14):
            w[rnd.randrange(len(w))] = f"x{rnd.random()}"
        texts.append(" ".join(w))
    monkeypatch.setattr(neardup, "SALTS", 3)
    monkeypatch.setattr(neardup, "BLOCK", 16)
    assert [r.component_id for r in neardup.classes(docs(spark, texts)).orderBy("doc_id").collect()] == plain(texts)[1]
