"""What the segmentation workload needs for larger tables, against plain versions of the same."""

import random
import time
from collections import Counter

import pytest
from pyspark.sql import functions as F

from bitextforge.operators import bpe, dgs, em, lexicon, metrics
from bitextforge.plans import fixtures as fx

D = "/root/testdata/sf0.001"


def plain_distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        diag, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            diag, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, diag + (x != y))
    return row[-1]


def plain_merges(units, merges, min_n):
    state, out = {u: bpe.split_unit(u) for u in units if u}, []
    while len(out) < merges:
        count = Counter()
        for u, s in state.items():
            for p in zip(s, s[1:]):
                count[p] += units[u]
        best = min(count.items(), key=lambda x: (-x[1], x[0]), default=None)
        if best is None or best[1] < min_n:
            break
        out.append((*best[0], best[1]))
        state = {u: bpe.merge_symbols(s, *best[0]) for u, s in state.items()}
    return out


def plain_pieces(unit, ranks):
    s = bpe.split_unit(unit)
    while len(s) > 1:
        best = min(zip(s, s[1:]), key=lambda p: ranks.get(p, 1 << 60))
        if best not in ranks:
            break
        s = bpe.merge_symbols(s, *best)
    return [x.removesuffix(bpe.END) for x in s]


def test_edit_distance_of_long_lines():
    rnd = random.Random(3)
    for _ in range(300):
        a, b = ([rnd.choice("abcd") for _ in range(rnd.randrange(90))] for _ in range(2))
        assert metrics.edit_distance(a, b) == plain_distance(a, b)
    long = [str(rnd.randrange(3000)) for _ in range(20_000)]
    began = time.time()
    assert metrics.edit_distance(long, long[:7000] + ["x", "y"] + long[7001:-5]) == 7
    assert time.time() - began < 10  # minutes, cell by cell


def test_merges_and_pieces_equal_plain_ones():
    rnd = random.Random(5)
    for _ in range(200):
        letters = rnd.choice(["ab", "abc", "abcdefgh", "a<>/u", "añ😀"])
        units = {"".join(rnd.choices(letters, k=rnd.randrange(14))): rnd.randint(1, 5) for _ in range(rnd.randrange(25))}
        merges, min_n = rnd.choice([3, 30, 1000]), rnd.choice([1, 2, 4])
        got = bpe.learn_local(units, merges, min_n)
        assert got == plain_merges(units, merges, min_n)
        ranks = {(a, b): k for k, (a, b, _) in enumerate(got)}
        for u in [*units, "".join(rnd.choices(letters, k=12))]:
            assert bpe.apply_local(u, ranks) == plain_pieces(u, ranks)


def test_merges_of_each_name_are_its_own(spark):
    rows = [("x", "abab", 3), ("x", "abc", 2), ("y", "bcbc", 4), ("y", "abc", 1)]
    df = spark.createDataFrame(rows, "name string, unit string, n bigint")
    model = bpe.learn_each(df, 5)
    seg = {(r.name, r.unit): list(r.pieces) for r in bpe.segment_each(df, model).collect()}
    for name in "xy":
        units = {u: n for m, u, n in rows if m == name}
        want = bpe.learn_local(units, 5)
        assert [(r.left, r.right, r.n) for r in model.where(F.col("name") == name).orderBy("rank").collect()] == want
        ranks = {(a, b): k for k, (a, b, _) in enumerate(want)}
        assert all(seg[name, u] == bpe.apply_local(u, ranks) for u in units)


def test_bleu_of_rows_equals_bleu(spark):
    rnd = random.Random(7)
    rows = [(k, rnd.choice("xy"), rnd.choices("abc", k=rnd.randrange(9)), rnd.choices("abc", k=rnd.randrange(9))) for k in range(60)]
    df = spark.createDataFrame(rows, "k bigint, name string, h array<string>, r array<string>")
    both = [{r.name: r.asDict() for r in x.collect()} for x in (metrics.bleu(df, "h", "r", "k", ["name"]), metrics.bleu_of_rows(df, "h", "r", ["name"]))]
    assert both[0] == both[1] and both[0]["x"]["bleu"] > 0


@pytest.mark.parametrize("dense", [0, 6, 1 << 40])
def test_lexicon_sums_by_place_and_by_sorting(spark, monkeypatch, dense):
    monkeypatch.setattr(em, "DENSE", dense)
    monkeypatch.setattr(em, "LEAST", 200)
    rnd = random.Random(11)
    rows = [(k, " ".join(rnd.choices("abcdefghij", k=rnd.randint(1, 8))), " ".join(rnd.choices("qrstuvwxyz", k=rnd.randint(1, 8)))) for k in range(120)]
    bt = spark.createDataFrame(rows, "pair_id bigint, src string, tgt string")
    got = {(r.s, r.t): r.p for r in lexicon.learn(bt, 3, 0.01).collect()}
    want = {(r.s, r.t): r.p for r in lexicon.rounds(lexicon.pair_counts(bt), 3, 0.01).collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - p) < 1e-12 for k, p in want.items())


def test_strategies_share_what_is_read_once(spark):
    """Stems and gold splits come from files of their own, so that no strategy reads the texts anew; shared candidates give the same splits."""
    bt, gold, stems, rules = fx.inflected(spark, D)
    assert not any("documents.parquet" in f for x in (stems, gold) for f in x.inputFiles())
    words = gold.select("word", F.lit(1).cast("bigint").alias("n")).limit(300).localCheckpoint()
    known = dgs.looked_up(words, stems, rules)
    rows = lambda df: sorted(map(str, df.collect()))
    assert rows(dgs.greedy(words, stems, rules, known=known)) == rows(dgs.greedy(words, stems, rules))
    assert rows(dgs.fit(words, stems, rules, known=known, rounds=2)[0]) == rows(dgs.fit(words, stems, rules, rounds=2)[0])
