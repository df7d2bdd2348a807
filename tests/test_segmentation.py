import itertools
import math
from collections import Counter

import pytest
from pyspark.sql import functions as F

from bitextforge.operators import bpe, dgs, mdl, metrics, paradigm
from bitextforge.plans import fixtures as fx
from bitextforge.plans import workloads

SF = "/root/testdata/sf0.001"
RULES = "paradigm string, strip string, suffix string, cond string, next_paradigm string"


def test_chain_of_paradigms(spark):
    rules = spark.createDataFrame([("240", "", "ko", ".", "243"), ("240", "", "z", ".", None), ("240", "", "rekin", ".", None), ("243", "", "ak", ".", None)], RULES)
    stems = spark.createDataFrame([("etxe", "240")], "stem string, paradigm string")
    vocab = spark.createDataFrame([("etxekoak", 1), ("etxez", 1), ("etxe", 1), ("x", 1)], "word string, n long")
    got = {r.word: list(r.morphs) for r in paradigm.candidates(vocab, stems, paradigm.closure(rules)).collect()}
    assert got == {"etxekoak": ["etxe", "ko", "ak"], "etxez": ["etxe", "z"], "etxe": ["etxe"]}


def test_affix_file_with_strip_condition_and_cycle(spark, tmp_path):
    (tmp_path / "x.aff").write_text("SET UTF-8\nSFX A Y 2\nSFX A y ies [^aeiou]y\nSFX A 0 s/B [aeiou]y\nSFX B Y 1\nSFX B 0 x/B .\n")
    (tmp_path / "x.dic").write_text("3\nfly/A\nboy/A\nplain\n")
    stems, rules = paradigm.read_affix(spark, str(tmp_path / "x.aff"), str(tmp_path / "x.dic"))
    chains = paradigm.closure(rules, max_depth=3)
    made = {r.surface for r in paradigm.generate(stems, chains).collect()}
    assert made == {"fly", "boy", "plain", "flies", "boys", "boysx", "boysxx"}
    vocab = spark.createDataFrame([(w, 1) for w in [*made, "flys", "boies"]], "word string, n long")
    assert {r.word for r in paradigm.candidates(vocab, stems, chains).collect()} == made


def test_analysis_equals_generation_on_observed_words(spark):
    vocab = fx.vocabulary(fx.segments(spark, SF)).where("lang = 'es'")
    stems, rules = fx.dictionary(vocab)
    chains = paradigm.closure(rules)
    words = vocab.select(F.col("word").alias("surface"))
    a = {(r.surface, r.stem, tuple(r.morphs)) for r in paradigm.generate(stems, chains).join(words, "surface", "left_semi").collect()}
    b = {(r.word, r.stem, tuple(r.morphs)) for r in paradigm.candidates(vocab, stems, chains).collect()}
    assert a == b and a


@pytest.fixture(scope="module")
def fitted(spark):
    vocab = fx.vocabulary(fx.segments(spark, SF)).where("lang = 'es'").cache()
    stems, rules = fx.dictionary(vocab)
    table, model = dgs.fit(vocab, stems, rules, rounds=3)
    return vocab, stems, rules, table.cache(), model


def test_guided_splits_rebuild_words_and_leave_unique_words_alone(spark, fitted):
    vocab, stems, rules, table, _ = fitted
    rows = table.collect()
    assert len(rows) == vocab.count() and all("".join(r.morphs) == r.word for r in rows)
    unique = {r.word: list(r.morphs) for r in rows if r.status == "unique"}
    greedy = {r.word: list(r.morphs) for r in dgs.greedy(vocab, stems, rules).where("status = 'unique'").collect()}
    assert unique == greedy and {r.status for r in rows} == {"unique", "homograph", "unknown"}
    suffixes = {s for _, _, s, _, _ in fx.RULES}
    assert all(m in suffixes for r in rows for m in r.morphs[1:])


def test_viterbi_against_all_splits():
    chars = {c: 1.0 + i / 10 for i, c in enumerate("abc")} | {mdl.EOM: 1.0}
    model = mdl.Model({"a": 3.0, "ab": 2.0, "ca": 1.0, "bc": 4.0}, chars)
    costs = model.costs()
    for n in range(1, 8):
        for w in map("".join, itertools.product("abc", repeat=n)):
            best = math.inf
            for cuts in itertools.product((0, 1), repeat=n - 1):
                parts, at = [], 0
                for i, c in enumerate(cuts, 1):
                    if c:
                        parts.append(w[at:i])
                        at = i
                parts.append(w[at:])
                if all(p in costs or len(p) == 1 or p == w for p in parts):
                    best = min(best, sum(costs.get(p, model.unknown(p) if p not in costs else 0) for p in parts))
            got = mdl.viterbi(w, costs, model.unknown)
            assert "".join(got) == w and math.isclose(sum(costs.get(p, model.unknown(p)) for p in got), best, rel_tol=1e-9)


def test_both_trainers_shorten_the_description(spark):
    stems, ends = ["kal", "mor", "tes", "vin", "dor", "pal"], ["", "ak", "eko", "tan"]
    vocab = spark.createDataFrame([(s + e, 5) for s in stems for e in ends], "word string, n long")
    whole = mdl.Model({s + e: 1.0 for s in stems for e in ends}, mdl.char_costs(vocab)).description_length()
    for algo in ("viterbi_batch", "recursive_split"):
        model = mdl.train(vocab, algo=algo, count_mode="types")
        assert model.description_length() < whole, algo
    split = {r.word: list(r.morphs) for r in mdl.segment(vocab, mdl.train(vocab, algo="recursive_split", count_mode="types")).collect()}
    assert all("".join(m) == w for w, m in split.items())


def plain_bpe(units, merges):
    words = {u: list(bpe.split_unit(u)) for u in units}
    out = []
    for _ in range(merges):
        c = Counter()
        for u, s in words.items():
            for p in zip(s, s[1:]):
                c[p] += units[u]
        if not c or max(c.values()) < 2:
            break
        pair = min(c, key=lambda p: (-c[p], p))
        out.append((*pair, c[pair]))
        words = {u: list(bpe.merge_symbols(tuple(s), *pair)) for u, s in words.items()}
    return out


def test_bpe_index_equals_plain_loop(spark):
    units = {"aaaa": 5, "abab": 4, "banana": 3, "bandana": 2, "x": 9, "anan": 1}
    want = plain_bpe(units, 30)
    assert bpe.learn_local(units, 30) == want
    df = spark.createDataFrame(list(units.items()), "unit string, n long")
    assert [(r.left, r.right, r.n) for r in bpe.learn(df, 30).orderBy("rank").collect()] == want
    ranks = {(a, b): i for i, (a, b, _) in enumerate(want)}
    assert all("".join(bpe.apply_local(u, ranks)) == u for u in units)


def test_word_examples(spark):
    got = {r.word: (r.greedy, r.guided) for r in workloads.w5(spark, SF).collect()}
    assert got["adierazitako"] == ("adieraz+itako", "adierazi+tako") and got["asia"] == ("as+ia", "asia")


def test_boundary_scores(spark):
    a = spark.createDataFrame([("abcd", ["ab", "cd"]), ("xyz", ["xyz"])], "word string, morphs array<string>")
    b = spark.createDataFrame([("abcd", ["a", "b", "cd"]), ("xyz", ["xyz"])], "word string, morphs array<string>")
    r = metrics.boundary_prf(b, a).first()
    assert (r.words, r.precision, r.recall, r.exact_share) == (2, 0.5, 1.0, 0.5)
    assert metrics.boundary_prf(a, a).first().f1 == 1.0
