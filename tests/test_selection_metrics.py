import math
import random

import pytest
from pyspark.sql import functions as F

from bitextforge.operators import acquire, lexicon, metrics, mix, monitor, ngram, select

SF = "/root/testdata/sf0.001"


def toks(spark, texts):
    return spark.createDataFrame([(i, t.split()) for i, t in enumerate(texts)], "seg_id long, tokens array<string>")


@pytest.mark.parametrize("smoothing", ["witten_bell", "kneser_ney", "add_k"])
@pytest.mark.parametrize("order", [2, 3])
def test_probabilities_sum_to_one(spark, smoothing, order):
    lm = ngram.train(toks(spark, ["a b c", "a b", "b c a b", ""]), order, smoothing)
    kinds = [r.t for r in lm["n1"].select("t").distinct().collect()] + ["never seen"]
    hs = [r.h for r in lm[f"n{order}"].select("h").distinct().collect()]
    asked = spark.createDataFrame([(h, t) for h in hs for t in kinds], "h string, t string")
    assert all(abs(r.s - 1) < 1e-9 for r in ngram.probabilities(asked, lm).groupBy("h").agg(F.sum("p").alias("s")).collect())


def test_cross_entropy_by_hand(spark):
    lm = ngram.train(toks(spark, ["a b", "a b"]), 2)
    got = ngram.cross_entropy(toks(spark, ["a b", "zz"]), lm).orderBy("seg_id").collect()
    assert got[0].ce < got[1].ce and ngram.perplexity(toks(spark, ["a b"]), lm).first().tokens == 3


def test_histogram_selection_equals_sort(spark):
    rnd = random.Random(4)
    rows = [(i, rnd.choice([0.5, 0.25, rnd.random(), rnd.random() ** 9])) for i in range(3000)]
    df = spark.createDataFrame(rows, "id long, x double")
    order = [i for i, _ in sorted(rows, key=lambda r: (r[1], r[0]))]
    for n in (0, 1, 700, 1500, 2999, 3000, 4000):
        got = {r.id for r in select.lowest_n(df, "x", n, "id", small=50).collect()}
        assert got == set(order[:n]), n


def test_oversample_is_exact_and_even(spark):
    df = spark.range(7).select(F.col("id").alias("pair_id"))
    for target in (3, 7, 8, 20, 21):
        rows = mix.oversample(df, target).groupBy("pair_id").count().collect()
        assert sum(r["count"] for r in rows) == max(7, target) and max(r["count"] for r in rows) - min(r["count"] for r in rows) <= 1


def test_batches_hold_their_budget(spark):
    df = spark.range(2000).select(F.col("id").alias("pair_id"), (F.col("id") % 60 + 1).cast("int").alias("tgt_n"))
    b = mix.token_batches(df, 300, shards=2).groupBy("batch_id").agg(F.sum("tgt_n").alias("t"), F.max("tgt_n").alias("m"), F.min("tgt_n").alias("l")).collect()
    assert all(r.t <= 300 + r.m and r.m - r.l < 10 for r in b)


def test_schedule_peaks_at_warmup(spark):
    s = spark.range(1, 400).select((F.col("id") * 100).cast("double").alias("s")).withColumn("r", mix.warmup_rsqrt(F.col("s")))
    assert s.orderBy(F.desc("r")).first().s == 16_000


def test_stop_point_by_hand(spark):
    ppl = [9, 8, 7, 7, 7, 8, 9]
    log = spark.createDataFrame([(1, i + 1, float(p), float(i % 3)) for i, p in enumerate(ppl)], "run_id long, step int, ppl double, bleu double")
    r = monitor.stop_point(log, 3).first()
    assert (r.stop_step, r.stopped, r.best_step) == (6, True, 3)
    assert monitor.stop_point(log, 10).first().stopped is False
    assert monitor.best_checkpoint(log, 3).first().step == 3


def test_bleu_and_ter_identities(spark):
    df = spark.createDataFrame([(1, "the cat sat on the mat".split(), "the cat sat on the mat".split()), (2, "a b c d e".split(), "a b c d e".split())], "k long, h array<string>, r array<string>")
    b = metrics.bleu(df, "h", "r", "k").first()
    assert b.bleu == 100 and metrics.ter(df, "h", "r").first().ter == 0
    none = df.withColumn("h", F.array(F.lit("zz")))
    assert metrics.bleu(none, "h", "r", "k").first().bleu == 0


def test_bleu_by_hand(spark):
    df = spark.createDataFrame([(1, "the the the the".split(), "the cat the dog x".split())], "k long, h array<string>, r array<string>")
    r = metrics.bleu(df, "h", "r", "k", max_n=1).first()
    assert r.p1 == 0.5 and abs(r.bleu - 100 * 0.5 * 2.718281828459045 ** (1 - 5 / 4)) < 1e-4


def test_shifts_never_add_edits():
    rnd = random.Random(1)
    for _ in range(200):
        ref = [rnd.choice("abcdef") for _ in range(rnd.randrange(1, 9))]
        hyp = [rnd.choice("abcdef") for _ in range(rnd.randrange(0, 9))]
        assert metrics.edits_with_shifts(hyp, ref) <= metrics.edit_distance(hyp, ref)
    assert metrics.edits_with_shifts("c d a b".split(), "a b c d".split()) == 1


def test_lexicon_against_plain_rounds(spark):
    pairs = [("la casa", "the house"), ("la flor", "the flower"), ("casa", "house")]
    bt = spark.createDataFrame([(i, s, t) for i, (s, t) in enumerate(pairs)], "pair_id long, src string, tgt string")
    p = None
    for _ in range(3):
        c: dict = {}
        for s, t in pairs:
            ss = [lexicon.NULL, *s.split()]
            for b in t.split():
                z = sum(p[a, b] if p else 1.0 for a in ss)
                for a in ss:
                    c[a, b] = c.get((a, b), 0.0) + (p[a, b] if p else 1.0) / z
        p = {k: v / sum(x for (a, _), x in c.items() if a == k[0]) for k, v in c.items()}
    got = {(r.s, r.t): r.p for r in lexicon.ibm1(bt, 3, prune=0.0).collect()}
    assert set(got) == set(p) and all(abs(got[k] - p[k]) < 1e-9 for k in p)


def test_lift_over_the_null_word(spark):
    lex = spark.createDataFrame([(0, lexicon.NULL, "x", 0.2), (0, "a", "x", 0.8), (0, "a", "y", 0.2), (1, lexicon.NULL, "x", 0.5), (1, "a", "x", 0.1)], "fold int, s string, t string, p double")
    got = {(r.fold, r.t): round(r.lift, 6) for r in lexicon.lifted(lex).collect()}
    assert got == {(0, "x"): round(math.log(4), 6), (0, "y"): round(math.log(0.2 / 1e-4), 6), (1, "x"): 0.0}


def test_pairs_are_judged_by_the_other_half(spark):
    words = [(f"s{i % 7} s{i % 5}", f"t{i % 7} t{i % 5}") for i in range(60)]
    bt = spark.createDataFrame([(i, *w) for i, w in enumerate(words)], "pair_id long, src string, tgt string").cache()
    made = lexicon.train(bt, iters=2).lex[0].collect()
    for k in (0, 1):
        other = lexicon.ibm1(bt.where(lexicon.fold() == 1 - k), 2)
        want = {(r.s, r.t): round(r.p, 9) for r in other.collect()}
        assert {(r.s, r.t): round(r.p, 9) for r in made if r.fold == k} == want


def test_moved_marks_shifts_that_change_the_pair(spark):
    from bitextforge.plans import fixtures as fx

    rows = [(i * 64, "fr", "en", f"a b c {'same' if i % 3 else i}", f"w{i}") for i in range(200)]
    bt = spark.createDataFrame(rows, "pair_id long, src_lang string, tgt_lang string, src string, tgt string")
    old = {r[0]: r[3] for r in rows}
    got = fx.plant_flaws(bt, "src").where("flaw = 'shift'").collect()
    assert got and all(r.moved == (r.src != old[r.pair_id]) for r in got) and {r.moved for r in got} == {True, False}


def test_holdout_modes_and_catalogue(spark):
    seg = spark.createDataFrame([(1, "x one two three four five six seven eight nine y"), (1, "other"), (2, "nothing"), (3, "exact")], "doc_id long, text string")
    held = spark.createDataFrame([("one two three four five six seven eight nine",), ("exact",)], "text string")
    assert {r.doc_id for r in acquire.talks_with(seg, held).collect()} == {1, 3}
    assert {r.doc_id for r in acquire.talks_with(seg, held, mode="exact").collect()} == {3}
    assert {r.doc_id for r in acquire.talks_with(seg, held, mode="ngram").collect()} == {1}
    kept, gone = acquire.drop_by_content(seg, held.limit(0))
    assert kept.count() == 4 and gone.count() == 0
    assert acquire.relevant_pairs([("a", "b"), ("a", "c"), ("c", "d"), ("e", "b")], ("a", "b")) == [("a", "b"), ("a", "c"), ("e", "b")]


def test_lexicon_in_blocks_equals_rounds_over_counts(spark, monkeypatch):
    from bitextforge.operators import em

    words = [f"w{k}" for k in range(30)]
    rows = [(i, " ".join(words[(i * j + j) % (7 + i % 23)] for j in range(1, 3 + i % 9)), " ".join(words[(i + j * j) % (5 + i % 19)].upper() for j in range(1, 2 + i % 11)), 1.0 + i % 3) for i in range(200)] + [(200, "", "w1 w1", 1.0), (201, "w2", "", 1.0)]
    bt = spark.createDataFrame(rows, "pair_id long, src string, tgt string, weight double")
    want = {(r.s, r.t): r.p for r in lexicon.rounds(lexicon.pair_counts(bt, weight="weight"), 3, 1e-3).collect()}
    for name, n in (("LEAST", 40), ("PIECE", 25), ("BLOCKS", 500)):  # frequent words have several blocks, their pairs dealt over them
        monkeypatch.setattr(em, name, n)
    got = {(r.s, r.t): r.p for r in lexicon.learn(bt, 3, 1e-3, weight="weight").collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-12 for k in want)
    half = bt.where("pair_id % 2 = 0")
    start = spark.createDataFrame([(*k, p) for k, p in want.items()], "s string, t string, p double")
    want = {(r.s, r.t): r.p for r in lexicon.rounds(lexicon.pair_counts(half), 1, start=start).collect()}
    got = {(r.s, r.t): r.p for r in lexicon.learn(half, 1, start=start).collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-12 for k in want)
    monkeypatch.setattr(lexicon, "pair_counts", None)  # cells of all pairs are never written
    assert lexicon.ibm1(bt, 2).count() > 0
    assert lexicon.ibm1(bt.limit(0), 2).count() == 0


def test_translators_learn_their_lexicon_once(spark):
    from bitextforge.operators import backtrans

    read = spark.sparkContext.accumulator(0)

    def seen(batches):
        for b in batches:
            read.add(b.num_rows)
            yield b

    lex = spark.createDataFrame([("a", "x", 0.75), ("a", "y", 0.25)], "s string, t string, p double").mapInArrow(seen, "s string, t string, p double")
    assert backtrans.Lexical(lex).table == {"a": "x"} and read.value == 2
    assert backtrans.Ensemble(lex, lex).table == {"a": "x"} and read.value == 6


def test_detector_reads_its_training_texts_once(spark):
    from pyspark.sql import functions as F

    from bitextforge.operators import langid

    read = spark.sparkContext.accumulator(0)

    def seen(batches):
        for b in batches:
            read.add(b.num_rows)
            yield b

    texts = [("en", "The  cat\tsat"), ("en", "İstanbul ß"), ("es", "el gato"), ("es", ""), ("es", None)]
    seg = spark.createDataFrame(texts, "lang string, text string")
    want = seg.select("lang", F.explode(langid._char_grams((1, 2, 3))).alias("gram")).groupBy("gram", "lang").count().collect()
    got = langid.train(seg, (1, 2, 3)).collect()
    assert {(r.gram, r.lang, r.n) for r in got} == {tuple(r) for r in want} and len(got) == len(want)
    det = langid.Detector(langid.train(seg.mapInArrow(seen, seg.schema), (1, 2, 3)), (1, 2, 3))
    assert read.value == len(texts)
    table = {(r.gram, r.lang): r.n for r in got}
    text = "el cat"
    total = {x: sum(n for (g, y), n in table.items() if y == x) for x in det.langs}
    types = len({g for g, _ in table})
    score = {x: sum(math.log(table.get((g, x), 0) + 1) - math.log(total[x] + types) for g in langid.grams(text, (1, 2, 3))) for x in det.langs}
    best, other = sorted(score, key=lambda x: -score[x])
    assert det.many([text, text])[1][0] == best and abs(det.one(text)[2] - (score[best] - score[other])) < 1e-9
    assert det.one("") == det.one(None) == (None, 0.0, 0.0, False)


def test_difference_joins_models_to_distinct_events_only(spark, monkeypatch):
    asked = []
    plain = ngram.probabilities

    def seen(rows, lm, name="p"):
        asked.append(rows)
        return plain(rows, lm, name)

    lines = [(k, ["a", "b", "a", "b"] if k % 2 else ["a", "c"]) for k in range(40)]
    pool = spark.createDataFrame(lines, "seg_id long, tokens array<string>")
    a, b = ngram.train(pool.where("seg_id % 2 = 0"), 2), ngram.train(pool, 2)
    want = {r.seg_id: r.o - r.i for r in ngram.cross_entropy(pool, a, name="i").join(ngram.cross_entropy(pool, b, name="o"), "seg_id").collect()}
    monkeypatch.setattr(ngram, "probabilities", seen)
    got = {r.seg_id: r.ced for r in select.ced(pool, a, b).collect()}
    assert asked[0].count() == 6  # not one an event and line
    assert got.keys() == want.keys() and all(abs(got[k] + want[k]) < 1e-9 for k in want)


def test_classifier_learns_its_lexicons_without_pair_counts(spark, monkeypatch):
    rows = [(k, f"a{k % 7} b{k % 5} c{k % 3}", f"x{k % 7} y{k % 5} z{k % 3}") for k in range(60)]
    bt = spark.createDataFrame(rows, "pair_id long, src string, tgt string")
    monkeypatch.setattr(lexicon, "pair_counts", None)
    assert {r.fold for r in lexicon.train(bt, iters=1).lex[0].select("fold").distinct().collect()} == {0, 1}


class Seen(Exception):
    pass


@pytest.mark.parametrize("name", ["w7", "w8", "w9"])
def test_grids_train_on_pairs_of_any_length(spark, monkeypatch, name):
    from bitextforge.functions.text import tokenize
    from bitextforge.plans import workloads

    def seen(pairs, configs, rounds):
        raise Seen({r.low: (r.n, r.most) for r in pairs.where(F.col("way") == "real" if "way" in pairs.columns else F.lit(True)).groupBy("low").agg(F.count("*").alias("n"), F.max(F.size(tokenize("tgt"))).alias("most")).collect()})

    monkeypatch.setattr(workloads, "trained", seen)
    with pytest.raises(Seen) as got:
        workloads.ALL[name](spark, SF)
    low = got.value.args[0][True]
    g = workloads.Grid(spark, SF)
    assert low[0] == g.n_lr and low[1] == g.lr.agg(F.max(F.size(tokenize("tgt")))).first()[0] > 100


def test_bleu_by_key_shuffles_keys_and_pools_rows_of_one_key(spark, monkeypatch):
    rnd = random.Random(3)
    made = lambda: [rnd.choice("abc") for _ in range(rnd.randrange(0, 9))]
    rows = [(k % 3 if k % 7 else None, k if k < 40 else k - 9, made(), made()) for k in range(60)]
    df = spark.createDataFrame(rows, "lang int, k long, hyp array<string>, ref array<string>")
    some = spark.createDataFrame([(g, j, h, r) for j, (g, _, h, r) in enumerate(rows)], df.schema)
    want = [sorted(map(str, metrics.bleu(x, "hyp", "ref", "k", ["lang"]).where("lang is not null").collect())) for x in (df, some)]
    monkeypatch.setattr(metrics, "ngrams", None)  # no n-gram becomes a row
    for most in (100, 0):
        got = [sorted(map(str, metrics.bleu_by_key(x, "hyp", "ref", "k", ["lang"], most).where("lang is not null").collect())) for x in (df, some)]
        assert got == want and len(got[0]) == 3


def test_features_in_blocks_equal_joined_ones(spark, monkeypatch):
    from pyspark.sql.classic.dataframe import DataFrame

    from bitextforge.operators import em

    rnd = random.Random(5)
    side = lambda c: " ".join(c + str(rnd.randrange(12)) for _ in range(rnd.randrange(0, 9)))
    bt = spark.createDataFrame([(k, side("s"), side("t")) for k in range(120)], "pair_id long, src string, tgt string")
    lex = lexicon.train(bt, iters=2).lex
    one = [x.where("fold = 0").drop("fold") for x in lex]
    blocks = em.cover
    got = {}
    for made in ("joined", "blocks"):
        monkeypatch.setattr(em, "cover", (lambda *a: None) if made == "joined" else blocks)
        if made == "blocks":  # several pieces and blocks, frequent words in several
            for name, n in (("LEAST", 40), ("PIECE", 25), ("BLOCKS", 500)):
                monkeypatch.setattr(em, name, n)
            monkeypatch.setattr(DataFrame, "join", kept(DataFrame.join))
        got[made] = [{r.pair_id: [r[f] for f in lexicon.FEATURES] for r in lexicon.features(bt, *x).collect()} for x in (lex, one)]
    for a, b in zip(got["joined"], got["blocks"]):
        assert a.keys() == b.keys() and len(a) == 120 and all(abs(x - y) < 1e-9 for k in a for x, y in zip(a[k], b[k]))
        assert any(sum(v[2:8]) > 0 for v in a.values())


def kept(join):
    """``join``, which no list of word pairs may meet."""

    def run(self, other, on=None, how=None):
        assert not ("t" in self.columns and "_row" in self.columns), "word pairs are joined"
        return join(self, other, on, how)

    return run


def test_lines_are_ciphered_without_a_shuffle_of_tokens(spark, monkeypatch):
    from bitextforge.plans import fixtures as fx

    seg = spark.createDataFrame([(1, "es", "La casa, la 2ª"), (2, "es", "a  b\tnada"), (3, "es", "ñ — ñ")], "seg_id long, lang string, text string")
    mapping = spark.createDataFrame([("la", "the"), ("casa", "house"), ("ñ", "x")], "word string, mapped string")
    both = seg.unionByName(seg.where("seg_id = 1"))
    joined, twice = (sorted(tuple(r) for r in x.join(fx.cipher(x, mapping), "seg_id").select("seg_id", "lang", "text", "ciphered").collect()) for x in (seg, both))
    assert sorted(tuple(r) for r in fx.ciphered(both, mapping).select("seg_id", "lang", "text", "ciphered").collect()) == twice
    assert sorted(tuple(r) for r in fx.ciphered(seg, mapping, 1).select("seg_id", "lang", "text", "ciphered").collect()) == joined
    monkeypatch.setattr(fx, "cipher", None)
    assert sorted(tuple(r) for r in fx.ciphered(seg, mapping).collect()) == joined and joined[0][3] == "the house , the 2 ª"


def test_edit_distance_is_for_pairs_that_break_no_other_rule(spark):
    from bitextforge.operators import clean

    rows = [(0, "uno dos tres", "one two three"), (1, "uno dos tres", "uno dos tres"), (2, "1 2 3", "one two three"), (3, "uno dos tres", None), (4, "a b c " * 40, "c b a " * 40)]
    bt = spark.createDataFrame(rows, "pair_id long, src string, tgt string")
    named = clean.aggressive_rules()
    want = clean.flag(bt, named).where(F.size("fired") == 0).drop("fired")
    made = clean.unflagged(bt, named)
    assert sorted(map(tuple, made.collect())) == sorted(map(tuple, want.collect())) == [rows[0]]
    plan = clean.aggressive(bt)._jdf.queryExecution().executedPlan().toString()
    line = next(x for x in plan.splitlines() if "levenshtein" in x)
    assert line.rindex("regexp_extract_all") < line.index("levenshtein")


def test_classifier_removes_what_its_lexicons_were_learned_from(spark, monkeypatch):
    from pathlib import Path

    rows = [(k, f"a{k % 7} b{k % 5} c{k % 3}", f"x{k % 7} y{k % 5} z{k % 3}") for k in range(60)]
    bt = spark.createDataFrame(rows, "pair_id long, src string, tgt string")
    gone, plain = [], lexicon.discard
    monkeypatch.setattr(lexicon, "discard", lambda df: (gone.extend(df.inputFiles()), plain(df)))
    lexicon.train(bt, iters=2)
    assert any("bitextforge-tokens" in x for x in gone) and not any(Path(x.removeprefix("file:")).exists() for x in gone)
