from hypothesis import given
from hypothesis import settings as hsettings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from bitextforge.functions import rules, text
from bitextforge.operators import clean, mix

BT = "pair_id long, src_lang string, tgt_lang string, src string, tgt string, source string"


def test_tokens_are_letter_runs_or_single_signs(spark):
    df = spark.createDataFrame([("Ab1 2c, 33é!",), ("",), (None,)], "t string")
    assert [r[0] for r in df.select(text.tokenize("t")).collect()] == [["Ab", "1", "2", "c", ",", "3", "3", "é", "!"], [], []]


def test_joiners_put_blanks_back(spark):
    rows = ["Hello, world! (ok) 12.5", "a-b", "no", "x ,y", ""]
    df = spark.createDataFrame([(x,) for x in rows], "t string")
    assert [r[0] for r in df.select(text.detokenize(text.tokenize_joined("t"))).collect()] == rows


def test_ngrams(spark):
    df = spark.createDataFrame([(["a", "b", "c"],), (["a"],), ([],)], "t array<string>")
    assert [r[0] for r in df.select(text.ngrams("t", 2)).collect()] == [["a b", "b c"], [], []]


def test_rules_at_their_borders(spark):
    def toks(n):
        return " ".join(["w"] * n)
    df = spark.createDataFrame([(2,), (3,), (100,), (101,)], "n int").select("n", F.array_repeat(F.lit("w"), F.col("n")).alias("t"))
    got = {r.n: (r.a, r.b) for r in df.select("n", rules.too_short("t").alias("a"), rules.too_long("t").alias("b")).collect()}
    assert got == {2: (True, False), 3: (False, False), 100: (False, False), 101: (False, True)}
    pairs = spark.createDataFrame([("abcdefghij", "abcdefghiX"), ("abcdefghij", "abcdefgXYZ"), ("", ""), (None, "abc"), ("a", "abcdef")], "s string, t string")
    assert [r[0] for r in pairs.select(rules.similar_sides("s", "t")).collect()] == [True, False, True, False, False]
    enc = spark.createDataFrame([("cafÃ©",), ("café",), ("�",), ("",)], "s string")
    assert [r[0] for r in enc.select(rules.encoding_error("s")).collect()] == [True, False, True, False]
    run = spark.createDataFrame([("x x x x",), ("x x x",), ("a b a b",)], "s string")
    assert [r[0] for r in run.select(rules.repeated_run(text.tokenize("s"))).collect()] == [True, False, False]


def test_exempt_pairs_bypass_rules_and_dedup(spark):
    rows = [(1, "a", "b", "one two three", "uno dos tres", "x"), (2, "a", "b", "one two three", "uno dos tres", "x"), (3, "a", "b", "short", "s", "x"), (4, "a", "b", "short", "s", "good"), (5, "a", "b", "short", "s", "good")]
    bt = spark.createDataFrame(rows, BT).withColumn("exempt", F.col("source") == "good")
    for order in ("rules_first", "dedup_first"):
        assert sorted(r.pair_id for r in clean.shallow(bt, order=order).collect()) == [1, 4, 5]


def test_dedup_keeps_one_and_its_columns(spark):
    bt = spark.createDataFrame([(3, "a", "b", "X  y", "t", "s"), (1, "a", "b", "x y", "t", "s"), (2, "a", "b", "x y", "t", "s")], BT)
    assert sorted(r.pair_id for r in clean.dedup(bt).collect()) == [1, 3]
    assert [r.pair_id for r in clean.dedup(bt, mode="normalised").collect()] == [1]


@given(st.integers(0, 50), st.integers(0, 400))
@hsettings(max_examples=200, deadline=None)
def test_copies_are_exact(n, target):
    whole, extra = mix.copies(n, target)
    assert whole * n + extra == (target if n and target >= n else n)


def test_published_oversampling_sizes():
    assert [mix.copies(933_356, t) for t in (2_000_000, 3_000_000, 5_000_000)] == [(2, 133_288), (3, 199_932), (5, 333_220)]
