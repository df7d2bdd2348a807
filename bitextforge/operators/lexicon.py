"""Bilingual lexicon by expectation-maximisation, alignment features and the misalignment classifier."""

from __future__ import annotations

from pyspark.ml.classification import LogisticRegression
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import rules
from ..functions.text import tokenize
from ..schema import DEFAULTS
from . import em
from .durable import discard, durable
from .select import matched_sample

NULL = "<null>"


def _tokens(c: str):
    return tokenize(F.lower(c))


def pair_counts(bt: DataFrame, src: str = "src", tgt: str = "tgt", key: str = "pair_id", weight: str | None = None, split=None, split_tgt=None) -> DataFrame:
    """(key, s, m, t, k, w): how often each word stands on each side of a pair, a null source word included, and the pair's weight.

    ``split`` and ``split_tgt`` make words of the columns; by default lowercased tokens.
    """
    w = F.col(weight).cast("double") if weight else F.lit(1.0)
    s = bt.select(key, F.explode(F.concat(F.array(F.lit(NULL)), (split or _tokens)(src))).alias("s")).groupBy(key, "s").agg(F.count("*").alias("m"))
    t = bt.select(key, w.alias("w"), F.explode((split_tgt or _tokens)(tgt)).alias("t")).groupBy(key, "t").agg(F.count("*").alias("k"), F.max("w").alias("w"))
    return durable(s.join(t, key), "pairs")


def ibm1(bt: DataFrame, iters: int = 5, prune: float = 1e-4, src: str = "src", tgt: str = "tgt", key: str = "pair_id") -> DataFrame:
    """(s, t, p): p(t|s) over lowercased tokens, a null source word included, from a uniform start. Read more than once, it is learned again."""
    return learn(bt, iters, prune, src, tgt, key)


def learn(bt: DataFrame, iters: int, prune: float = 1e-4, src: str = "src", tgt: str = "tgt", key: str = "pair_id", weight: str | None = None, split=None, start: DataFrame | None = None, split_tgt=None) -> DataFrame:
    """``rounds`` of one lexicon without its pair counts, in blocks of target words; vocabularies too large for a task are joined."""
    w = F.col(weight).cast("double") if weight else F.lit(1.0)
    s = F.concat(F.array(F.lit(NULL)), (split or _tokens)(src))
    made = em.learn(bt.select(s.alias("s"), (split_tgt or _tokens)(tgt).alias("t"), w.alias("w")), iters, prune, start)
    return rounds(pair_counts(bt, src, tgt, key, weight, split, split_tgt), iters, prune, key, start) if made is None else made


def rounds(both: DataFrame, iters: int, prune: float = 1e-4, key: str = "pair_id", start: DataFrame | None = None, by: tuple[str, ...] = ()) -> DataFrame:
    """(*by, s, t, p): expectation-maximisation over pair counts, from ``start`` or uniform; a pair counts as often as its weight says.

    Every round is one join and two aggregations; ``by`` trains one lexicon for each of its values side by side.
    """
    p = start
    for _ in range(iters):
        x = both.withColumn("p", F.lit(1.0)) if p is None else both.join(p, [*by, "s", "t"])
        norm = x.groupBy(*by, key, "t").agg(F.sum(F.col("m") * F.col("p")).alias("z"))
        gamma = x.join(norm, [*by, key, "t"]).groupBy(*by, "s", "t").agg(F.sum(F.col("w") * F.col("k") * F.col("m") * F.col("p") / F.col("z")).alias("c"))
        total = gamma.groupBy(*by, "s").agg(F.sum("c").alias("all"))
        p = durable(gamma.join(total, [*by, "s"]).select(*by, "s", "t", (F.col("c") / F.col("all")).alias("p")).where(F.col("p") >= prune), "lexicon")
    return p


FEATURES = ("len_ratio", "char_ratio", "cover_st", "cover_ts", "mean_st", "mean_ts", "lift_st", "lift_ts", "digits", "punct", "same")


def fold(key: str = "pair_id"):
    """Half of the pairs that a pair belongs to, by its key."""
    return F.pmod(F.xxhash64(F.col(key)), F.lit(2)).cast("int")


def lifted(lex: DataFrame, floor: float = 1e-4) -> DataFrame:
    """The lexicon with ``lift``: log of p(t|s) over the null word's p(t), 0 at least; frequent targets prove little."""
    on = [c for c in ("fold", "t") if c in lex.columns]
    null = lex.where(F.col("s") == NULL).select(*on, F.col("p").alias("_null"))
    gain = F.log(F.col("p") / F.coalesce("_null", F.lit(floor)))
    return lex.where(F.col("s") != NULL).join(null, on, "left").withColumn("lift", F.greatest(gain, F.lit(0.0))).drop("_null")


def features(bt: DataFrame, lex_st: DataFrame, lex_ts: DataFrame, key: str = "pair_id", least: float = 0.02) -> DataFrame:
    """Length, coverage and agreement features of each pair; the lexicons meet the pairs in blocks of words, vocabularies too large for a task are joined.

    Lexicons with a column ``fold`` hold one for each half of the pairs, learned on the other half.
    """
    part = ["fold"] if "fold" in lex_st.columns else []
    x = bt.withColumn("fold", fold(key)).withColumn("_s", tokenize(F.lower("src"))).withColumn("_t", tokenize(F.lower("tgt")))
    ratio = lambda a, b: F.abs(F.log((a + 1) / (b + 1)))
    agree = lambda f: (lambda a, b: F.when(F.size(F.array_union(a, b)) == 0, 1.0).otherwise(F.size(F.array_intersect(a, b)) / F.size(F.array_union(a, b))))(f("src"), f("tgt"))
    base = x.select(key, "fold", "_s", "_t", F.monotonically_increasing_id().alias("_row"), ratio(F.size("_s"), F.size("_t")).alias("len_ratio"), ratio(F.length("src"), F.length("tgt")).alias("char_ratio"), agree(rules.numbers).alias("digits"), agree(lambda c: F.regexp_extract_all(c, F.lit(r"[^\s\p{L}\p{N}]"), F.lit(0))).alias("punct"), (F.size(F.array_intersect("_s", "_t")) / F.greatest(F.size(F.array_distinct("_s")), F.lit(1))).alias("same"))
    x = base = durable(base, "pairs")

    def cover(a: str, b: str, lex: DataFrame, tag: str) -> DataFrame:
        part_of = F.col("fold") if part else F.lit(0)
        made = em.cover(x.select(F.col("_row").alias("row"), part_of.alias("fold"), F.col(a).alias("s"), F.col(b).alias("t")), lex.withColumn("fold", part_of), least, NULL)
        if made is not None:
            return made.select(F.col("row").alias("_row"), F.col("hit").alias(f"cover_{tag}"), F.col("p").alias(f"mean_{tag}"), F.col("lift").alias(f"lift_{tag}"))
        left = x.select("_row", *part, F.explode(F.array_distinct(a)).alias("s"))
        right = x.select("_row", F.explode(F.array_distinct(b)).alias("t"))
        hit = left.join(right, "_row").join(lifted(lex), [*part, "s", "t"]).groupBy("_row", "s").agg(F.max("p").alias("p"), F.max("lift").alias("lift"))
        zero = lambda c: F.coalesce(c, F.lit(0.0))
        return left.join(hit, ["_row", "s"], "left").groupBy("_row").agg(F.avg((zero("p") >= least).cast("double")).alias(f"cover_{tag}"), F.avg(zero("p")).alias(f"mean_{tag}"), F.avg(zero("lift")).alias(f"lift_{tag}"))

    out = base.join(cover("_s", "_t", lex_st, "st"), "_row", "left").join(cover("_t", "_s", lex_ts, "ts"), "_row", "left")
    return out.select(key, *(F.coalesce(f, F.lit(0.0)).alias(f) for f in FEATURES))


def shuffle_negatives(bt: DataFrame, bucket: int = 5, key: str = "pair_id") -> DataFrame:
    """Each source with the next pair's target inside its length bucket (per shard): wrong targets of plausible length."""
    w = Window.partitionBy("_b", "_d").orderBy(F.md5(F.col(key).cast("string").cast("binary")))
    x = bt.withColumn("_b", F.floor(F.size(tokenize("tgt")) / bucket)).withColumn("_d", F.pmod(F.xxhash64(F.col(key)), F.lit(64)))
    return x.withColumn("_n", F.lead("tgt").over(w)).where(F.col("_n").isNotNull() & (F.col("_n") != F.col("tgt"))).withColumn("tgt", F.col("_n")).drop("_b", "_d", "_n")


class Aligner:
    """Logistic regression on the features, with the lexicons it needs."""

    def __init__(self, lex_st: DataFrame, lex_ts: DataFrame):
        self.lex = (lex_st, lex_ts)
        self.assembler = VectorAssembler(inputCols=list(FEATURES), outputCol="x")

    def fit(self, good: DataFrame, bad: DataFrame) -> Aligner:
        a = features(good, *self.lex).withColumn("label", F.lit(1.0))
        b = features(bad, *self.lex).withColumn("label", F.lit(0.0))
        data = durable(a.unionByName(b), "features")
        self.model = LogisticRegression(featuresCol="x", labelCol="label", regParam=0.01, maxIter=30).fit(self.assembler.transform(data))
        return self

    def score(self, bt: DataFrame, key: str = "pair_id") -> DataFrame:
        """(key, p_aligned)."""
        return self.model.transform(self.assembler.transform(features(bt, *self.lex, key=key))).select(key, vector_to_array("probability")[1].alias("p_aligned"))

    def keep(self, bt: DataFrame, threshold: float = 0.5, key: str = "pair_id") -> DataFrame:
        return bt.join(self.score(bt, key).where(F.col("p_aligned") >= threshold).select(key), key, "left_semi")


def within(bt: DataFrame, most: int = DEFAULTS.max_tokens) -> DataFrame:
    """Pairs of which neither side passes the published length limit; the lexicon's pair counts grow with the product of both."""
    return bt.where((F.size(tokenize("src")) <= most) & (F.size(tokenize("tgt")) <= most))


def train(bt: DataFrame, iters: int = 3, sample: int = 20_000) -> Aligner:
    """Lexicons from all pairs within the length limit; the classifier is fitted on at most ``sample`` of them and their negatives.

    A pair is judged by lexicons of the other half of the pairs, so that a wrong pair does not vouch for itself.
    """

    def half(df: DataFrame, k: int) -> DataFrame:
        made = learn(df.where(fold() == 1 - k), iters)
        kept = durable(made.select(F.lit(k).alias("fold"), "s", "t", "p"), "lexicon")
        discard(made)  # the pairs' tokens and the rounds
        return kept

    both = lambda df: half(df, 0).unionByName(half(df, 1))
    every = durable(within(bt), "aligned")
    swapped = every.select("pair_id", F.col("tgt").alias("src"), F.col("src").alias("tgt"))
    some = durable(matched_sample(every, sample, "pair_id"), "sample")
    return Aligner(both(every), both(swapped)).fit(some, shuffle_negatives(some))
