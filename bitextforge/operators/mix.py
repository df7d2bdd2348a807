"""Training mixes: oversampling as multiplicity, target markers, length caps, token batches, shards, schedule."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..schema import DEFAULTS
from .select import draw, matched_sample


def copies(n: int, target: int) -> tuple[int, int]:
    """Whole copies of n rows in ``target`` and how many rows get one more; a smaller target changes nothing."""
    return (1, 0) if n == 0 or target < n else divmod(target, n)


def with_copies(bt: DataFrame, target: int, key: str = "pair_id", n: int | None = None, seed: str = "o") -> DataFrame:
    """Adds ``copies``; rows of smallest hash get the extra one. The mix is expanded only where it is written."""
    n = bt.count() if n is None else n
    whole, extra = copies(n, target)
    if not extra:
        return bt.withColumn("copies", F.lit(whole))
    more = matched_sample(bt.select(key), extra, key, seed).withColumn("_more", F.lit(1))
    return bt.join(more, key, "left").withColumn("copies", F.lit(whole) + F.coalesce("_more", F.lit(0))).drop("_more")


def expand(bt: DataFrame) -> DataFrame:
    return bt.withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("copies")))).drop("copies")


def oversample(bt: DataFrame, target: int, key: str = "pair_id") -> DataFrame:
    """Exactly ``target`` rows (or all rows if there are more); copies of a row differ by one at most."""
    return expand(with_copies(bt, target, key))


def add_marker(bt: DataFrame, fmt: str = "<2{}>") -> DataFrame:
    """The source side is prefixed with the target language."""
    a, b = fmt.split("{}")
    return bt.withColumn("src", F.concat(F.lit(a), F.col("tgt_lang"), F.lit(b + " "), F.col("src")))


def cap_length(bt: DataFrame, most: int = DEFAULTS.max_tokens, src: str = "src", tgt: str = "tgt") -> DataFrame:
    size = lambda c: F.size(F.split(F.trim(c), r"\s+"))
    return bt.where((size(src) <= most) & (size(tgt) <= most))


@dataclass(frozen=True)
class Part:
    bitext: DataFrame
    target: int | None = None  # oversample to so many rows


def assemble(parts: list[Part], cap: int = DEFAULTS.max_tokens, seed: str = "m") -> DataFrame:
    """Union of marked, capped parts with multiplicities expanded, in hash order within shuffle partitions."""
    made = []
    for p in parts:
        one = cap_length(p.bitext, cap)
        made.append(add_marker(oversample(one, p.target) if p.target else one.withColumn("copy", F.lit(1))))
    whole = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), made)
    return whole.withColumn("order_key", draw("pair_id", seed)).repartition("order_key").sortWithinPartitions("order_key", "copy")


def token_batches(df: DataFrame, budget: int = DEFAULTS.batch_tokens, tokens: str = "tgt_n", key: str = "pair_id", shards: int = 16, bucket: int = 10, shard: Column | None = None) -> DataFrame:
    """Adds ``batch_id``: rows of similar length fill batches of about ``budget`` target tokens.

    The running sum is per (length bucket, shard), so no task orders the whole corpus.
    """
    shard = shard if shard is not None else F.pmod(F.crc32(F.col(key).cast("string").cast("binary")), F.lit(shards))
    w = Window.partitionBy("bucket", "shard").orderBy(tokens, key).rowsBetween(Window.unboundedPreceding, 0)
    placed = df.withColumn("bucket", F.floor((F.col(tokens) - 1) / bucket)).withColumn("shard", shard).withColumn("upto", F.sum(tokens).over(w))
    return placed.withColumn("batch_id", F.concat_ws("-", "bucket", "shard", F.floor((F.col("upto") - 1) / budget))).drop("upto", "bucket", "shard")


def warmup_rsqrt(step: Column, d: int = 512, warmup: int = DEFAULTS.warmup) -> Column:
    """Linear rise to the peak at ``warmup``, then the inverse square root."""
    return F.pow(F.lit(float(d)), F.lit(-0.5)) * F.least(F.pow(step, F.lit(-0.5)), step * F.pow(F.lit(float(warmup)), F.lit(-1.5)))


def finetune_plan(mix_size: int, in_domain_size: int, last_step: int, spark, warmup: int = DEFAULTS.warmup) -> DataFrame:
    """Two stages: the whole mix, then the in-domain part that starts at the schedule's last rate."""
    rows = spark.createDataFrame([("main", mix_size, 1), ("finetune", in_domain_size, last_step)], "stage string, rows bigint, start_step bigint")
    return rows.withColumn("start_rate", F.round(warmup_rsqrt(F.col("start_step"), warmup=warmup), 12))
