"""Corpora as files: aligned text pairs, delimited text, JSON lines, Parquet, text shards with a manifest.

All readers go through Spark's own, so any store that Spark reaches works; line numbers of aligned
pairs come from whole-file reads of the two sides' splits, never from zipping two parallel reads.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

BITEXT = "pair_id bigint, src_lang string, tgt_lang string, src string, tgt string, domain string, source string, origin string"


def read_aligned(spark: SparkSession, src: str, tgt: str, src_lang: str, tgt_lang: str, source: str = "") -> DataFrame:
    """Pairs of lines of equal number in two files or two directories of equally named shards.

    A shard's two sides are read whole and numbered, then joined by shard and line; shards are the unit of
    parallelism, as the formats of aligned corpora have it. Sides of unequal length are an error in the data
    and give pairs with an empty side rather than shifted ones.
    """

    def lines(path: str, name: str) -> DataFrame:
        whole = spark.read.text(path, wholetext=True).select(F.regexp_replace(F.regexp_extract(F.input_file_name(), r"([^/]+)$", 1), r"\.[a-z]{2,3}$", "").alias("shard"), F.regexp_replace("value", "\n$", "").alias("v"))
        return whole.select("shard", F.posexplode(F.split("v", "\r?\n")).alias("line", name))

    both = lines(src, "src").join(lines(tgt, "tgt"), ["shard", "line"], "full")
    return both.select(
        F.xxhash64("shard", "line").alias("pair_id"), F.lit(src_lang).alias("src_lang"), F.lit(tgt_lang).alias("tgt_lang"),
        F.coalesce("src", F.lit("")).alias("src"), F.coalesce("tgt", F.lit("")).alias("tgt"), F.lit("out").alias("domain"), F.lit(source).alias("source"), F.lit("real").alias("origin"), "shard", "line")


def read_delimited(spark: SparkSession, path: str, columns: str, sep: str = "\t") -> DataFrame:
    """Delimited text with a declared schema; quotes are ordinary characters, as corpora use them."""
    return spark.read.schema(columns).option("sep", sep).option("quote", "").csv(path)


def read_json_lines(spark: SparkSession, path: str, columns: str) -> DataFrame:
    return spark.read.schema(columns).json(path)


def read_parquet(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def write_partitioned(bt: DataFrame, path: str, by: tuple[str, ...] = ("src_lang", "tgt_lang", "origin"), mode: str = "overwrite") -> None:
    """Parquet partitioned by pair and origin; one shuffle spreads each partition over several writers."""
    salted = bt.repartition(*(F.col(c) for c in by), F.pmod(F.xxhash64("pair_id"), F.lit(32)))
    salted.write.mode(mode).partitionBy(*by).parquet(path)


def write_shards(bt: DataFrame, path: str, shards: int = 64, mode: str = "overwrite") -> DataFrame:
    """Tab-separated training shards in hash order and a manifest of their sizes, as JSON beside them; returns the manifest."""
    placed = bt.withColumn("shard", F.pmod(F.xxhash64("pair_id"), F.lit(shards)).cast("int")).select("shard", "pair_id", *(F.regexp_replace(c, r"[\t\r\n]", " ").alias(c) for c in ("src", "tgt")))
    placed.repartition(shards, "shard").sortWithinPartitions("shard", "pair_id").write.mode(mode).partitionBy("shard").option("sep", "\t").option("quote", "").option("emptyValue", "").csv(f"{path}/data")
    manifest = placed.groupBy("shard").agg(F.count("*").alias("pairs"), F.sum(F.size(F.split("tgt", " "))).alias("tgt_tokens"))
    manifest.write.mode(mode).json(f"{path}/manifest")
    return bt.sparkSession.read.schema("shard int, pairs bigint, tgt_tokens bigint").json(f"{path}/manifest")


def read_shards(spark: SparkSession, path: str) -> DataFrame:
    return read_delimited(spark, f"{path}/data", "pair_id bigint, src string, tgt string")
