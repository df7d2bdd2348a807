"""Inputs of the experiments, derived from the given tables; each also as DuckDB CTEs for the oracles."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.text import to_segments, tokenize, words
from ..operators import paradigm
from ..operators.durable import durable


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    return to_segments(read(spark, sf_dir, "documents"))


def vocabulary(seg: DataFrame) -> DataFrame:
    """(lang, word, n) of lowercased letter runs."""
    return seg.select("lang", F.explode(words("text")).alias("word")).groupBy("lang", "word").agg(F.count("*").alias("n"))


def ranks(vocab: DataFrame, lang: str) -> DataFrame:
    """(word, r): rank by count then word, from 1. One task ranks types, never tokens."""
    return vocab.where(F.col("lang") == lang).select("word", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "word")).alias("r"))


def cipher_map(vocab: DataFrame, source: str, target: str) -> DataFrame:
    """(word, mapped): the word of the same frequency rank in the other language, ranks wrapping around."""
    a, b = ranks(vocab, source), ranks(vocab, target)
    size = b.agg(F.count("*").alias("size"))
    wrapped = a.withColumn("one", F.lit(1)).join(F.broadcast(size.withColumn("one", F.lit(1))), "one").select("word", ((F.col("r") - 1) % F.col("size") + 1).alias("r"))
    return wrapped.join(b.select(F.col("word").alias("mapped"), "r"), "r").select("word", "mapped")


def cipher(seg: DataFrame, mapping: DataFrame) -> DataFrame:
    """(seg_id, ciphered): tokens replaced through the mapping, others copied, joined by blanks."""
    toks = seg.select("seg_id", F.posexplode(tokenize(F.lower("text"))).alias("i", "word"))
    put = toks.join(mapping, "word", "left").select("seg_id", F.struct("i", F.coalesce("mapped", "word").alias("t")).alias("x"))
    return put.groupBy("seg_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list("x")), lambda x: x["t"]), " ").alias("ciphered"))


def ciphered(seg: DataFrame, mapping: DataFrame, most: int = 2_000_000) -> DataFrame:
    """``seg`` with its ``cipher``. A mapping of up to ``most`` words, counted, travels to the tasks and nothing is shuffled but
    keys; a larger one is joined by token, and so are lines that share a ``seg_id``, which become one."""
    mapping = durable(mapping, "mapping")
    if mapping.count() > most or not seg.groupBy("seg_id").count().where("count > 1").isEmpty():
        return seg.join(cipher(seg, mapping), "seg_id")
    shared = seg.sparkSession.sparkContext.broadcast(mapping.toArrow())
    names = seg.columns

    def run(batches):
        words, mapped = (shared.value[c].combine_chunks().cast(pa.string()) for c in ("word", "mapped"))
        for x in batches:
            lists = x["_t"]
            flat = lists.flatten().cast(pa.string())
            put = pc.coalesce(mapped.take(pc.index_in(flat, value_set=words)), flat)
            ends = np.cumsum(pc.list_value_length(lists).to_numpy(zero_copy_only=False))
            made = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], ends)), pa.int32()), put)
            yield pa.RecordBatch.from_arrays([*(x[c] for c in names), pc.binary_join(made, " ")], names=[*names, "ciphered"])

    toks = seg.withColumn("_t", tokenize(F.lower("text"))).where(F.size("_t") > 0)
    return toks.mapInArrow(run, ", ".join([*(f"{c} {seg.schema[c].dataType.simpleString()}" for c in names), "ciphered string"]))


def bitext(spark: SparkSession, sf_dir: str, src: str, tgt: str) -> DataFrame:
    """Rank-cipher bitext: the genuine side is the low-resource language where it takes part, else English."""
    seg = segments(spark, sf_dir)
    vocab = vocabulary(seg)
    genuine, other = (src, tgt) if src == "es" else (tgt, src)
    mine = seg.where(F.col("lang") == genuine)
    good = read(spark, sf_dir, "labels").where("quality = 1").select("doc_id").distinct().withColumn("good", F.lit(True))
    out = ciphered(mine, cipher_map(vocab, genuine, other)).join(good, "doc_id", "left")
    text, made = F.lower("text"), F.col("ciphered")
    return out.select(
        F.col("seg_id").alias("pair_id"), F.lit(src).alias("src_lang"), F.lit(tgt).alias("tgt_lang"),
        (text if genuine == src else made).alias("src"), (made if genuine == src else text).alias("tgt"),
        F.when(F.col("good"), "in").otherwise("out").alias("domain"), "source", F.lit("real").alias("origin"),
    )


def plant_flaws(bt: DataFrame, side: str) -> DataFrame:
    """Known flaws by the first hex digit of the id's md5; ``side`` is the ciphered column that flaws may touch.

    A shift takes the next pair's side of like length; ``moved`` is false where there is none, so that the pair is still aligned.
    """
    h = F.substring(F.md5(F.col("pair_id").cast("string").cast("binary")), 1, 1)
    other = "src" if side == "tgt" else "tgt"
    size = F.floor(F.size(tokenize(side)) / 5)
    nxt = F.lead(side).over(Window.partitionBy("src_lang", "tgt_lang", "size", F.col("pair_id") % 64).orderBy("pair_id"))
    mojibake = F.regexp_replace(F.regexp_replace(F.regexp_replace(F.col(side), "é", "Ã©"), "ü", "Ã¼"), "ä", "Ã¤")
    marked = bt.withColumn("size", size).withColumn("flaw", F.when(h == "0", "shift").when(h == "1", "copy").when(h == "2", "tripled").when(h == "3", "encoding").when(h == "4", "double").otherwise("none"))
    marked = marked.withColumn("moved", (F.col("flaw") == "shift") & F.coalesce(nxt != F.col(side), F.lit(False)))
    put = F.when(F.col("flaw") == "shift", F.coalesce(nxt, F.col(side))).when(F.col("flaw") == "copy", F.col(other)).when(F.col("flaw") == "tripled", F.concat_ws(" ", side, side, side)).when(F.col("flaw") == "encoding", mojibake).otherwise(F.col(side))
    out = marked.withColumn(side, put).drop("size")
    return out.unionByName(out.where("flaw = 'double'").withColumn("pair_id", -F.col("pair_id")))


def reply_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """User turn with the assistant's next turn: bitext-like pairs that are not synthetic."""
    c = read(spark, sf_dir, "conversations")
    u = c.where("role = 'user'").select("conv_id", "turn", F.col("text").alias("src"))
    a = c.where("role = 'assistant'").select("conv_id", (F.col("turn") - 1).alias("turn"), F.col("text").alias("tgt"))
    return u.join(a, ["conv_id", "turn"]).select((F.col("conv_id") * 1000 + F.col("turn")).alias("pair_id"), "src", "tgt")


def catalogue(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(site, corpus, edition, path) from page addresses."""
    p = read(spark, sf_dir, "pages")
    return p.select(F.regexp_extract("url", r"^https?://([^/]+)/", 1).alias("site"), F.regexp_extract("url", r"^https?://[^/]+/([a-z]+/[0-9]+)", 1).alias("corpus"), F.col("page_id").alias("edition"), F.col("url").alias("path")).where("corpus <> ''")


def checkpoints(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(run_id, step, ppl, bleu): views of a user are checkpoints, its latest earlier click value is the BLEU."""
    e = read(spark, sf_dir, "events")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    seen = e.withColumn("bleu", F.last(F.when(F.col("event_type") == "click", F.col("value")), ignorenulls=True).over(w)).where("event_type = 'view'")
    step = F.row_number().over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    return seen.select(F.col("user_id").alias("run_id"), step.alias("step"), F.col("value").alias("ppl"), "bleu", "ts", "event_id")


def dictionary(vocab: DataFrame, lang: str = "es") -> tuple[DataFrame, DataFrame]:
    """(stems, rules): frequent types as stems in one of two paradigms by md5, and their suffixes."""
    spark = vocab.sparkSession
    h = F.conv(F.substring(F.md5(F.col("word").cast("binary")), 1, 1), 16, 10).cast("int")
    stems = vocab.where((F.col("lang") == lang) & (F.col("n") >= 2) & (F.length("word") >= 3)).select(F.col("word").alias("stem"), F.when(h < 8, "PA").otherwise("PB").alias("paradigm"))
    return stems, spark.createDataFrame(RULES, "paradigm string, strip string, suffix string, cond string, next_paradigm string")


RULES = [
    ("PA", "", "ción", ".", "PN"), ("PA", "", "mente", ".", None), ("PA", "", "ado", ".", "PN"), ("PA", "", "ar", ".", None), ("PA", "", "do", ".", "PN"),
    ("PB", "", "ez", ".", "PN"), ("PB", "", "ie", ".", None), ("PB", "", "ue", ".", None), ("PB", "", "co", ".", "PN"), ("PB", "", "ra", ".", None), ("PB", "", "es", ".", None),
    ("PN", "", "es", ".", None), ("PN", "", "os", ".", None), ("PN", "", "as", ".", None),
]

def inflected(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame]:
    """Bitext whose source words carry planted suffix chains: (bitext, true splits, stems, rules).

    Each letter run takes, by md5 of it and its place, no suffix or a chain of its paradigm; the English side is
    its cipher followed by one function word a suffix. Types whose md5 starts with c to f are left out of the dictionary,
    so all routes of the guided method occur, and the truth does not come from the dictionary.
    """
    seg = segments(spark, sf_dir)
    # words hold no line break, so those of texts are those of lines; other languages take no part
    vocab = durable(vocabulary(read(spark, sf_dir, "documents").where("lang in ('es', 'en')")), "vocabulary")
    stems, rules = dictionary(vocab.withColumn("n", F.lit(2)))
    stems = durable(stems, "stems")
    chains = paradigm.closure(rules).where("root <> 'PN'").select("root", "chain").distinct()
    listed = chains.groupBy("root").agg(F.array_sort(F.collect_list("chain")).alias("chains"))
    es = seg.where("lang = 'es'")
    toks = es.select("seg_id", "doc_id", F.posexplode(tokenize(F.lower("text"))).alias("i", "word"))
    kinds = stems.select(F.col("stem").alias("word"), F.col("paradigm").alias("root")).join(F.broadcast(listed), "root").select("word", "chains")
    mapped = toks.join(cipher_map(vocab, "es", "en").join(kinds, "word", "full"), "word", "left")
    draw = F.conv(F.substring(F.md5(F.concat_ws("-", "word", F.col("i") % 5).cast("binary")), 1, 6), 16, 10).cast("long")
    chain = F.when(F.col("chains").isNull() | (draw % 3 == 0), F.array().cast("array<string>")).otherwise(F.get("chains", (F.floor(draw / 3) % F.size("chains")).cast("int")))
    made = durable(mapped.withColumn("chain", chain).select("seg_id", "doc_id", "i", "word", "chain", F.concat("word", F.array_join("chain", "")).alias("surface"), F.concat_ws(" ", F.coalesce("mapped", "word"), F.transform("chain", lambda s: F.concat(F.lit("to"), s))).alias("target")), "inflected")
    good = read(spark, sf_dir, "labels").where("quality = 1").select("doc_id").distinct().withColumn("good", F.lit(True))
    line = lambda c: F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("i", F.col(c).alias("x")))), lambda y: y["x"]), " ")
    bt = made.groupBy(F.col("seg_id").alias("pair_id"), "doc_id").agg(line("surface").alias("src"), line("target").alias("tgt")).join(good, "doc_id", "left")
    bt = bt.select("pair_id", F.lit("es").alias("src_lang"), F.lit("en").alias("tgt_lang"), "src", "tgt", F.when(F.col("good"), "in").otherwise("out").alias("domain"))
    splits = made.where(F.col("word").rlike(r"^\p{L}")).groupBy(F.col("surface").alias("word"), F.concat(F.array("word"), F.col("chain")).alias("morphs")).agg(F.count("*").alias("n"))
    gold = durable(splits.groupBy("word").agg(F.max_by("morphs", F.struct("n", "morphs")).alias("morphs")), "gold")
    return bt, gold, stems.where(F.substring(F.md5(F.col("stem").cast("binary")), 1, 1) < "c"), rules


SEG = r"""seg as (select doc_id*100000+i seg_id, doc_id, i pos, lang, source, l[i] as text from (select doc_id, lang, source, string_split(coalesce(text,''), chr(10)) l from documents), unnest(range(1,len(l)+1)) u(i) where regexp_matches(l[i], '[^\s]'))"""
TOK = r"""tok as (select seg_id, doc_id, lang, i, t[i] as t from (select seg_id, doc_id, lang, regexp_extract_all(lower(text), '[\p{L}]+|[^\s\p{L}]') t from seg), unnest(range(1, len(t)+1)) u(i))"""
VOC = r"""voc as (select lang, word, count(*) n from (select lang, unnest(regexp_extract_all(lower(text), '[\p{L}]+')) word from seg) group by 1, 2)"""


def sql_bitext(name: str, src: str, tgt: str) -> str:
    """CTE ``name`` equal to ``bitext``; needs SEG, TOK and VOC before it."""
    genuine, other = (src, tgt) if src == "es" else (tgt, src)
    s, t = ("lower(text)", "ciphered") if genuine == src else ("ciphered", "lower(text)")
    return f"""{name}_m as (select a.word, b.word mapped from (select word, row_number() over (order by n desc, word) r from voc where lang='{genuine}') a
 join (select word, row_number() over (order by n desc, word) r, count(*) over () c from voc where lang='{other}') b on (a.r-1) % b.c + 1 = b.r),
{name}_c as (select seg_id, string_agg(coalesce(mapped, t), ' ' order by i) ciphered from tok left join {name}_m on t = word where lang='{genuine}' group by 1),
{name} as (select seg_id pair_id, '{src}' src_lang, '{tgt}' tgt_lang, {s} src, {t} tgt, case when doc_id in (select doc_id from labels where quality=1) then 'in' else 'out' end as domain, source
 from seg join {name}_c using (seg_id))"""
