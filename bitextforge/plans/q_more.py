"""Queries of unions, id removal, rounds of merges, morph weights, ensembles, both-sided selection, reports and comparisons."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import rules
from ..functions.text import tokenize
from ..operators import acquire, backtrans, bpe, lexicon, mdl, metrics, ngram, select, subword
from ..operators.durable import durable
from . import fixtures as fx
from .q_clean import _FLAWED, _SIM
from .q_models import K, _bleu_sql, _hyp, _units, sql_bpe
from .q_morph import _dict, plus

QUERIES, ORACLES = {}, {}


def query(name, sql=None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


@query("union_exempt", f"with {fx.SEG} select lang, source, coalesce(source in ('src0','src3'), false) exempt, count(*) n from seg where lang in ('es','fr') group by 1, 2, 3")
def _(spark, d):
    s = fx.segments(spark, d)
    both = acquire.union_corpora(s.where("lang = 'es'"), s.where("lang = 'fr'").drop("pos"), exempt=("src0", "src3"))
    return both.groupBy("lang", "source", "exempt").agg(F.count("*").alias("n"))


@query("drop_listed_talks", f"with {fx.SEG} select seg_id from seg where doc_id not in (select doc_id from labels where quality = 0)")
def _(spark, d):
    return acquire.drop_by_id(fx.segments(spark, d), fx.read(spark, d, "labels").where("quality = 0"), "doc_id").select("seg_id")


@query("bpe_merges_by_rounds", sql_bpe(K) + " " + " union all ".join(f"select cast(rank as int) rank, \"left\", \"right\", n from m{i}" for i in range(1, K + 1)))
def _(spark, d):
    return bpe.learn_by_rounds(_units(spark, d), K)


@query("bpe_merges_batched")
def _(spark, d):
    return bpe.learn_by_rounds(_units(spark, d), 4 * K, batch=8)


@query("morph_weights", f"with {fx.SEG}, {fx.VOC}, es as (select n from voc where lang='es') select 'tokens' as mode, cast(sum(n) as double) weight from es union all select 'types', cast(count(*) as double) from es union all select 'log', cast(sum(round(1 + ln(n))) as double) from es")
def _(spark, d):
    v = _dict(spark, d)[0]
    out = None
    for mode in ("tokens", "types", "log"):
        one = v.agg(F.lit(mode).alias("mode"), F.sum(mdl.damp(F.col("n"), mode).cast("double")).alias("weight"))
        out = one if out is None else out.unionByName(one)
    return out


@query("mdl_recursive")
def _(spark, d):
    v = _dict(spark, d)[0]
    return mdl.segment(v, mdl.train(v, algo="recursive_split")).select("word", plus())


@query("mdl_sweep")
def _(spark, d):
    """Pieces per type under weights of the corpus and of the given splits, and count modes."""
    vocab, stems, rules_, _ = _dict(spark, d)
    given = durable(subword.split_table("greedy_bpe", vocab, stems, rules_), "given")
    out = None
    for alpha, beta, mode in ((1.0, 1.0, "log"), (0.1, 1.0, "log"), (1.0, 10.0, "log"), (1.0, 1.0, "types")):
        model = mdl.train(vocab, given, alpha=alpha, beta=beta, count_mode=mode, rounds=2)
        one = mdl.segment(vocab, model).agg(F.lit(alpha).alias("alpha"), F.lit(beta).alias("beta"), F.lit(mode).alias("mode"), F.round(F.avg(F.size("morphs")), 4).alias("pieces"))
        out = one if out is None else out.unionByName(one)
    return out


@query("ced_both_sides")
def _(spark, d):
    bt = durable(fx.bitext(spark, d, "fr", "en").withColumn("src_tokens", tokenize("src")).withColumn("tgt_tokens", tokenize(F.lower("tgt"))), "both")
    inside, pool = bt.where("domain = 'in'"), bt.where("domain = 'out'")
    sample = select.matched_sample(pool, inside.count(), "pair_id")
    models = lambda c: tuple(ngram.train(x.withColumn("tokens", F.col(c)), 2, key="pair_id") for x in (inside, sample))
    return select.ced_both_sides(pool, models("src_tokens"), models("tgt_tokens")).select("pair_id", F.round("ced", 6).alias("ced"))


@query("lexical_ensemble")
def _(spark, d):
    """Translations by the mean of two lexicons, each learned on half of the pairs."""
    bt = durable(fx.bitext(spark, d, "es", "en"), "bitext")
    halves = [lexicon.ibm1(lexicon.within(bt.where(F.col("pair_id") % 2 == k)), 2) for k in (0, 1)]
    flat = bt.withColumn("src", F.array_join(tokenize("src"), " ")).where("src <> ''")
    return backtrans.translate(flat, backtrans.Ensemble(*halves), "src", "made").select("pair_id", "made")


@query("copy_rule_report", _FLAWED + f", z as (select {_SIM} yes, flaw = 'copy' good from fl), c as (select sum((yes and good)::int) tp, sum((yes and not good)::int) fp, sum((not yes and good)::int) fn, sum((not yes and not good)::int) tn from z) select cast(tp as bigint) tp, cast(fp as bigint) fp, cast(fn as bigint) fn, cast(tn as bigint) tn, round(tp/greatest(tp+fp,1),6) as precision, round(tp/greatest(tp+fn,1),6) recall from c")
def _(spark, d):
    bt = fx.plant_flaws(fx.bitext(spark, d, "fr", "en"), "src")
    return metrics.binary_report(bt.select(rules.similar_sides("src", "tgt").cast("double").alias("score"), (F.col("flaw") == "copy").alias("label")), "score", "label")


def _by_source(sql: str) -> str:
    """The per-language BLEU query for each source of each language."""
    return sql.replace("(select seg_id, lang,", "(select seg_id, lang, source,").replace("hr as (select seg_id, lang, ref", "hr as (select seg_id, lang, coalesce(source, 'none') source, ref").replace("select lang, seg_id, g", "select lang, source, seg_id, g").replace("(select lang, seg_id, array", "(select lang, source, seg_id, array").replace("group by 1,2,3)", "group by 1,2,3,4)").replace("select lang, sum", "select lang, source, sum").replace("using (lang, seg_id, g) group by 1)", "using (lang, source, seg_id, g) group by 1, 2)").replace("from hr group by 1)", "from hr group by 1, 2)").replace("using (lang)", "using (lang, source)").replace("select lang, round", "select lang, source, round")


_BASE = "src0"


@query("published_deltas", _by_source(_bleu_sql()).replace(", l as (", ", l as materialized (").replace(" select lang, source, round", ", bl as (select lang, source, round") + """), te as (select lang, source, round(100*sum(len(ref)-len(hyp))/sum(len(ref)),6) ter from hr group by 1, 2),
res as (select lang regime, source as name, bleu, ter from bl join te using (lang, source))
select r.regime, r.name, r.bleu, r.ter, round(r.bleu - b.bleu, 6) delta_bleu, round(r.ter - b.ter, 6) delta_ter from res r join res b using (regime) where b.name = '""" + _BASE + "'")
def _(spark, d):
    """BLEU and TER of each source's lines against those of the first source of its language, compared as the published tables are."""
    h = _hyp(spark, d, "source").withColumn("source", F.coalesce("source", F.lit("none")))
    h = durable(h, "hypotheses")
    b = metrics.bleu_by_key(h, "hyp", "ref", "seg_id", ["lang", "source"]).select("lang", "source", "bleu")
    t = metrics.ter(h, "hyp", "ref", ["lang", "source"], shifts=False).select("lang", "source", "ter")
    rows = durable(b.join(t, ["lang", "source"]).select(F.col("lang").alias("regime"), F.col("source").alias("name"), "bleu", "ter"), "results")
    return metrics.compare(rows, _BASE)
