"""Queries of sub-words, language models, selection, mixing, training control and measures."""

from __future__ import annotations


from pyspark.sql import functions as F

from ..functions.text import tokenize, words
from ..schema import DEFAULTS
from ..operators import bpe, metrics, mix, monitor, ngram, select
from ..operators.durable import durable
from . import fixtures as fx

QUERIES, ORACLES = {}, {}
K = 8


def query(name, sql=None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add




def _units(spark, d):
    return fx.vocabulary(fx.segments(spark, d)).groupBy(F.col("word").alias("unit")).agg(F.sum("n").alias("n"))


def sql_bpe(k: int) -> str:
    """CTEs u0..uk (unit state as delimiter-wrapped symbols) and m1..mk (best pair of each round)."""
    out = [f"with {fx.SEG}, {fx.VOC}, u0 as materialized (select word unit, sum(n) n, '|' || array_to_string(string_split(word, ''), '||') || '</u>|' s from voc group by 1)"]
    for i in range(1, k + 1):
        out.append(f"""p{i} as materialized (select a, b, sum(n) c from (select n, unnest(list_zip(y[1:len(y)-1], y[2:len(y)])) z, z[1] a, z[2] b from (select n, string_split(s[2:length(s)-1], '||') y from u{i-1}) where len(y) > 1) group by 1, 2),
m{i} as materialized (select {i} as rank, a as "left", b as "right", cast(c as bigint) n from p{i} order by c desc, a, b limit 1),
u{i} as materialized (select unit, u.n, replace(s, '|' || m."left" || '||' || m."right" || '|', '|' || m."left" || m."right" || '|') s from u{i-1} u, m{i} m)""")
    return ",\n".join(out)


@query("bpe_merges_k", sql_bpe(K) + " " + " union all ".join(f"select cast(rank as int) rank, \"left\", \"right\", n from m{i}" for i in range(1, K + 1)))
def _(spark, d):
    return bpe.learn(_units(spark, d), K)


@query("bpe_apply_k", sql_bpe(K) + f" select unit, replace(replace(s[2:length(s)-1], '||', '@@ '), '</u>', '') pieces from u{K}")
def _(spark, d):
    u = _units(spark, d)
    return bpe.segment_units(u, bpe.learn(u, K)).select("unit", bpe.render("pieces").alias("pieces"))


@query("bpe_vocab", sql_bpe(K) + f" select piece, cast(sum(n) as bigint) n from (select n, unnest(string_split(replace(replace(s[2:length(s)-1], '||', '@@ |'), '</u>', ''), ' |')) piece from u{K}) group by 1")
def _(spark, d):
    u = _units(spark, d)
    return bpe.vocabulary(u, bpe.segment_units(u, bpe.learn(u, K)))


# In-domain: English lines of good documents; pool: the other English lines; out sample matched in size.
POOL = f"""{fx.SEG}, en as (select *, doc_id in (select doc_id from labels where quality=1) good from seg where lang='en'),
tk as (select seg_id, good, regexp_extract_all(lower(text), '[\\p{{L}}]+') w from en),
inn as (select * from tk where good), pool as (select * from tk where not good),
samp as (select * from pool order by substr(md5('s' || cast(seg_id as varchar)),1,13), seg_id limit (select count(*) from inn))"""


def _lm_sql(name: str, table: str) -> str:
    """CTEs of an order-2 Witten-Bell model over ``table``: name_2(h,t,n), name_h(h,total,kinds), name_1(t,n), name_0(total,kinds)."""
    return f"""{name}_e as materialized (select coalesce(y[i-1], '<s>') h, y[i] t from (select list_append(w, '</s>') y from {table}), unnest(range(1, len(y)+1)) u(i)),
{name}_2 as materialized (select h, t, count(*) n from {name}_e group by 1, 2), {name}_h as materialized (select h, sum(n) total, count(*) kinds from {name}_2 group by 1),
{name}_1 as materialized (select t, sum(n) n from {name}_2 group by 1), {name}_0 as materialized (select sum(n) total, count(*) kinds from {name}_1)"""


def _p_sql(lm: str, h: str, t: str, alias: str) -> tuple[str, str]:
    """Join clause and expression of p(t|h) under model ``lm``."""
    join = f"left join {lm}_2 {alias}2 on {alias}2.h={h} and {alias}2.t={t} left join {lm}_h {alias}h on {alias}h.h={h} left join {lm}_1 {alias}1 on {alias}1.t={t} cross join {lm}_0 {alias}0"
    uni = f"((coalesce({alias}1.n,0) + {alias}0.kinds * (1.0::double/({alias}0.kinds+1)))/({alias}0.total+{alias}0.kinds))"
    return join, f"case when {alias}h.total > 0 then (coalesce({alias}2.n,0) + {alias}h.kinds*{uni})/({alias}h.total+{alias}h.kinds) else {uni} end"


def _english(spark, d):
    good = fx.read(spark, d, "labels").where("quality = 1").select("doc_id").distinct()
    en = durable(fx.segments(spark, d).where("lang = 'en'").withColumn("tokens", words("text")), "english")
    return en.join(good, "doc_id", "left_semi"), en.join(good, "doc_id", "left_anti")


def _models(spark, d, order=2, **kw):
    inside, pool = _english(spark, d)
    sample = select.matched_sample(pool, inside.count())
    return inside, pool, ngram.train(inside, order, **kw), ngram.train(sample, order, **kw)


@query("lm_counts", f"with {POOL}, {_lm_sql('a', 'inn')} select h, t, n from a_2")
def _(spark, d):
    return ngram.train(_english(spark, d)[0], 2)["n2"]


_J, _P = _p_sql("a", "e.h", "e.t", "x")


@query("lm_witten_bell", f"with {POOL}, {_lm_sql('a', 'inn')} select e.h, e.t, round({_P}, 9) p from a_2 e {_J}")
def _(spark, d):
    lm = ngram.train(_english(spark, d)[0], 2)
    return ngram.probabilities(lm["n2"].select("h", "t"), lm).select("h", "t", F.round("p", 9).alias("p"))


_EV = "ev as materialized (select seg_id, coalesce(y[i-1], '<s>') h, y[i] t from (select seg_id, list_append(w, '</s>') y from pool), unnest(range(1, len(y)+1)) u(i))"


@query("cross_entropy", f"with {POOL}, {_lm_sql('a', 'inn')}, {_EV} select seg_id, round(-sum(ln({_P}))/count(*), 6) ce from ev e {_J} group by 1")
def _(spark, d):
    inside, pool = _english(spark, d)
    return ngram.cross_entropy(pool, ngram.train(inside, 2)).select("seg_id", F.round("ce", 6).alias("ce"))


_J2, _P2 = _p_sql("b", "e.h", "e.t", "y")
_CED = f"with {POOL}, {_lm_sql('a', 'inn')}, {_lm_sql('b', 'samp')}, {_EV}, ced as materialized (select seg_id, round(sum(ln({_P2}) - ln({_P}))/count(*), 6) ced from ev e {_J} {_J2} group by 1)"


def _ranked(spark, d):
    _, pool, a, b = _models(spark, d)
    return durable(select.ced(pool, a, b).select("seg_id", F.round("ced", 6).alias("ced")), "ranked")


@query("ced_rank", _CED + " select seg_id, ced from ced")
def _(spark, d):
    return _ranked(spark, d)


@query("select_lowest_n", _CED + " select seg_id, ced from ced order by ced, seg_id limit (select cast(floor(count(*)*0.1) as bigint) from ced)")
def _(spark, d):
    r = _ranked(spark, d)
    return select.lowest_n(r, "ced", int(r.count() * 0.1), "seg_id")


@query("matched_sample", f"with {POOL} select seg_id from samp")
def _(spark, d):
    inside, pool = _english(spark, d)
    return select.matched_sample(pool, inside.count()).select("seg_id")


_EVK = "ev as materialized (select seg_id, coalesce(y[i-1], '<s>') h, y[i] t from (select seg_id, list_append(w, '</s>') y from tk), unnest(range(1, len(y)+1)) u(i))"
_CED_ALL = f"with {POOL}, tr as (select * from inn where seg_id % 2 = 0), smp as (select * from pool order by substr(md5('s' || cast(seg_id as varchar)),1,13), seg_id limit (select count(*) from tr)), {_lm_sql('a', 'tr')}, {_lm_sql('b', 'smp')}, {_EVK}, ced as materialized (select seg_id, round(sum(ln({_P2}) - ln({_P}))/count(*), 6) ced from ev e {_J} {_J2} group by 1)"


@query("recall_at_n", _CED_ALL + """, allw as (select good, row_number() over (order by ced, seg_id) r from ced join tk using (seg_id) where not (good and seg_id % 2 = 0)), t as (select count(*) c, sum(good::int) g from allw)
select s::double as share, cast(floor(c*s) as bigint) n, round(sum((good and r <= floor(c*s))::int) / any_value(g), 6) recall from allw, t, (values (0.1),(0.25),(0.5)) v(s) group by s, c""")
def _(spark, d):
    # the in-domain half that trains the model is not ranked
    inside, pool = _english(spark, d)
    train, held = inside.where("seg_id % 2 = 0"), inside.where("seg_id % 2 = 1")
    both = held.withColumn("good", F.lit(True)).unionByName(pool.withColumn("good", F.lit(False)))
    scores = select.ced(both, ngram.train(train, 2), ngram.train(select.matched_sample(pool, train.count()), 2))
    ranked = durable(scores.select("seg_id", F.round("ced", 6).alias("ced")).join(both.select("seg_id", "good"), "seg_id"), "ranked")
    return select.recall_at(ranked, "ced", "seg_id", "good", [0.1, 0.25, 0.5])


@query("perplexity", f"with {POOL}, {_lm_sql('a', 'inn')}, {_EV} select round(exp(-sum(ln({_P}))/count(*)), 4) perplexity, cast(count(*) as bigint) tokens from ev e {_J}")
def _(spark, d):
    inside, pool = _english(spark, d)
    return ngram.perplexity(pool, ngram.train(inside, 2)).select(F.round("perplexity", 4).alias("perplexity"), "tokens")


# Mixes: the low-resource lines are raised to the size of the English ones.
_ES = f"with {fx.SEG}, es as (select seg_id, doc_id from seg where lang='es'), n as (select count(*) n, (select count(*) from seg where lang='en') t from es)"


def _es(spark, d):
    s = fx.segments(spark, d)
    return s.where("lang = 'es'").select(F.col("seg_id").alias("pair_id"), "doc_id", "text"), s.where("lang = 'en'")


@query("oversample", _ES + ", o as (select seg_id, row_number() over (order by substr(md5('o' || cast(seg_id as varchar)),1,13), seg_id) r from es) select seg_id pair_id, cast(t // n + (r <= t % n)::int as int) copies from o, n")
def _(spark, d):
    es, en = _es(spark, d)
    return mix.with_copies(es, en.count()).select("pair_id", F.col("copies").cast("int").alias("copies"))


@query("mix_sizes", _ES + " select 'lr' part, n rows_before, t rows_after from n union all select 'lr_published', 933356, 2000000")
def _(spark, d):
    es, en = _es(spark, d)
    made = mix.oversample(es, en.count())
    a = es.agg(F.lit("lr").alias("part"), F.count("*").alias("rows_before")).withColumn("one", F.lit(1)).join(F.broadcast(made.agg(F.count("*").alias("rows_after")).withColumn("one", F.lit(1))), "one").drop("one")
    q, r = mix.copies(933_356, 2_000_000)
    return a.unionByName(spark.range(1).select(F.lit("lr_published").alias("part"), F.lit(933_356).cast("bigint").alias("rows_before"), F.lit(q * 933_356 + r).cast("bigint").alias("rows_after")))


@query("marked_mix", f"""with {fx.SEG}, {fx.TOK}, {fx.VOC}, {fx.sql_bitext('a', 'es', 'en')}, {fx.sql_bitext('b', 'fr', 'en')},
u as (select * from a union all select * from b) select pair_id, src_lang, '<2en> ' || src as src, tgt from u where len(regexp_split_to_array(trim(src), '\\s+')) <= 100 and len(regexp_split_to_array(trim(tgt), '\\s+')) <= 100""")
def _(spark, d):
    parts = [mix.Part(fx.bitext(spark, d, s, "en")) for s in ("es", "fr")]
    return mix.assemble(parts).select("pair_id", "src_lang", "src", "tgt")


@query("token_batches", f"""with {fx.SEG}, t as (select seg_id pair_id, len(regexp_extract_all(text, '[\\p{{L}}]+|[^\\s\\p{{L}}]')) tgt_n from seg where lang='en'),
w as (select *, sum(tgt_n) over (partition by (tgt_n-1)//10, pair_id % 16 order by tgt_n, pair_id rows unbounded preceding) upto from t)
select (tgt_n-1)//10 bucket, pair_id % 16 shard, cast((upto-1)//3000 as bigint) batch, count(*) n, cast(sum(tgt_n) as bigint) tokens, min(tgt_n) shortest, max(tgt_n) longest from w group by 1, 2, 3""")
def _(spark, d):
    en = fx.segments(spark, d).where("lang = 'en'").select(F.col("seg_id").alias("pair_id"), F.size(tokenize("text")).cast("bigint").alias("tgt_n"))
    made = mix.token_batches(en, shard=F.col("pair_id") % 16)
    part = lambda i: F.split("batch_id", "-")[i].cast("bigint")
    return made.groupBy(part(0).alias("bucket"), part(1).alias("shard"), part(2).alias("batch")).agg(F.count("*").alias("n"), F.sum("tgt_n").alias("tokens"), F.min("tgt_n").alias("shortest"), F.max("tgt_n").alias("longest"))


_CK = """with c as (select user_id run_id, ts, event_id, value, event_type, last_value(case when event_type='click' then value end ignore nulls) over (partition by user_id order by ts, event_id rows unbounded preceding) bleu from events),
k as (select run_id, value ppl, bleu, row_number() over (partition by run_id order by ts, event_id) step from c where event_type='view'),
p as (select *, min(ppl) over (partition by run_id order by step rows between unbounded preceding and 1 preceding) best from k),
i as (select *, max(case when best is null or ppl < best then step end) over (partition by run_id order by step rows unbounded preceding) imp from p),
s as (select run_id, coalesce(min(case when step-imp >= 10 then step end), max(step)) stop_step, min(case when step-imp >= 10 then step end) is not null stopped from i group by 1)"""


@query("lr_schedule", _CK.split(",\np as")[0] + " select run_id, step*500 step, round(pow(512,-0.5)*least(pow(step*500.0::double,-0.5), step*500.0::double*pow(16000.0::double,-1.5)), 12) rate, round(pow(512,-0.5)*least(pow(step*500.0::double,-0.5), step*500.0::double*pow(4000.0::double,-1.5)), 12) base_rate from k")
def _(spark, d):
    """The learning rate at every checkpoint of the log, 500 updates apart."""
    s = fx.checkpoints(spark, d).select("run_id", (F.col("step").cast("bigint") * 500).alias("step"))
    x = F.col("step").cast("double")
    return s.select("run_id", "step", F.round(mix.warmup_rsqrt(x), 12).alias("rate"), F.round(mix.warmup_rsqrt(x, warmup=4000), 12).alias("base_rate"))


@query("early_stop", _CK + " select run_id, any_value(stop_step) stop_step, any_value(stopped) stopped, arg_min(step, struct_pack(a := ppl, b := step)) best_step, min(ppl) best_ppl from k join s using (run_id) where step <= stop_step group by 1")
def _(spark, d):
    return monitor.stop_point(fx.checkpoints(spark, d))


@query("best_checkpoint", _CK + ", r as (select run_id, step, bleu, row_number() over (partition by run_id order by bleu desc, step) n from k join s using (run_id) where step <= stop_step and bleu is not null) select run_id, step, bleu from r where n = 1")
def _(spark, d):
    return monitor.best_checkpoint(fx.checkpoints(spark, d))


# Hypotheses: lines within the published length limit, every token dropped whose md5 starts with 0, and neighbours' order kept.
_HYP = f"""with {fx.SEG}, r as (select seg_id, lang, regexp_extract_all(lower(text), '[\\p{{L}}]+|[^\\s\\p{{L}}]') ref from seg),
hr as (select seg_id, lang, ref, list_filter(ref, lambda x: md5(x)[1] <> '0') hyp from r where len(ref) <= 100)"""


def _hyp(spark, d, *more):
    s = fx.segments(spark, d).select("seg_id", "lang", *more, tokenize(F.lower("text")).alias("ref")).where(F.size("ref") <= DEFAULTS.max_tokens)
    return s.withColumn("hyp", F.filter("ref", lambda x: F.substring(F.md5(x.cast("binary")), 1, 1) != "0"))


def _bleu_sql() -> str:
    parts = []
    for n in range(1, 5):
        for s in ("hyp", "ref"):
            parts.append(f"{s}{n} as (select lang, seg_id, g, count(*) c from (select lang, seg_id, array_to_string({s}[i:i+{n-1}], ' ') g from hr, unnest(range(1, len({s})-({n-2}))) u(i) where len({s}) >= {n}) group by 1,2,3)")
        parts.append(f"s{n} as (select lang, sum(h.c) tot, sum(least(h.c, coalesce(r.c,0))) clip from hyp{n} h left join ref{n} r using (lang, seg_id, g) group by 1)")
    ps = ", ".join(f"round(s{n}.clip/s{n}.tot, 6) p{n}" for n in range(1, 5))
    mean = " + ".join(f"ln(s{n}.clip/s{n}.tot)" for n in range(1, 5))
    bp = "least(1.0, exp(1 - l.r/l.h))"
    return _HYP + ", " + ", ".join(parts) + f", l as (select lang, sum(len(hyp)) h, sum(len(ref)) r from hr group by 1) select lang, {ps}, round({bp},6) bp, cast(l.h as bigint) hyp_len, cast(l.r as bigint) ref_len, round(100*{bp}*exp(({mean})/4),6) bleu from l " + " ".join(f"join s{n} using (lang)" for n in range(1, 5))


@query("bleu_corpus", _bleu_sql())
def _(spark, d):
    return metrics.bleu(_hyp(spark, d), "hyp", "ref", "seg_id", ["lang"])


@query("token_edit_rate", _HYP + " select lang, cast(sum(len(ref)-len(hyp)) as bigint) edits, cast(sum(len(ref)) as bigint) ref_len, round(100*sum(len(ref)-len(hyp))/sum(len(ref)),6) ter from hr group by 1")
def _(spark, d):
    return metrics.ter(_hyp(spark, d), "hyp", "ref", ["lang"], shifts=False)


@query("ter_shift")
def _(spark, d):
    h = _hyp(spark, d).where(F.size("ref").between(4, 25))
    moved = F.concat(F.slice("hyp", 3, F.greatest(F.size("hyp") - 2, F.lit(0))), F.slice("hyp", 1, F.least(F.size("hyp"), F.lit(2))))
    return metrics.ter(h.withColumn("hyp", moved), "hyp", "ref", ["lang"])


