"""Queries of acquisition, hold-out removal, tokenising and cleaning."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import rules
from ..functions.text import tokenize
from ..operators import acquire, clean
from ..operators.durable import durable
from . import fixtures as fx

QUERIES, ORACLES = {}, {}
PRIORITY, DENY = ["www.", "th", "m.", "blog."], ["%.example.net"]


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


@query("holdout_contains", "select doc_id from documents d where exists (select 1 from benchmark b where contains(d.text, b.text))")
def _(spark, d):
    return acquire.talks_with(fx.read(spark, d, "documents"), fx.read(spark, d, "benchmark"))


_NGRAM = r"""with dw as (select doc_id, regexp_extract_all(lower(text), '[\p{L}]+') w from documents), bw as (select regexp_extract_all(lower(text), '[\p{L}]+') w from benchmark),
bg as (select distinct array_to_string(w[i:i+7],' ') g from bw, unnest(range(1, len(w)-6)) u(i) where len(w) >= 8),
dg as (select distinct doc_id, array_to_string(w[i:i+7],' ') g from dw, unnest(range(1, len(w)-6)) u(i) where len(w) >= 8)
select doc_id from dg where g in (select g from bg) group by 1 having count(*) >= 2"""


@query("holdout_ngram", _NGRAM)
def _(spark, d):
    return acquire.talks_with(fx.read(spark, d, "documents"), fx.read(spark, d, "benchmark"), mode="ngram", n=8, min_hits=2)


@query("catalogue_resolve", r"""with c as (select regexp_extract(url, '^https?://([^/]+)/', 1) site, regexp_extract(url, '^https?://[^/]+/([a-z]+/[0-9]+)', 1) corpus, page_id edition, url path from pages),
r as (select *, case when starts_with(site,'www.') then 0 when starts_with(site,'th') then 1 when starts_with(site,'m.') then 2 when starts_with(site,'blog.') then 3 else 4 end k from c where corpus <> '' and site not like '%.example.net')
select corpus, site, edition, path from (select *, row_number() over (partition by corpus order by k, edition desc, path) n from r) where n = 1""")
def _(spark, d):
    return acquire.resolve_catalogue(fx.catalogue(spark, d), PRIORITY, DENY)


_FUNNEL = """with gone as (select doc_id from documents d where exists (select 1 from benchmark b where contains(d.text, b.text))),
raw as (select lang, count(*) n from documents group by 1), kept as (select lang, count(*) n from documents where doc_id not in (select doc_id from gone) group by 1)
select lang pair, 'raw' stage, n, 1.0::double kept_share from raw union all select raw.lang, 'kept', kept.n, round(kept.n / raw.n, 6) from raw join kept using (lang)"""


@query("funnel_by_language", _FUNNEL)
def _(spark, d):
    docs = fx.read(spark, d, "documents")
    kept, _ = acquire.drop_by_content(docs, fx.read(spark, d, "benchmark"))
    return acquire.funnel({"raw": docs, "kept": kept}, "lang")


@query("tokenize_counts", f"with {fx.SEG} select lang, cast(count(*) as bigint) n_segments, cast(sum(len(regexp_extract_all(text, '[\\p{{L}}]+|[^\\s\\p{{L}}]'))) as bigint) n_tokens from seg group by 1")
def _(spark, d):
    return fx.segments(spark, d).groupBy("lang").agg(F.count("*").alias("n_segments"), F.sum(F.size(tokenize("text"))).cast("bigint").alias("n_tokens"))


@query("vocab_by_language", f"with {fx.SEG}, {fx.VOC} select * from voc")
def _(spark, d):
    return fx.vocabulary(fx.segments(spark, d))


@query("dedup_exact", f"with {fx.SEG} select min(seg_id) seg_id from seg group by lang, text")
def _(spark, d):
    return clean.dedup(fx.segments(spark, d), ("lang", "text"), "seg_id").select("seg_id")


@query("rule_alpha", f"""with {fx.SEG}, a as (select lang, length(regexp_replace(text, '[^\\p{{L}}]', '', 'g')) / length(text) s from seg)
select lang, cast(sum((s < 0.5)::int) as bigint) below_half, cast(sum((s < 0.6)::int) as bigint) below_sixty from a group by 1""")
def _(spark, d):
    return fx.segments(spark, d).groupBy("lang").agg(F.count_if(rules.low_alpha("text", 0.5)).alias("below_half"), F.count_if(rules.low_alpha("text", 0.6)).alias("below_sixty"))


@query("rule_length", f"""with {fx.SEG}, a as (select lang, len(regexp_extract_all(text, '[\\p{{L}}]+|[^\\s\\p{{L}}]')) n from seg)
select lang, cast(sum((n < 3)::int) as bigint) too_short, cast(sum((n > 100)::int) as bigint) too_long from a group by 1""")
def _(spark, d):
    s = fx.segments(spark, d).withColumn("t", tokenize("text"))
    return s.groupBy("lang").agg(F.count_if(rules.too_short("t")).alias("too_short"), F.count_if(rules.too_long("t")).alias("too_long"))


# DuckDB's edit distance counts bytes: both sides are recoded one to one onto single bytes first.
_ODD, _ONE = "ßäçèéêíñóöüáúàÉÈÊÇÑÄÖÜÓÍÁÚ", "".join(chr(1 + i) if 1 + i not in (9, 10, 13) else chr(28 + i % 3) for i in range(26))
_BYTES = "translate({}, '" + _ODD[:8] + _ODD[8:11] + "', '" + "\x01\x02\x03\x04\x05\x06\x07\x08\x0e\x0f\x10" + "')"
_SIM = "abs(length(src)-length(tgt)) <= floor(greatest(length(src),length(tgt))*0.2) and levenshtein(" + _BYTES.format("src") + "," + _BYTES.format("tgt") + ") <= floor(greatest(length(src),length(tgt))*0.2)"
_ES_EN = f"with {fx.SEG}, {fx.TOK}, {fx.VOC}, {fx.sql_bitext('bt', 'es', 'en')}"


@query("rule_similarity", _ES_EN + f" select domain, cast(count(*) as bigint) n, cast(sum(({_SIM})::int) as bigint) n_similar from bt group by 1")
def _(spark, d):
    return fx.bitext(spark, d, "es", "en").groupBy("domain").agg(F.count("*").alias("n"), F.count_if(rules.similar_sides("src", "tgt")).alias("n_similar"))


_REPLY = """with r as (select u.conv_id*1000+u.turn pair_id, u.text src, a.text tgt from conversations u join conversations a on u.conv_id=a.conv_id and a.turn=u.turn+1 where u.role='user' and a.role='assistant'),
t as (select *, len(regexp_extract_all(src, '[\\p{L}]+|[^\\s\\p{L}]')) a, len(regexp_extract_all(tgt, '[\\p{L}]+|[^\\s\\p{L}]')) b from r)"""


@query("rule_ratio", _REPLY.replace("\\\\", "\\") + " select pair_id, greatest(a,b) > least(a,b)*2.0 flawed from t")
def _(spark, d):
    r = fx.reply_pairs(spark, d).withColumn("a", tokenize("src")).withColumn("b", tokenize("tgt"))
    return r.select("pair_id", rules.length_ratio("a", "b").alias("flawed"))


@query("rule_numbers", _REPLY.replace("\\\\", "\\") + " select pair_id, list_sort(regexp_extract_all(src,'[0-9]+')) <> list_sort(regexp_extract_all(tgt,'[0-9]+')) flawed from t")
def _(spark, d):
    return fx.reply_pairs(spark, d).select("pair_id", rules.number_mismatch("src", "tgt").alias("flawed"))


_FLAWED = f"""with {fx.SEG}, {fx.TOK}, {fx.VOC}, {fx.sql_bitext('bt', 'fr', 'en')},
m as (select *, md5(cast(pair_id as varchar))[1] h, floor(len(regexp_extract_all(src, '[\\p{{L}}]+|[^\\s\\p{{L}}]'))/5) size from bt),
x as (select *, lead(src) over (partition by size, pair_id % 64 order by pair_id) nxt from m),
f as (select pair_id, tgt, domain, case h when '0' then 'shift' when '1' then 'copy' when '2' then 'tripled' when '3' then 'encoding' when '4' then 'double' else 'none' end flaw,
 case h when '0' then coalesce(nxt, src) when '1' then tgt when '2' then src || ' ' || src || ' ' || src when '3' then replace(replace(replace(src,'é','Ã©'),'ü','Ã¼'),'ä','Ã¤') else src end src from x),
fl as (select * from f union all select -pair_id, tgt, domain, flaw, src from f where flaw='double')"""


@query("rule_encoding", _FLAWED + r" select flaw, cast(count(*) as bigint) n, cast(sum((regexp_matches(src, '\x{FFFD}|[ÃÂ][\x{80}-\x{BF}]|â\x{80}') or regexp_matches(tgt, '\x{FFFD}|[ÃÂ][\x{80}-\x{BF}]|â\x{80}'))::int) as bigint) n_flagged from fl group by 1")
def _(spark, d):
    bt = fx.plant_flaws(fx.bitext(spark, d, "fr", "en"), "src")
    return bt.groupBy("flaw").agg(F.count("*").alias("n"), F.count_if(rules.either(rules.encoding_error, "src", "tgt")).alias("n_flagged"))


_COUNT = r"len(regexp_extract_all({}, '[\p{{L}}]+|[^\s\p{{L}}]'))"
_SHALLOW = "length(regexp_replace({0}, '[^\\p{{L}}]', '', 'g')) / greatest(length({0}),1) < 0.5"
_NO_SHALLOW = f"not ({_SHALLOW.format('src')} or {_SHALLOW.format('tgt')} or {_COUNT.format('src')} < 3 or {_COUNT.format('tgt')} < 3 or {_COUNT.format('src')} > 100 or {_COUNT.format('tgt')} > 100 or ({_SIM}))"


@query("shallow_funnel", _ES_EN + f""", ok as (select * from bt where {_NO_SHALLOW}), one as (select min(pair_id) pair_id from ok group by src, tgt),
k as (select ok.* from ok join one using (pair_id))
select domain pair, 'raw' stage, count(*) n, 1.0::double kept_share from bt group by 1 union all
select k.domain, 'clean', count(*), round(count(*) / any_value(r.n), 6) from k join (select domain, count(*) n from bt group by 1) r using (domain) group by 1""")
def _(spark, d):
    bt = durable(fx.bitext(spark, d, "es", "en"), "bitext")
    return acquire.funnel({"raw": bt, "clean": clean.shallow(bt)}, "domain")


_RUN = "exists (select 1 from unnest(range(1, len({0})-2)) u(i) where len(list_distinct({0}[i:i+3])) = 1)"


@query("aggressive_rules_funnel", _FLAWED + f""", one as (select min(pair_id) pair_id from fl group by src, tgt), dd as (select fl.*, regexp_extract_all(src, '[\\p{{L}}]+|[^\\s\\p{{L}}]') st, regexp_extract_all(tgt, '[\\p{{L}}]+|[^\\s\\p{{L}}]') tt from fl join one using (pair_id)),
k as (select * from dd where {_NO_SHALLOW} and not regexp_matches(src || ' ' || tgt, '\\x{{FFFD}}|[ÃÂ][\\x{{80}}-\\x{{BF}}]|â\\x{{80}}') and not greatest(len(st),len(tt)) > least(len(st),len(tt))*2.0
 and src <> tgt and regexp_matches(src,'[\\p{{L}}]') and regexp_matches(tgt,'[\\p{{L}}]') and list_sort(regexp_extract_all(src,'[0-9]+')) = list_sort(regexp_extract_all(tgt,'[0-9]+'))
 and list_sort(regexp_extract_all(src,'https?://[^\\s]+|[^\\s@]+@[^\\s@]+')) = list_sort(regexp_extract_all(tgt,'https?://[^\\s]+|[^\\s@]+@[^\\s@]+'))
 and not {_RUN.format('st')} and not {_RUN.format('tt')} and not regexp_matches(src || ' ' || tgt, '</?[a-zA-Z][^>]*>') and not regexp_matches(src || ' ' || tgt, '[^\\s]{{61}}'))
select flaw pair, 'raw' stage, count(*) n, 1.0::double kept_share from fl group by 1 union all select flaw, 'dedup', count(*), round(count(*)/any_value(r.n),6) from dd join (select flaw, count(*) n from fl group by 1) r using (flaw) group by 1
union all select flaw, 'rules', count(*), round(count(*)/any_value(r.n),6) from k join (select flaw, count(*) n from fl group by 1) r using (flaw) group by 1""")
def _(spark, d):
    bt = durable(fx.plant_flaws(fx.bitext(spark, d, "fr", "en"), "src"), "flawed")
    return acquire.funnel({"raw": bt, "dedup": clean.dedup(bt), "rules": clean.aggressive(bt)}, "flaw")
