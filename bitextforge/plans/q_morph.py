"""Queries of segmentation, language detection, lexicons, recasing and back-translation."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.text import tokenize
from ..operators import backtrans, dgs, langid, lexicon, mdl, metrics, paradigm, recase
from ..operators.durable import durable
from . import fixtures as fx

QUERIES, ORACLES = {}, {}


def query(name, sql=None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


_VALUES = ", ".join(f"('{a}','{s}',{repr(n) if n else 'null'})" for a, _, s, _, n in fx.RULES)
DICT = f"""{fx.SEG}, {fx.VOC}, es as (select word, n from voc where lang='es'),
stems as (select word stem, case when md5(word)[1] in ('0','1','2','3','4','5','6','7') then 'PA' else 'PB' end paradigm from es where n >= 2 and length(word) >= 3),
rules as (select * from (values {_VALUES}) v(paradigm, suffix, nxt)),
clo as (select distinct root, chain, ending, depth from (select paradigm root, [suffix] chain, suffix ending, 1 depth from rules
 union all select a.paradigm, [a.suffix, b.suffix], a.suffix || b.suffix, 2 from rules a join rules b on a.nxt = b.paradigm)),
gen as (select stem surface, stem, [stem] morphs from stems union select stem || ending, stem, list_concat([stem], chain) from stems join clo on paradigm = root),
cand as (select distinct word, stem, morphs from es join gen on word = surface),
cls as (select word, count(distinct morphs) n_cands from es left join cand using (word) group by 1),
cl as (select word, n_cands, case n_cands when 0 then 'unknown' when 1 then 'unique' else 'homograph' end status from cls),
free as (select word, word stem, [word] morphs from cl where status='unknown' union select word, word[1:length(word)-length(ending)], list_concat([word[1:length(word)-length(ending)]], chain) from cl, (select distinct ending, chain from clo) c where status='unknown' and length(word) > length(ending) and ends_with(word, ending)),
cost as (select word morph, round(-ln(n / (select sum(n) from es)), 6) c from es)"""
W = "with recursive " + DICT


def _dict(spark, d):
    vocab = fx.vocabulary(fx.segments(spark, d)).where("lang = 'es'").select("lang", "word", "n")
    stems, rules = fx.dictionary(vocab)
    return vocab, stems, rules, paradigm.closure(rules)


def _costs(vocab):
    total = vocab.agg(F.sum("n")).first()[0]
    return vocab.select(F.col("word").alias("morph"), F.round(-F.log(F.col("n") / F.lit(total)), 6).alias("cost"))


plus = lambda c="morphs": F.array_join(c, "+").alias(c)


# A rule is attested where a stem of its paradigm stands with its suffix; one of no stem's paradigm, where any word ends in it.
_ATTESTED = DICT.replace("rules as (", "given as (", 1).split("\nclo as")[0] + """
rules as (select * from given g where exists (select 1 from stems s join es on word = stem || suffix where s.paradigm = g.paradigm) or (paradigm not in (select paradigm from stems) and exists (select 1 from es where length(word) > length(suffix) and ends_with(word, suffix)))),
clo as""" + DICT.split("\nclo as")[1].split("\ngen as")[0].rstrip(",")


@query("paradigm_closure", "with recursive " + _ATTESTED + " select root, array_to_string(chain,'+') as chain, ending, depth from clo")
def _(spark, d):
    """Chains of the rules that the texts attest."""
    vocab = durable(fx.vocabulary(fx.segments(spark, d)).where("lang = 'es'").select("lang", "word", "n"), "vocabulary")
    stems, rules = fx.dictionary(vocab)
    return paradigm.closure(paradigm.attested(rules, stems, vocab)).select("root", plus("chain"), "ending", "depth")


@query("paradigm_generate", W + " select surface, stem, array_to_string(morphs,'+') morphs from gen")
def _(spark, d):
    _, stems, _, chains = _dict(spark, d)
    return paradigm.generate(stems, chains).select("surface", "stem", plus())


@query("dgs_candidates", W + " select word, stem, array_to_string(morphs,'+') morphs from cand")
def _(spark, d):
    vocab, stems, _, chains = _dict(spark, d)
    return paradigm.candidates(vocab, stems, chains).select("word", "stem", plus())


@query("dgs_classes", W + " select * from cl")
def _(spark, d):
    vocab, stems, _, chains = _dict(spark, d)
    return dgs.classify(paradigm.candidates(vocab, stems, chains), vocab)


def _best_sql(source: str, where: str) -> str:
    return f""", x as (select distinct c.word, c.morphs from {source} c join cl using (word) where status='{where}'),
sc as (select word, morphs, round(-sum(coalesce(c, 8.0 + length(m))), 6) s from (select word, morphs, unnest(morphs) m from x) left join cost on m = morph group by 1, 2)
select word, array_to_string(morphs,'+') morphs from (select *, row_number() over (partition by word order by -s, len(morphs), -length(morphs[1]), morphs) r from sc) where r = 1"""


def _scorer(vocab):
    costs = _costs(vocab)
    return lambda c: dgs.scored_by_table(c, costs, 8.0).withColumn("score", F.round("score", 6))


@query("dgs_homograph", W + _best_sql("cand", "homograph"))
def _(spark, d):
    vocab, stems, _, chains = _dict(spark, d)
    cands = paradigm.candidates(vocab, stems, chains)
    return dgs.step_homograph(cands, dgs.classify(cands, vocab), _scorer(vocab)).select("word", plus())


@query("dgs_unknown", W + _best_sql("free", "unknown"))
def _(spark, d):
    vocab, stems, _, chains = _dict(spark, d)
    classes = dgs.classify(paradigm.candidates(vocab, stems, chains), vocab)
    return dgs.step_unknown(classes, chains, _scorer(vocab)).select("word", plus())


_GREEDY = """, al as (select word, stem, morphs from cand union select word, stem, morphs from free), fr as (select stem, sum(n) f from (select distinct word, stem from al) join es using (word) group by 1)
select word, array_to_string(morphs,'+') morphs, status from (select al.*, row_number() over (partition by word order by {}) r from al left join fr using (stem)) join cl using (word) where r = 1"""


@query("greedy_frequent", W + _GREEDY.format("-f, -length(stem), morphs"))
def _(spark, d):
    vocab, stems, rules, _ = _dict(spark, d)
    return dgs.greedy(vocab, stems, rules).select("word", plus(), "status")


@query("greedy_longest", W + _GREEDY.format("-length(stem), len(morphs), morphs"))
def _(spark, d):
    vocab, stems, rules, _ = _dict(spark, d)
    return dgs.greedy(vocab, stems, rules, "longest_stem").select("word", plus(), "status")


PREFIXES, SUFFIXES = ["re", "de", "co"], ["mente", "ción", "es", "os", "as", "ado"]


def _longest(items: list[str], test: str) -> str:
    return "coalesce(list_filter([" + ",".join(f"'{x}'" for x in sorted(items, key=len, reverse=True)) + f"], lambda p: {test})[1], '')"


@query("affix_list_split", f"with {fx.SEG}, {fx.VOC}, a as (select word, {_longest(PREFIXES, 'starts_with(word, p) and length(word)-length(p) >= 2')} p, {_longest(SUFFIXES, 'ends_with(word, p) and length(word)-length(p) >= 2')} s0 from voc where lang='es'), b as (select word, p, case when length(word)-length(p)-length(s0) >= 2 then s0 else '' end s from a) select word, array_to_string(list_filter([p, word[length(p)+1:length(word)-length(s)], s], lambda m: m <> ''), '+') morphs from b")
def _(spark, d):
    return dgs.affix_split(_dict(spark, d)[0], PREFIXES, SUFFIXES).select("word", plus())


@query("mdl_cost", f"""with {fx.SEG}, {fx.VOC}, es as (select word, n from voc where lang='es'),
ch as (select c, count(*) n from (select unnest(list_append(string_split(word,''), chr(3))) c from es) group by 1), t as (select sum(n) t from ch),
f as (select sum(ch.n * -ln(ch.n/t)) forms from ch, t), s as (select sum(n) total, count(*) kinds, sum(n*ln(n)) nln from es)
select cast(kinds as bigint) kinds, cast(total as bigint) total, round(total*ln(total)-nln, 2) corpus, round(forms + lgamma(total) - lgamma(kinds) - lgamma(total-kinds+1) - lgamma(kinds+1), 2) lexicon from f, s""")
def _(spark, d):
    v = _dict(spark, d)[0].select(F.col("word").alias("morph"), "n")
    return mdl.cost(v, mdl.char_costs(v.withColumnRenamed("morph", "word"))).select("kinds", "total", F.round("corpus", 2).alias("corpus"), F.round("lexicon", 2).alias("lexicon"))


@query("mdl_segments")
def _(spark, d):
    vocab = _dict(spark, d)[0]
    return mdl.segment(vocab, mdl.train(vocab, rounds=4)).select("word", plus())


@query("dgs_full")
def _(spark, d):
    vocab, stems, rules, _ = _dict(spark, d)
    return dgs.fit(vocab, stems, rules, rounds=4)[0].select("word", plus(), "status")


_GOLD = """, u as (select word, any_value(morphs) morphs from cand join cl using (word) where status='unique' group by 1),
lp as (select word, max(length(e.ending)) k from u left join (select distinct ending from clo) e on ends_with(word, e.ending) and length(word)-length(e.ending) >= 2 group by 1),
sg as (select word, case when k is null then [] else [length(word)-k] end c from lp),
gd as (select word, list_transform(range(1, len(morphs)), lambda i: length(array_to_string(morphs[1:i], ''))) c from u),
z as (select len(list_intersect(gd.c, sg.c)) hit, len(sg.c) made, len(gd.c) wanted, (list_sort(gd.c) = list_sort(sg.c)) ex from gd join sg using (word)),
q as (select count(*) words, sum(hit)/greatest(sum(made),1) p, sum(hit)/greatest(sum(wanted),1) r, avg(ex::int) e from z)
select words, round(p,6) as "precision", round(r,6) recall, round(2*p*r/greatest(p+r,1e-12),6) f1, round(e,6) exact_share from q"""


@query("boundary_prf", W + _GOLD)
def _(spark, d):
    vocab, stems, _, chains = _dict(spark, d)
    cands = paradigm.candidates(vocab, stems, chains)
    gold = dgs.step_unique(cands, dgs.classify(cands, vocab))
    ends = [r[0] for r in chains.select("ending").distinct().collect()]
    return metrics.boundary_prf(dgs.affix_split(gold, [], ends), gold)


_LI = f"""with {fx.SEG}, cg as (select seg_id, lang, c[i] || c[i+1] gram from (select seg_id, lang, string_split(regexp_replace(trim(lower(text)), '\\s+', ' ', 'g'), '') c from seg), unnest(range(1, len(c))) u(i)),
mo as (select gram, lang, count(*) n from cg where seg_id % 2 = 0 group by 1, 2), tt as (select lang, sum(n) + (select count(distinct gram) from mo) f from mo group by 1),
ak as (select seg_id, gram, count(*) m from cg where seg_id % 2 = 1 group by 1, 2), pr as (select seg_id, sum(m) seen from ak group by 1),
ht as (select seg_id, lang, sum(m*ln(n+1)) g from ak join mo using (gram) group by 1, 2),
sc as (select seg_id, tt.lang, round(coalesce(g,0) - seen*ln(f), 6) s from pr cross join tt left join ht on ht.seg_id = pr.seg_id and ht.lang = tt.lang) """.replace("select seg_id, tt.lang, round", "select pr.seg_id, tt.lang, round")


@query("langid_ngram", _LI + "select seg_id, lang from (select *, row_number() over (partition by seg_id order by -s, lang) r from sc) where r = 1")
def _(spark, d):
    s = fx.segments(spark, d)
    model = langid.train(s.where("seg_id % 2 = 0"), (2,))
    return langid.detect_by_join(s.where("seg_id % 2 = 1"), model, (2,)).select("seg_id", "lang")


_SW = f"""with {fx.SEG}, {fx.VOC}, sw as (select lang, word from (select *, row_number() over (partition by lang order by n desc, word) r from voc) where r <= 40),
sx as (select seg_id, list_distinct(regexp_extract_all(lower(text), '[\\p{{L}}]+')) w, lang from seg), hw as (select seg_id, sw.lang, count(*) n from (select seg_id, unnest(w) word from sx) join sw using (word) group by 1, 2),
gs as (select seg_id, lang lang_guess from (select *, row_number() over (partition by seg_id order by n desc, lang) r from hw) where r = 1)"""


def _guess(spark, d):
    s = fx.segments(spark, d)
    return langid.detect_stopwords(s, langid.stopword_lists(s))


@query("langid_stopwords", _SW + " select seg.seg_id, lang_guess from seg left join gs using (seg_id)")
def _(spark, d):
    return _guess(spark, d).select("seg_id", "lang_guess")


@query("langid_confusion", _SW + " select lang, " + ", ".join(f"cast(sum((coalesce(lang_guess,'none')='{x}')::int) as bigint) as guess_{x}" for x in ("de", "en", "es", "fr", "none")) + " from seg left join gs using (seg_id) group by 1")
def _(spark, d):
    g = _guess(spark, d).withColumn("g", F.concat(F.lit("guess_"), F.coalesce("lang_guess", F.lit("none"))))
    cols = [f"guess_{x}" for x in ("de", "en", "es", "fr", "none")]
    return g.groupBy("lang").pivot("g", cols).count().fillna(0, cols)


@query("langid_detect")
def _(spark, d):
    s = fx.segments(spark, d)
    det = langid.Detector(langid.train(s.where("seg_id % 2 = 0"), (1, 2, 3)), (1, 2, 3))
    return langid.detect(s.where("seg_id % 2 = 1"), det).groupBy("lang", F.col("detected.lang").alias("found"), F.col("detected.reliable").alias("reliable")).count()


_SHORT = f"""with {fx.SEG}, {fx.TOK}, {fx.VOC}, {fx.sql_bitext('bt', 'es', 'en')},
sb as (select pair_id, regexp_extract_all(src, '[\\p{{L}}]+|[^\\s\\p{{L}}]') a, regexp_extract_all(lower(tgt), '[\\p{{L}}]+|[^\\s\\p{{L}}]') b from bt), sh as (select * from sb where len(a) <= 100 and len(b) <= 100),
ss as (select pair_id, s, count(*) m from (select pair_id, unnest(list_prepend('<null>', a)) s from sh) group by 1, 2), ts as (select pair_id, t, count(*) k from (select pair_id, unnest(b) t from sh) group by 1, 2),
x0 as materialized (select ss.pair_id, s, m, t, k from ss join ts on ss.pair_id = ts.pair_id), p0 as materialized (select distinct s, t, 1.0::double p from x0)"""
for _i in (1, 2):
    _SHORT += f""", z{_i} as materialized (select pair_id, t, sum(m*p) z from x0 join p{_i-1} using (s, t) group by 1, 2), g{_i} as materialized (select s, t, sum(k*m*p/z) c from x0 join p{_i-1} using (s, t) join z{_i} using (pair_id, t) group by 1, 2),
p{_i} as materialized (select s, t, p from (select s, t, c / sum(c) over (partition by s) p from g{_i}) where p >= 1e-4)"""


def _lex(spark, d):
    bt = durable(fx.bitext(spark, d, "es", "en"), "bitext")
    return bt, lexicon.ibm1(lexicon.within(bt), 2)


@query("ibm1_two_rounds", _SHORT + " select s, t, round(p, 6) p from p2")
def _(spark, d):
    return _lex(spark, d)[1].select("s", "t", F.round("p", 6).alias("p"))


@query("lexical_backtranslate", _SHORT + """, bs as (select s, t from (select *, row_number() over (partition by s order by -round(p,9), t) r from p2 where s <> '<null>') where r = 1),
tk2 as (select pair_id, i, a[i] s from sb, unnest(range(1, len(a)+1)) u(i)) select pair_id, string_agg(coalesce(t, tk2.s), ' ' order by i) made from tk2 left join bs using (s) group by 1""")
def _(spark, d):
    bt, lex = _lex(spark, d)
    flat = bt.withColumn("src", F.array_join(tokenize("src"), " ")).where("src <> ''")
    return backtrans.translate(flat, backtrans.Lexical(lex), "src", "made").select("pair_id", "made")


@query("align_scores")
def _(spark, d):
    bt = fx.plant_flaws(fx.bitext(spark, d, "es", "en"), "tgt")
    model = lexicon.train(bt.where("flaw = 'none'"), iters=2)
    return model.score(bt).join(bt.select("pair_id", F.when((F.col("flaw") == "shift") & ~F.col("moved"), "none").otherwise(F.col("flaw")).alias("flaw")), "pair_id").groupBy("flaw").agg(F.count("*").alias("n"), F.round(F.avg("p_aligned"), 4).alias("mean_p"), F.count_if(F.col("p_aligned") >= 0.5).alias("kept"))


_RC = f"""with {fx.SEG}, rt as (select seg_id, regexp_extract_all(text, '[\\p{{L}}]+|[^\\s\\p{{L}}]') t from seg where lang='en'), rf as (select lower(t[i]) lc, t[i] form from rt, unnest(range(2, len(t)+1)) u(i) where regexp_matches(t[i], '^[\\p{{L}}]'))
select lc, form from (select lc, form, row_number() over (partition by lc order by count(*) desc, form) r from rf group by 1, 2) where r = 1"""


@query("recase_unigram", _RC)
def _(spark, d):
    return recase.unigram(recase.train(fx.segments(spark, d).where("lang = 'en'")))


@query("recase_context")
def _(spark, d):
    en = fx.segments(spark, d).where("lang = 'en'")
    low = en.select("seg_id", tokenize(F.lower("text")).alias("tokens"))
    made = recase.apply_context(low, recase.train(en))
    return made.select("seg_id", F.array_join("tokens", " ").alias("text"))
