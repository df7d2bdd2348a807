"""The workloads as queries, and the sizes they must have."""

from __future__ import annotations

from ..operators import backtrans
from . import fixtures as fx
from . import workloads
from .q_clean import ORACLES as CLEAN_ORACLES
from .q_models import sql_bpe
from .q_morph import _GREEDY as GREEDY
from .q_morph import W

NAMES = ["holdout_sizes", "shallow_funnel", "aggressive_funnel", "segmentation", "word_examples", "sentence_examples", "selection_grid", "finetune_grid", "backtranslation", "selection_control", "training_control", "further_pairs", "final_choice"]
QUERIES = {f"w{i}_{n}": workloads.ALL[f"w{i}"] for i, n in enumerate(NAMES, 1)}


def _best(n: str, source: str) -> str:
    """CTE b<n>: the cheapest candidate of each word of a class."""
    return f""", x{n} as (select distinct c.word, c.morphs from {source} c join cl using (word) where status='{n}'),
s{n} as (select word, morphs, round(-sum(coalesce(c, 8.0 + length(m))), 6) s from (select word, morphs, unnest(morphs) m from x{n}) left join cost on m = morph group by 1, 2),
b{n} as (select word, morphs from (select *, row_number() over (partition by word order by -s, len(morphs), -length(morphs[1]), morphs) r from s{n}) where r = 1)"""


_GREEDY_CTES, _GREEDY_SELECT = GREEDY.format("-f, -length(stem), morphs").split("\nselect ", 1)
_SPLITS = W.replace(fx.VOC, fx.TOK + ", " + fx.VOC) + ", " + sql_bpe(workloads.EXAMPLE_MERGES).split(f"{fx.VOC}, ", 1)[1] + _GREEDY_CTES + ", gr as (select " + _GREEDY_SELECT.replace("array_to_string(morphs,'+') morphs", "morphs") + ")" + _best("homograph", "cand") + _best("unknown", "free") + f""",
gu as (select word, any_value(morphs) morphs from cand join cl using (word) where status='unique' group by 1 union all select * from bhomograph union all select * from bunknown),
sp as (select word, string_split(replace(s[2:length(s)-1], '</u>', ''), '||') bpe, gr.morphs greedy, gu.morphs guided from gr join gu using (word) join u{workloads.EXAMPLE_MERGES} u on u.unit = word)
"""
ORACLES = {
    "w1_holdout_sizes": CLEAN_ORACLES["funnel_by_language"].replace("'kept'", "'processed'"),
    "w5_word_examples": _SPLITS + " select word, array_to_string(bpe, '+') bpe, array_to_string(greedy, '+') greedy, array_to_string(guided, '+') guided from sp where greedy <> guided",
    "w6_sentence_examples": _SPLITS + ", sh as (select word, array_to_string(bpe, '@@ ') bpe, array_to_string(greedy, '@@ ') greedy, array_to_string(guided, '@@ ') guided from sp) select seg_id, " + ", ".join(f"string_agg(coalesce(sh.{c}, t), ' ' order by i) {c}" for c in ("bpe", "greedy", "guided")) + " from tok left join sh on t = word where lang='es' group by 1",
    "w12_further_pairs": f"""with {fx.SEG}, n as (select lang, source, count(*) n from seg where source is not null group by 1, 2),
p as (select a.lang src_lang, b.lang tgt_lang, cast(sum(least(a.n, b.n)) as bigint) n from n a join n b using (source) where a.lang <> b.lang group by 1, 2)
select trial, src_lang, tgt_lang, n from p, (values ('base', 'de'), ('further', '')) v(trial, off) where (src_lang = 'es' or tgt_lang = 'en') and src_lang <> off and tgt_lang <> off""",
}
_N = f"with {fx.SEG}, e as (select doc_id in (select doc_id from labels where quality=1) good from seg where lang='en'), c as (select sum((not good)::int) p, sum(good::int) i, (select count(*) from seg where lang='es') l from e)"


def sweep_sizes(spark, d):
    """The selection grid's sizes alone."""
    en = fx.segments(spark, d).where("lang = 'en'")
    good = fx.read(spark, d, "labels").where("quality = 1").select("doc_id")
    n_pool, n_lr = en.join(good, "doc_id", "left_anti").count(), fx.segments(spark, d).where("lang = 'es'").count()
    return spark.createDataFrame(workloads.grid_sizes(n_pool, n_lr), "name string, pool_share double, selected bigint, lr_target bigint").select("name", "selected", "lr_target")


def backtranslation_sizes(spark, d):
    en = fx.segments(spark, d).where("lang = 'en'")
    good = fx.read(spark, d, "labels").where("quality = 1").select("doc_id")
    n_in, n_pool = en.join(good, "doc_id", "left_semi").count(), en.join(good, "doc_id", "left_anti").count()
    rows = [("none", 0), ("small", int(n_pool * 0.04)), ("large", int(n_pool * 0.10))]
    got = zip(rows, backtrans.sizes(n_in, [k for _, k in rows]))
    return spark.createDataFrame([(a, n) for (a, _), n in got] + [("published small", 279_737 + 2_000_000), ("published large", 279_737 + 5_000_000)], "step string, n bigint")


QUERIES |= {"w2_rule_counts": workloads.w2_rules, "w3_classifier_report": workloads.w3_report}
QUERIES |= {"sweep_sizes": sweep_sizes, "backtranslation_sizes": backtranslation_sizes}
ORACLES |= {
    "sweep_sizes": _N + """, g as (select cast(floor(p*0.04) as bigint) a, cast(floor(p*0.1) as bigint) b, l from c)
select 'small pool, as is' as name, a selected, l lr_target from g union all select 'small pool, raised', a, greatest(a,l) from g union all select 'large pool, as is', b, l from g union all select 'large pool, raised to 0.6', b, greatest(cast(floor(b*0.6) as bigint),l) from g union all select 'large pool, raised', b, greatest(b,l) from g""",
    "backtranslation_sizes": _N + " select 'none' step, 0 n union all select 'small', cast(i + floor(p*0.04) as bigint) from c union all select 'large', cast(i + floor(p*0.1) as bigint) from c union all select 'published small', 2279737 union all select 'published large', 5279737",
}
