import hashlib
import re
from collections import Counter

from bitextforge.llm import decontam, quality

from .helpers import ODD, docs


def plain_measures(t):
    t = t or ""
    w = re.findall(r"[^\x20\x09-\x0D]+", t)
    tri = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
    c = Counter(tri)
    lines = [x for x in t.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len({j for i, g in enumerate(tri) if c[g] > 1 for j in range(i, i + 3)})


def test_quality_measures_and_hosts(spark):
    good = " ".join(f"w{i}" for i in range(80))
    texts = [*ODD, good, good + "\nx y\nx y", "a b c d a b c d # $ " * 20]
    rows = quality.judge(docs(spark, texts)).collect()
    assert len(rows) == len(texts)
    for r in rows:
        want = plain_measures(texts[r.doc_id])
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == want
        assert r.base_failed == (want[0] < 50 or 100 * want[4] > 50 * want[0])
    assert {r.doc_id for r in rows if r.kept} == {len(ODD), len(ODD) + 1}


def test_quality_rejects_a_bad_host(spark):
    good = " ".join(f"w{i}" for i in range(80))
    a = docs(spark, ["bad"] * 300 + [good], source="junk")
    b = docs(spark, [good] * 300, ids=list(range(1000, 1300)), source="fine")
    c = docs(spark, [good] * 20, ids=list(range(2000, 2020)), source="other")
    both = a.union(b).union(c)
    kept = {r.doc_id for r in quality.judge(both, reject_rate=0.8).where("kept").collect()}
    assert kept == set(range(1000, 1300)) | set(range(2000, 2020))
    left = quality.keep(both, reject_rate=0.8)
    assert left.columns == both.columns and {r.doc_id for r in left.collect()} == kept
    assert quality.judge(docs(spark, [])).count() == 0 and quality.keep(docs(spark, [])).count() == 0


def test_decontamination_against_plain_search(spark):
    from pyspark.sql import types as T

    ten = [f"Q{i}" for i in range(12)]
    bench = [(1, " ".join(ten)), (2, "short item"), (3, None), (4, "  --- "), (5, " ".join(ten[1:11])), (30, "short item")]
    items = spark.createDataFrame([(a, b, 1) for a, b in bench], T.StructType([T.StructField("item_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("doc_id", T.IntegerType())]))
    texts = [*ODD, "zz " + "-".join(x.lower() for x in ten[:10]) + " end", "a SHORT, item b short item", " ".join(ten), "q0 q1 q2", "xshort item"]
    got = {r.doc_id: r for r in decontam.digest(*decontam.find(docs(spark, texts), items)).collect()}
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    low = lambda t: word.findall("".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
    for i, t in enumerate(texts):
        w, hit, who = low(t), set(), set()
        for k, b in bench:
            g = low(b)
            n = min(10, len(g))
            for s in range(len(g) - n + 1 if g else 0):
                for j in range(len(w) - n + 1):
                    if w[j : j + n] == g[s : s + n]:
                        hit |= set(range(j, j + n))
                        who.add(str(k))
        assert (got[i].n_words, got[i].n_hit, got[i].n_items) == (len(w), len(hit), len(who)), i
        assert got[i].items_sha256 == decontam.sha(",".join(sorted(who)).encode())
    span = {r.doc_id: r.spans for r in decontam.find(docs(spark, texts), items)[0].collect()}[len(ODD) + 1]
    assert [texts[len(ODD) + 1][a:b] for a, b in zip(span[::2], span[1::2])] == ["SHORT, item", "short item"]
    clean = decontam.clean(docs(spark, texts), items)
    assert sorted(r.doc_id for r in clean.collect()) == [i for i in range(len(texts)) if not got[i].contaminated]
    assert decontam.digest(*decontam.find(docs(spark, ["a b"]), items.limit(0))).first().n_hit == 0
    blocks = decontam.digest(*decontam.find(docs(spark, texts), items, block_bytes=10))
    assert sorted(map(tuple, blocks.collect())) == sorted(map(tuple, got.values()))


def test_decontamination_is_the_same_for_one_block_and_many(spark):
    items = spark.createDataFrame([(1, "alpha beta"), (2, "gamma delta"), (3, "beta gamma")], "item_id long, text string")
    texts = ["x alpha beta y gamma delta", "x alpha beta y gamma delta", "one beta gamma two three four", "a b c d e f", None]
    rows = docs(spark, texts, ids=[None, None, None, 7, 7])
    one, many = ([tuple(r) for r in decontam.find(rows, items, block_bytes=b)[0].collect()] for b in (1 << 20, 1))
    key = lambda r: (str(r[0]), *r[1:])
    assert len(one) == len(texts) and sorted(many, key=key) == sorted(one, key=key)
    assert sorted(len(r[2]) for r in many) == [0, 0, 2, 4, 4]


def test_rejected_host_loses_its_good_documents(spark):
    """A planted host whose documents mostly fail, one too small to be sure of, a null one and good ones."""
    good = " ".join(f"word{i}" for i in range(60))
    rows = [(f"bad{i}", "poor", good if i % 10 == 0 else "too few words") for i in range(60)]
    rows += [(f"tiny{i}", "tiny", good if i else "too few words") for i in range(2)]
    rows += [(f"n{i}", None, good) for i in range(20)] + [(f"g{i}", f"h{i % 4}", good if i % 12 else "") for i in range(96)]
    texts = [t for _, _, t in rows]
    table = docs(spark, texts).drop("source").join(spark.createDataFrame([(i, h) for i, (_, h, _) in enumerate(rows)], "doc_id long, source string"), "doc_id")
    got = {rows[r.doc_id][0]: r for r in quality.judge(table).collect()}
    assert not any(got[f"bad{i}"].kept for i in range(60)) and not got["bad0"].base_failed
    assert got["tiny1"].kept and all(got[f"n{i}"].kept for i in range(20)) and all(got[f"g{i}"].kept == bool(i % 12) for i in range(96))
    assert {rows[r.doc_id][0] for r in quality.keep(table).collect()} == {k for k, r in got.items() if r.kept}
    rates = {r.host: r for r in quality.host_rates(quality.measures(table)).collect()}
    fr = [r.rate for r in rates.values()]
    m, v = sum(fr) / len(fr), sum((x - sum(fr) / len(fr)) ** 2 for x in fr) / len(fr)
    st = min(1000, max(1, m * (1 - m) / v - 1))
    assert abs(rates["poor"].shrunk - (54 + st * m) / (60 + st)) < 1e-12


def test_items_are_told_apart_and_may_lack_an_id(spark):
    assert decontam.automaton([b"a\0b"], 10) is not decontam.automaton([b"a", b"b"], 10)
    items = spark.createDataFrame([(None, "red green blue"), (10, "one two three"), (9, "one two three")], "item_id long, text string")
    got = decontam.digest(*decontam.find(docs(spark, ["x red green blue one two three y"]), items)).first()
    assert (got.n_hit, got.n_items, got.items_sha256) == (6, 3, hashlib.sha256(b"10,9").hexdigest())
    assert decontam.blocks_of([b"aa", b"b", b"cccc", b"d"], 3) == [[b"aa", b"b"], [b"cccc"], [b"d"]]
