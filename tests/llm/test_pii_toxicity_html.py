import math
import re
import time

import numpy as np
import pytest
from pyspark.sql import types as T

from bitextforge.llm import extract, pii, toxicity
from bitextforge.llm.boosting import Boosted

from .helpers import ODD, SF, docs

SAMPLES = ["mail a.b+c@x-y.example.com, or a@b@c.d.e", "@@x@y.z.@w", "ip 1.2.3.4.5.6.7.8 and 999.1.1.1 and 0001.2.3.4", "card 4111 1111 1111 1111, 4111-1111-1111-1112, 12345678901234567890", "+1 (212) 555-0199 +1234567 +1 +12345678901234567", "joe (at) site (dot) example (dot) org", "tel 212-555-0199"]


def plain(t):
    out = {}
    t = t or ""
    out["email"] = [m.span() for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
    out["ip"] = [m.span() for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(x) <= 255 for x in m[0].split("."))]
    digits = lambda s: re.sub("[^0-9]", "", s)
    out["card"] = [m.span() for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t) if 16 <= len(d := digits(m[0])) <= 19 and sum(int(c) if i % 2 == 0 else sum(divmod(2 * int(c), 10)) for i, c in enumerate(d[::-1])) % 10 == 0]
    out["phone"] = [m.span() for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 8 <= len(digits(m[0])) <= 15]
    return out


def test_base_spans_against_plain_patterns(spark):
    texts = [r[0] for r in spark.read.parquet(f"{SF}/documents.parquet").select("text").collect()] + ODD + SAMPLES
    for t in texts:
        assert pii.base_spans(t or "") == plain(t)


def test_find_keeps_base_and_handles_odd_rows(spark):
    both = docs(spark, ODD + SAMPLES)
    model = pii.fit(spark.read.parquet(f"{SF}/documents.parquet"))
    for r in pii.find(both, model).collect():
        t = (ODD + SAMPLES)[r.doc_id]
        base = plain(t)
        assert (r.n_email, r.n_ip, r.n_card, r.n_phone) == tuple(len(base[k]) for k in pii.KINDS)
        assert r.base_sha256 == pii.sha(pii._joined(base).encode())
        assert set(filter(None, pii._joined(base).split(","))) <= set(r.spans.split(","))
    red = {r.doc_id: r.text for r in pii.redact(both, model).collect()}
    assert red[len(ODD)].startswith("mail [EMAIL], or ") and red[0] is None and red[1] == ""
    assert pii.redact(both, model).columns == both.columns
    assert pii.find(docs(spark, []), pii.fit(docs(spark, []))).count() == 0
    assert pii.fit(docs(spark, ["no digits here"])).model is None


def test_open_look_alikes_are_added(spark):
    found = {"joe (at) site (dot) example (dot) org": "email", "ann.lee [at] mail.example.net": "email", "tel 212-555-0199": "phone", "(312) 555 0142": "phone", "call 646 555 0117": "phone", "card 3782 822463 10005": "card"}
    clean = ["on 2024-05-17 12.30", "order 12345678", "card 3782 822463 10006", "version 300.1.2.3", "ab12345678cd", "cost (at) 12.50"]
    around = "some words stand here, %s and more words follow."
    rows = [around % s for s in [*found, *clean]]
    big = spark.read.parquet(f"{SF.replace('0.001', '0.01')}/documents.parquet")
    for model in (pii.fit(big), pii.fit(docs(spark, rows))):
        got = {r.doc_id: r.spans for r in pii.find(docs(spark, rows), model).collect()}
        for i, s in enumerate([*found, *clean]):
            spans = [x.split(":") for x in got[i].split(",") if x]
            if s in found:
                kind, a, b = spans[0]
                assert len(spans) == 1 and kind == found[s] and s.endswith(rows[i][int(a) : int(b)]) and int(b) == 23 + len(s), (s, spans)
            else:
                assert not spans, (s, spans)
    red = {r.doc_id: r.text for r in pii.redact(docs(spark, rows), model).collect()}
    assert red[0] == around % "[EMAIL]" and red[2] == around % "tel [PHONE]" and red[len(found)] == rows[len(found)]


def test_boosting_learns_and_is_calibrated():
    rng = np.random.default_rng(0)
    x = rng.integers(0, 32, (4000, 6))
    y = ((x[:, 0] > 15) ^ (x[:, 1] > 20)).astype(int)
    m = Boosted().fit(x[:3000], y[:3000]).calibrate(x[3000:], y[3000:])
    assert ((m.score(x[3000:]) > 0.5) == y[3000:]).mean() > 0.95


def labelled(spark, rows):
    return spark.createDataFrame(rows, T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("toxic", T.IntegerType()), T.StructField("text", T.StringType())]))


def test_neighbours_are_exact_and_scores_separate(spark):
    rng = np.random.default_rng(2)
    words = [f"w{i}" for i in range(200)]
    rows = []
    for i in range(400):
        w = list(rng.choice(words, 30))
        if i % 5 == 0:
            w[3:3] = ["nasty", "vile"][: 1 + i % 2]
        rows.append((" ".join(w).encode(), int(i % 5 == 0), i))
    m = toxicity.Neighbours(rows, block=16)
    dense = np.zeros((400, len(m.vocab)))
    for d, (t, _, _) in enumerate(rows):
        ts, ws = m.vector(toxicity.terms(t))
        dense[d, ts] = ws
    for d in range(0, 400, 7):
        ts, ws = m.vector(toxicity.terms(rows[d][0]))
        if not len(ts):
            continue
        ids, sims = m.nearest(ts, ws)
        want = np.sort(np.round(dense @ dense[d], 9))[::-1][: m.k]
        assert np.allclose(np.sort(sims)[::-1], want[want > 0])
    assert m.score(b"you are NASTY and vile")[0] > 0.5 > m.score(b"w1 w2 w3")[0]


def test_texts_searched_together_are_exact_and_skip_blocks(spark, monkeypatch):
    """Groups of any size give what a full scan of each text gives, ties included, and read only the blocks they need."""
    rng = np.random.default_rng(5)
    rows = []
    for i in range(700):
        w = list(rng.choice([f"often{j}" for j in range(40)], 12)) + list(rng.choice([f"seldom{j}" for j in range(900)], 6))
        rows.append((" ".join(w + [f"topic{i // 16}"] * 4 + ["vile"] * (i % 9 == 0)).encode(), int(i % 9 == 0), i))
    rows[5] = rows[4][:1] + rows[5][1:]
    m = toxicity.Neighbours(rows, block=16)
    asked = [t for t, _, _ in rows[::3]] + [b"", b"unknown only", b"VILE", b"topic3 topic3", b"often1", b"seldom1 often2 " * 500]
    dense = np.zeros((700, len(m.vocab)))
    for d, (t, _, _) in enumerate(rows):
        ts, ws = m.vector(toxicity.terms(t))
        dense[d, ts] = ws
    want = []
    for t in asked:
        ts, ws = m.vector(toxicity.terms(t))
        sims = np.round(dense[:, ts] @ ws, 12)
        top = [d for d in np.lexsort((np.arange(700), -sims))[: m.k].tolist() if sims[d] > 0]
        want.append((top, sims[top]))
    posts, entries = [], toxicity._entries

    def counted(starts, ts):
        out = entries(starts, ts)
        if starts is m.posts:
            posts.append(len(out[0]))
        return out

    monkeypatch.setattr(toxicity, "_entries", counted)
    first = None
    for group, size, reads in ((128, 1 << 22, 1 << 18), (1, 1 << 22, 1 << 18), (7, 1 << 22, 50), (128, 40, 1)):
        for name, value in (("GROUP", group), ("GROUP_BYTES", size), ("READS", reads)):
            monkeypatch.setattr(toxicity, name, value)
        got = m.scores(asked)
        first = first or got
        assert len(got) == len(asked)
        for (score, ids, sims), (top, cosines), (same, _, _) in zip(got, want, first):
            assert ids == top and np.allclose(sims, cosines, atol=1e-11) and abs(score - same) < 1e-9
    near = m.vector(toxicity.terms(rows[40][0]))
    posts.clear()
    m.nearest(*near)
    narrow = near[0][near[0] >= m.wide]
    assert 0 < sum(posts) < int((dense[:, narrow] > 0).sum()) and m.wide >= 40
    assert got[-6][1:] == ([], []) == got[-5][1:] and got[-6][0] == got[-5][0] == m.void
    assert m.scores([]) == [] and 40 not in m.nearest(*near, without=40)[0]


def test_every_word_of_the_examples_is_searched(spark):
    rng = np.random.default_rng(3)
    rows = []
    for i in range(600):
        w = list(rng.choice([f"w{j}" for j in range(200)], 30))
        w += [f"slur{i // 20}", f"odd{i}"] if i % 10 == 0 else []
        rows.append((i, int(i % 10 == 0), " ".join(w)))
    frame = labelled(spark, rows)
    model = toxicity.fit(frame, frame)
    used = {i for i, _, _ in rows if toxicity.fold_of(i) != 0}
    assert set(model.vocab) == {w for i, _, t in rows if i in used for w in toxicity.terms(t.encode())}
    twice = [k for k in range(30) if {20 * k, 20 * k + 10} <= used]
    for k in twice:
        score, ids, _ = model.score(f"slur{k}".encode())
        assert sorted(ids) == [20 * k, 20 * k + 10] and score > 0.5
    clean = model.score(b"w1 w2 w3 w4")
    assert len(clean[1]) == model.k and clean[0] < 0.5
    assert model.score(b"nothing shared") == (model.void, [], [])
    often, seldom = (toxicity.Neighbours([(t.encode(), y, i) for i, y, t in rows], {b"w1": d}, 10_000) for d in (5000, 50))
    assert often.idf[often.vocab[b"w1"]] < seldom.idf[seldom.vocab[b"w1"]] * 0.6
    counts = toxicity.document_counts(frame, [b"slur0", b"w1", b"none"])
    assert counts == {b"slur0": 2, b"w1": sum("w1" in t.split() for _, _, t in rows)}


def test_held_out_accuracy_and_edges(spark):
    d, lab = (spark.read.parquet(f"{SF.replace('0.001', '0.01')}/{t}.parquet") for t in ("documents", "labels"))
    model = toxicity.fit(d, lab)
    got = toxicity.scores(d, model).join(lab, "doc_id").where("held_out").collect()
    assert np.mean([r.predicted == r.toxic for r in got]) > 0.93
    rows = toxicity.scores(docs(spark, ODD), model).collect()
    assert len(rows) == len(ODD) and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in rows)
    none = toxicity.fit(d, lab.limit(0))
    assert {r.score for r in toxicity.scores(docs(spark, ODD), none).collect()} == {0.0}


PAGE = '<html><head><title>T</title><style>p{a:b}</style></head><body><header><h1>Site</h1></header><nav><a href=/>Home</a></nav>%s<aside>Side, words.</aside><form><label>Name</label></form><script>if (a < b) "</p>"</script><footer>f</footer></body></html>'


@pytest.mark.parametrize("body, want", [
    ("<article><h1>Title</h1><p>One&nbsp;two &lt;x&gt;, three.<p>Four <b>fi</b>ve<br>six, seven.</article>", "Title One two <x>, three. Four five six, seven."),
    ('<div class="post"><h2>Head</h2><p>A long paragraph, with commas, and words.</p><p>Short.</p></div><div class="comments"><p>I really like this post, a lot, and say so, at length, here.</p></div>', "Head A long paragraph, with commas, and words. Short."),
    ('<main><p>Body text, long enough, it is.</p><div id="cookie-notice">We use cookies.</div><ul><li>a<li>b</ul></main>', "Body text, long enough, it is. a b"),
])
def test_main_text(body, want):
    assert extract.main_text(PAGE % body) == want


def test_ratios_choose_the_blocks():
    """Fused values against their definition, the threshold's effect, and link lists and comments inside an article."""
    paths, lengths, marks, linked, doubted = [1, 2, 2, 3], [10, 40, 60, 8], [0, 3, 5, 0], [0, 0, 0, 8], [False, False, False, True]
    length, commas = [10, 50, 50, 8], [0, 4, 4, 0]
    g = [math.exp(-d * d / 2) for d in range(3)]
    smooth = lambda v, i: sum(g[abs(i - j)] * v[j] for j in range(4) if abs(i - j) < 3) / sum(g[abs(i - j)] for j in range(4) if abs(i - j) < 3)
    want = [smooth(length, i) * (1 + smooth(commas, i)) * (0 if i == 3 else 1) for i in range(4)]
    fused = extract.fused_ratios(paths, lengths, marks, linked, doubted)
    assert np.allclose(fused, want)
    value, t = extract.content_paths(paths, fused)
    assert np.isclose(value[2], (want[1] + want[2]) / 2) and np.isclose(t, min(np.mean(want), 0.5 * np.std(want)))
    page = PAGE % '<article><h1>Title</h1><p>Long text, with commas and such things. And more of it.</p><ul><li><a href=1>Buy now</a></li><li><a href=2>Links</a></li></ul><p>Second, too.</p><section class="comments"><p>I think, that this is a very long comment, really. It goes on, with many a comma, and stops.</p></section></article>'
    plain = "Title Long text, with commas and such things. And more of it. Second, too."
    assert extract.main_text(page) == plain
    every = extract.main_text(page, strictness=0)
    assert "Buy now Links" in every and "very long comment" in every and every != plain and plain != extract.main_text(page, penalty=1)
    box = '<div class="content with-sidebar"><p>Long text, with commas and such things.</p></div><div class="sidebar">Side, words here.</div>'
    assert extract.main_text(PAGE % box) == "Long text, with commas and such things."


def test_reading_is_linear():
    began = time.time()
    for page in ("<p>Hi.</p><a " + "b" * 200_000 + '" x>z', "<a x='" * 20_000, "<div>" * 50_000 + "x" + "</span>" * 50_000, "<b>" * 30_000 + "<p>x" * 30_000):
        extract.main_text(page)
    assert time.time() - began < 20


def test_pages_odd_rows(spark):
    rows = [(1, "u", None), (2, None, ""), (3, "u", "plain &amp; text"), (4, "u", "<p>" * 3000 + "deep"), (5, "u", "<" * 2000), (None, "u", "<p>a</p>")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = {r.page_id: r for r in extract.extract(pages).collect()}
    assert len(got) == 6 and got[1].text == "" == got[2].text and got[3].text == "plain & text" and got[4].text == "deep"
    assert all(r.n_chars == len(r.text) for r in got.values()) and extract.extract(pages.limit(0)).count() == 0
