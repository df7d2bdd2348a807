"""Personal data: wide generators propose spans, boosted trees weigh format and context, a threshold decides.

Four kinds: e-mail address, IPv4 address, payment card, phone number. The base rules (fixed patterns
with range, Luhn and digit-count tests) always stand. The generators also propose look-alikes: spelled
out addresses, numbers in groups, numbers without a country prefix. An open proposal is one that
overlaps no base span; only these are scored, so only these are learned from, as they are. No span
labels exist, so labels come from three places over a bounded sample of documents (``SAMPLE`` documents
by hash of id, ``MOST`` proposals): open twins of base spans in their place (an address spelled out, a
phone number without its plus), about ``PLANTS`` made-up spans and as many made-up look-alikes set into
the texts, and open proposals of the texts themselves where form and cues are plain (``weak``; the rest
is left out of the training). A quarter of the windows is held out; a kind's threshold is the lowest at
which the precision of its open proposals there is at least ``PRECISION``.

Null and empty texts have no spans; a table that is read whole and has no proposal trains
nothing and the base spans remain; repeated rows are read each; spans count code points, ends exclusive.
"""

from __future__ import annotations

import random
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .boosting import Boosted
from .common import arrow_batch, ddl, durable, sha, table, texts

KINDS = ("email", "ip", "card", "phone")
SAMPLE, MOST, PLANTS, PRECISION = 20_000, 40_000, 8_000, 0.98

#: Fixed patterns of the base rules. A digit run is entered at its start only, which changes no leftmost match.
EMAIL_LOCAL = re.compile(r"[A-Za-z0-9._%+-]+\Z")
EMAIL_HOST = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
IP = re.compile(r"(?<![0-9])[0-9]+(?:\.[0-9]+){3}")
CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")

#: High-recall generators.
SPELLED = re.compile(r"[A-Za-z0-9._%+-]{1,64} ?[(\[{<] ?(?:at|AT|@) ?[)\]}>] ?[A-Za-z0-9-]+(?: ?(?:\.|[(\[{<] ?(?:dot|DOT|\.) ?[)\]}>]) ?[A-Za-z0-9-]+)+")
NUMBER = re.compile(r"(?<![0-9])[+(]?[0-9](?:[ ().\-/]{0,3}[0-9]){6,}")
CUES = (("mail", "contact", "write"), ("ip", "host", "server", "address"), ("card", "visa", "pay", "account"), ("tel", "phone", "call", "mobile", "fax"))


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else (d * 2 - 9 if d > 4 else d * 2)
    return total % 10 == 0


def _digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def emails(t: str) -> list[tuple[int, int]]:
    out, last, at = [], 0, t.find("@")
    while at >= 0:
        if at >= last and (m := EMAIL_HOST.match(t, at)):
            a = at
            while a > last and t[a - 1] in LOCAL:
                a -= 1
            if a < at:
                out.append((a, m.end()))
                last = m.end()
        at = t.find("@", at + 1)
    return out


def base_spans(t: str) -> dict[str, list[tuple[int, int]]]:
    out: dict[str, list[tuple[int, int]]] = {"email": emails(t) if "@" in t else [], "ip": [], "card": [], "phone": []}
    if not _HAS_DIGITS.search(t):
        return out
    out["ip"] = [m.span() for m in IP.finditer(t) if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split("."))]
    out["card"] = [m.span() for m in CARD.finditer(t) if 16 <= len(d := _digits(m[0])) <= 19 and luhn(d)]
    if "+" in t:
        out["phone"] = [m.span() for m in PHONE.finditer(t) if 8 <= len(_digits(m[0])) <= 15]
    return out


_HAS_DIGITS = re.compile(r"[0-9][ ().0-9-]*[0-9]")
_MAYBE_SPELLED = re.compile(r"[(\[{<] ?(?:at|AT|@) ?[)\]}>]")


def proposals(t: str) -> list[tuple[str, int, int]]:
    """Wide, possibly overlapping candidates of each kind."""
    out = []
    if _MAYBE_SPELLED.search(t):
        out += [("email", *m.span()) for m in SPELLED.finditer(t)]
    if "@" in t:
        out += [("email", *s) for s in emails(t)]
    if _HAS_DIGITS.search(t):
        out += [("ip", *m.span()) for m in IP.finditer(t)]
        for m in NUMBER.finditer(t):
            n = len(_digits(m[0]))
            if n >= 13:
                out.append(("card", *m.span()))
            if 7 <= n <= 15:
                out.append(("phone", *m.span()))
    return out


def features(t: str, kind: str, a: int, b: int) -> list[int]:
    s = t[a:b]
    d = _digits(s)
    groups = re.findall(r"[0-9]+", s)
    left, right = t[max(0, a - 24) : a].lower(), t[b : b + 12]
    parts_ok = kind == "ip" and all(len(g) <= 3 and int(g) <= 255 for g in groups)
    cue = lambda words: any(w in left for w in words)
    edge = lambda c: 0 if not c else 1 if c.isspace() else 2 if c.isalpha() else 3 if c.isdigit() else 4
    return [
        KINDS.index(kind), min(len(d), 31),
        1 + int(kind == "card" and luhn(d)) if d else 0, 1 + int(s[:1] == "+"), 1 + int(parts_ok or ("@" in s and "." in s)),
        min(len(s), 31), min(len(groups), 31), min(max(map(len, groups), default=0), 31), min(len(groups[0]) if groups else 0, 31), min(len(groups[-1]) if groups else 0, 31),
        s.count(" "), s.count("-"), s.count("."), s.count("("), len(set(d)),
        edge(left[-1:]), edge(right[:1]), *(int(cue(c)) for c in CUES), int(s.count("/") > 0), int("version" in left or "v." in left),
    ]


def _open(t: str, taken: list[tuple[int, int]]) -> list[tuple[str, int, int]]:
    return [p for p in proposals(t) if not any(x < p[2] and p[1] < y for x, y in taken)]


_DATE = re.compile(r"(?:19|20)[0-9]{2}([-/.])[0-9]{1,2}\1[0-9]{1,2}(?![0-9])|[0-9]{1,2}([-/.])[0-9]{1,2}\2(?:19|20)[0-9]{2}(?![0-9])")
_LOCAL_NUMBER = re.compile(r"(?:1[ .-])?(?:\([0-9]{3}\) ?|[0-9]{3}[ .-])[0-9]{3}[ .-][0-9]{4}\Z")
_NAME_AT_END = re.compile(r"[A-Za-z]{2,}\Z")


def weak(t: str, kind: str, a: int, b: int) -> int | None:
    """What form and cues say of an open proposal: 1, 0, or None where they do not decide."""
    s, left = t[a:b], t[max(0, a - 24) : a].lower()
    if kind == "ip":
        return 0
    if kind == "email":
        return int(bool(_NAME_AT_END.search(s)))
    n, cued = len(_digits(s)), any(w in left for w in CUES[KINDS.index(kind)])
    if left[-1:].isalnum() or t[b : b + 1].isalnum() or "version" in left:
        return 0
    if kind == "card":
        return 0 if n > 19 or not luhn(_digits(s)) else 1 if cued else None
    if _DATE.match(s):
        return 0
    if cued or _LOCAL_NUMBER.match(s):
        return 1
    return 0 if s.isdigit() else None


def _number(rng: random.Random, shape: str) -> str:
    return "".join(rng.choice("0123456789") if c == "N" else rng.choice("23456789") if c == "D" else c for c in shape)


def _checked(rng: random.Random, shape: str, good: bool) -> str:
    """A number of that shape whose last digit makes the Luhn test pass or fail."""
    s = _number(rng, shape)[:-1]
    right = next(c for c in "0123456789" if luhn(_digits(s) + c))
    return s + (right if good else rng.choice([c for c in "0123456789" if c != right]))


def _spelled(rng: random.Random, local: str, names: list[str]) -> str:
    o, c = rng.choice(("()", "[]", "{}", "<>"))
    gap, case = rng.choice(("", " ")), rng.choice((str, str.upper))
    return gap.join((local, o + rng.choice((case("at"), case("at"), "@")) + c, rng.choice((".", gap + o + case("dot") + c + gap)).join(names)))


def _word(rng: random.Random, a: int, b: int) -> str:
    return "".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(rng.randint(a, b)))


PHONES = ("DNN-DNN-NNNN", "(DNN) DNN-NNNN", "DNN.DNN.NNNN", "DNN DNN NNNN", "1 DNN DNN NNNN", "1-DNN-DNN-NNNN", "0NN NNNN NNNN", "0NNN NNNNNN", "0NNN/NNNNNN", "0NN-NNNNNNN", "(0NN) NNNN NNNN", "00NN NN NNNNNN", "0N NN NN NN NN", "DNN NNN NNN")
CARDS = ("3NNN NNNNNN NNNNN", "3NNN-NNNNNN-NNNNN", "4NNN NNNN NNNNN", "4NNN.NNNN.NNNN.NNNN", "5NNN/NNNN/NNNN/NNNN")
RUNS = ("DNNNNNN", "DNNNNNNN", "DNNNNNNNNN", "DNNNNNNNNNNN", "DNNNNNNNNNNNNN")
DATES = ("20NN-0D-1N", "20NN/0D/2N", "19NN.1N.0D", "1N-0D-20NN", "2N/0D/19NN", "20NN-0D-1N 1N.2N", "19NN-0D-2N 1N")
OTHERS = ("978-N-NNN-NNNNN-N", "D.NNN.NNN", "DN.NNN.NNN", "19NN-19NN", "NN.NN.NNNN.NN")


def _plant(rng: random.Random) -> tuple[str, str, str]:
    """Kind (empty for a look-alike), the words before, and the span."""
    what = rng.randrange(8)
    if what < 2:
        return "email", rng.choice(("", "", "mail ", "contact: ")), _spelled(rng, _word(rng, 1, 9) + rng.choice(("", "." + _word(rng, 2, 6), str(rng.randrange(99)))), [_word(rng, 2, 9) for _ in range(rng.randint(1, 3))] + [_word(rng, 2, 4)])
    if what < 4:
        cue = rng.choice(("tel ", "tel. ", "phone: ", "call ", "mobile ", "fax "))
        return ("phone", cue, _number(rng, rng.choice(RUNS[1:4]))) if rng.random() < 0.15 else ("phone", rng.choice(("", cue)), _number(rng, rng.choice(PHONES)))
    if what == 4:
        cue = rng.choice(("card ", "visa: ", "card no. ", "pay by "))
        return ("card", cue, _checked(rng, "3" + "N" * 14, True)) if rng.random() < 0.3 else ("card", rng.choice(("", cue)), _checked(rng, rng.choice(CARDS), True))
    if what == 5:
        return "", rng.choice(("", "card ")), rng.choice((_checked(rng, rng.choice((*CARDS, "N" * 13, "N" * 16, "N" * 19)), False), "%016x%d%08x" % (rng.getrandbits(64), rng.randrange(10**8, 10**15), rng.getrandbits(32))))
    if what == 6:
        return "", rng.choice(("", "on ", "since ", "order ", "no. ", "version ")), _number(rng, rng.choice((*RUNS, *DATES, *DATES, *OTHERS)))
    return "", "", rng.choice((_spelled(rng, _word(rng, 2, 6), [_number(rng, "DN"), _number(rng, "NN")]), _number(rng, "4NN.DN.N.NN"), "version " + _number(rng, "DN.N.7NN.N")))


SEEN = {"kind": pa.string(), "label": pa.int32(), "features": pa.list_(pa.int32()), "key": pa.int64(), "real": pa.bool_()}


def _sample(batches: Iterator[pa.RecordBatch], plants: float = 1.0) -> Iterator[pa.RecordBatch]:
    """Labelled open proposals: the texts' own, twins of base spans, and about ``plants`` made-up pairs a text."""
    for batch in batches:
        rows: dict[str, list] = {k: [] for k in SEEN}

        def add(t: str, kind: str, a: int, b: int, label: int | None, real: bool, rows=rows) -> None:
            seen = t[max(0, a - 24) : b + 12]
            for k, v in zip(SEEN, (kind, -1 if label is None else label, features(t, kind, a, b), zlib.crc32(seen.encode()), real)):
                rows[k].append(v)

        def put(left: str, kind: str, span: str, right: str) -> None:
            t, a = left + span + right, len(left)
            b = a + len(span)
            for k, x, y in _open(t, sorted(s for v in base_spans(t).values() for s in v)):
                if x < b and a < y:
                    if k != kind:
                        add(t, k, x, y, 0, False)
                    elif abs(x - a) <= 1 and abs(y - b) <= 1:
                        add(t, k, x, y, 1, False)

        for raw in texts(batch):
            t = raw.decode()
            if not t:
                continue
            rng = random.Random(zlib.crc32(raw))
            base = base_spans(t)
            for p in _open(t, sorted(s for v in base.values() for s in v)):
                add(t, *p, weak(t, *p), True)
            for a, b in base["email"]:
                local, host = t[a:b].split("@")
                put(t[max(0, a - 64) : a], "email", _spelled(rng, local, host.split(".")), t[b : b + 32])
            for a, b in base["phone"]:
                if len(re.findall("[0-9]+", t[a:b])) > 1 or any(w in t[max(0, a - 24) : a].lower() for w in CUES[3]):
                    put(t[max(0, a - 64) : a], "phone", t[a + 1 : b], t[b : b + 32])
            blanks = [m.start() for m in re.finditer(" ", t[:20000])] or [len(t)]
            for _ in range(int(plants + rng.random())):
                at = rng.choice(blanks)
                for wanted in (True, False):
                    kind, cue, span = _plant(rng)
                    while bool(kind) != wanted:
                        kind, cue, span = _plant(rng)
                    put(t[max(0, at - 64) : at] + " " + cue, kind, span, rng.choice((" ", ", ", ". ", "\n")) + t[at + 1 : at + 32])
        yield arrow_batch(rows, SEEN)


class Redactor:
    """The fitted trees and a threshold by kind; without training rows nothing is added to the base spans."""

    def __init__(self, model: Boosted | None = None, thresholds: dict[str, float] | None = None):
        self.model, self.thresholds = model, thresholds or {}

    def spans(self, t: str) -> tuple[dict[str, list[tuple[int, int]]], dict[str, list[tuple[int, int]]]]:
        """Base spans, and base spans with the accepted proposals; both by kind and start."""
        base = base_spans(t)
        if self.model is None:
            return base, base
        taken = sorted(s for x in base.values() for s in x)
        open_ = _open(t, taken)
        if not open_:
            return base, base
        score = self.model.score(np.array([features(t, *p) for p in open_]))
        every = {k: list(v) for k, v in base.items()}
        for s, (kind, a, b) in sorted(zip(score.tolist(), open_), key=lambda x: (-x[0], x[1][1], x[1])):
            if s >= self.thresholds.get(kind, 2.0) and not any(x < b and a < y for x, y in taken):
                every[kind].append((a, b))
                taken.append((a, b))
        return base, {k: sorted(v) for k, v in every.items()}


def fit(docs: DataFrame, sample: int = SAMPLE, most: int = MOST, precision: float = PRECISION) -> Redactor:
    docs = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text"))
    total = docs.count()
    share = min(1.0, sample / max(1, total))
    picked = docs.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) < int(share * (1 << 20))).select("text") if share < 1 else docs.select("text")
    plants = PLANTS / max(1, min(sample, total))
    seen = durable(picked.mapInArrow(lambda it: _sample(it, plants), ddl(SEEN)), "pii")
    if share == 1 and seen.where("real").isEmpty():
        return Redactor()
    rows = seen.where("label >= 0").orderBy(F.xxhash64("key", "kind"), "features", "label").limit(most).collect()
    if not rows:
        return Redactor()
    kinds = np.array([r.kind for r in rows])
    x = np.array([r.features for r in rows])
    y = np.array([r.label for r in rows])
    held = np.array([r.key for r in rows]) % 4 == 3
    model = Boosted().fit(x[~held], y[~held])
    model.calibrate(x[held], y[held])
    score = model.score(x)
    return Redactor(model, {k: cut for k in KINDS if (cut := _threshold(score[held & (kinds == k)], y[held & (kinds == k)], precision)) is not None})


def _threshold(score: np.ndarray, truth: np.ndarray, precision: float) -> float | None:
    """The lowest score from 0.5 on whose proposals, ties included, are right at that precision."""
    rank = np.argsort(-score, kind="stable")
    score, truth = score[rank], truth[rank]
    ends = np.append(score[1:] < score[:-1], True) if len(score) else np.zeros(0, bool)
    good = ends & (np.cumsum(truth) / np.arange(1, len(score) + 1) >= precision) & (score >= 0.5)
    return float(score[np.flatnonzero(good)[-1]]) if good.any() else None


def _joined(spans: dict[str, list[tuple[int, int]]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k in KINDS for a, b in spans[k])


FOUND = {"doc_id": pa.int64(), "n_email": pa.int64(), "n_ip": pa.int64(), "n_card": pa.int64(), "n_phone": pa.int64(), "base_sha256": pa.string(), "spans": pa.string()}


def find(docs: DataFrame, redactor: Redactor) -> DataFrame:
    """Per document: base counts, digest of the base spans, all spans."""
    shared = docs.sparkSession.sparkContext.broadcast(redactor)

    def run(batches):
        for b in batches:
            both = [shared.value.spans(t.decode()) for t in texts(b)]
            yield arrow_batch({"doc_id": b.column(0)} | {f"n_{k}": [len(x[k]) for x, _ in both] for k in KINDS} | {"base_sha256": [sha(_joined(x).encode()) for x, _ in both], "spans": [_joined(y) for _, y in both]}, FOUND)

    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").mapInArrow(run, ddl(FOUND))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return find(docs, fit(docs))


def redact_text(t: str, redactor: Redactor) -> str:
    spans = sorted((a, b, k) for k, v in redactor.spans(t)[1].items() for a, b in v)
    out, at = [], 0
    for a, b, k in spans:
        if a >= at:
            out += [t[at:a], f"[{k.upper()}]"]
        at = max(at, b)
    return "".join(out) + t[at:] if out else t


def redact(docs: DataFrame, redactor: Redactor | None = None) -> DataFrame:
    """The documents with every span replaced by its kind in brackets; other columns and null texts stay as they are."""
    shared = docs.sparkSession.sparkContext.broadcast(redactor or fit(docs))

    def run(batches):
        for b in batches:
            at = b.schema.get_field_index("text")
            kind = b.schema.field(at).type
            yield b.set_column(at, b.schema.field(at), pa.array([None if t is None else redact_text(t, shared.value) for t in b.column(at).to_pylist()], kind))

    return docs.mapInArrow(run, docs.schema)
