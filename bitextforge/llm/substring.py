"""Exact repeated-passage removal by level-wise doubling of repeated windows.

Level 1 looks at windows of half the target length. Of these only anchors travel: the smallest
fingerprint inside each target window, so equal target windows always send equal anchors and about one
position in ten is sent. Target windows whose anchor repeats are the candidates of the next level, where
the doubled window is compared by a 128-bit fingerprint; what repeats there too is removed, and no
candidate is left. Level 1 and level 2 start from different halves of each word's digest.

Documents are dealt once into chunks of about ``CHUNK`` bytes of text by hash of the row. Per level each
chunk sends, to buckets by fingerprint range, its sorted distinct fingerprints with a mark on those that
repeat inside it; a bucket answers each chunk with one bit per fingerprint. The number of chunks and
buckets follows the counted bytes, so what one task holds does not grow with the input, and there are
never more messages than fingerprints. Rows sent by a chunk for one hot passage are one fingerprint,
whatever the number of copies, and no text or position leaves its chunk. All levels are one lazy plan in
which the dealt documents are shuffled once and reused.

Null and empty texts have no words; repeated rows repeat each other; an empty table gives an empty
result; a null ``doc_id`` stays null; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import arrow_batch, ddl, sha, table, text_bytes, texts, width
from .hashing import Words, groups, sliding

LENGTH = 35
#: Bytes of text of a chunk, and of the texts whose fingerprints one bucket gathers.
CHUNK, GATHERED = 4 << 20, 16 << 20
_U = np.uint64
_TOP = _U(0xFFFFFFFFFFFFFFFF)
ASKED = {"bucket": pa.int32(), "chunk": pa.int32(), "level": pa.int32(), "prints": pa.binary(), "marks": pa.binary()}
ANSWERED = {"chunk": pa.int32(), "level": pa.int32(), "bucket": pa.int32(), "bits": pa.binary()}
REMOVED = {"doc_id": pa.int64(), "n_words": pa.int64(), "n_removed": pa.int64(), "kept_sha256": pa.string()}
WITH_TEXT = REMOVED | {"kept_text": pa.string()}


def _wide(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """128-bit fingerprints as 16 bytes, in the order of their first halves."""
    return np.stack([a, b], axis=1).astype(">u8").view("S16").ravel()


#: How the fingerprints of each level are stored.
KINDS = {1: np.dtype("<u8"), 2: np.dtype("S16")}


def _bucket(prints: np.ndarray, n: int) -> np.ndarray:
    if prints.dtype == KINDS[2]:
        prints = np.ascontiguousarray(prints).view(">u8").reshape(-1, 2)[:, 0].astype(np.uint64)
    return ((prints >> _U(32)) * _U(n) >> _U(32)).astype(np.int64)


def _ask(chunk: int, level: int, prints: np.ndarray, marks: np.ndarray, buckets: int) -> pa.RecordBatch:
    """Sorted distinct fingerprints cut at the bucket borders."""
    of = _bucket(prints, buckets)
    which, at = np.unique(of, return_index=True)
    ends = np.append(at[1:], len(prints))
    return arrow_batch({
        "bucket": which.astype(np.int32).tolist(), "chunk": [chunk] * len(which), "level": [level] * len(which),
        "prints": [prints[a:b].tobytes() for a, b in zip(at, ends)], "marks": [np.packbits(marks[a:b]).tobytes() for a, b in zip(at, ends)],
    }, ASKED)


def _answer(asked):
    """For every asking chunk, which of its fingerprints some other chunk sent too or it marked itself."""
    chunks, levels, bucket = (asked.column(c).to_pylist() for c in ("chunk", "level", "bucket"))
    sent = [np.frombuffer(x, KINDS[levels[0]]) for x in asked.column("prints").to_pylist()]
    marks = [np.unpackbits(np.frombuffer(m, np.uint8), count=len(s)).astype(bool) for m, s in zip(asked.column("marks").to_pylist(), sent)]
    every = np.sort(np.concatenate([*sent, *(s[m] for s, m in zip(sent, marks))]))
    twice = np.unique(every[1:][every[1:] == every[:-1]])
    bits = []
    for s in sent:
        at = np.searchsorted(twice, s)
        bits.append(np.packbits(twice[np.minimum(at, len(twice) - 1)] == s if len(twice) else np.zeros(len(s), bool)).tobytes())
    return pa.table({"chunk": pa.array(chunks, pa.int32()), "level": pa.array(levels, pa.int32()), "bucket": pa.array(bucket, pa.int32()), "bits": pa.array(bits, pa.binary())})


def _repeated(level: int, prints: np.ndarray, answers: pa.Table, buckets: int) -> np.ndarray:
    """The answered bits in the order of the chunk's own sorted distinct fingerprints."""
    got = {b: x for lv, b, x in zip(*(answers.column(c).to_pylist() for c in ("level", "bucket", "bits"))) if lv == level}
    of = _bucket(prints, buckets)
    which, at = np.unique(of, return_index=True)
    ends = np.append(at[1:], len(prints))
    out = np.zeros(len(prints), bool)
    for b, i, j in zip(which.tolist(), at, ends):
        out[i:j] = np.unpackbits(np.frombuffer(got[b], np.uint8), count=j - i).astype(bool)
    return out


class Chunk:
    """The texts of one chunk and, level by level, what is known of their windows."""

    def __init__(self, rows: list[bytes], length: int):
        self.length, self.half = length, (length + 1) // 2
        self.parts = [self._anchors(rows[a:b]) for a, b in groups(rows)]

    def _anchors(self, rows: list[bytes]):
        """Words, whether target windows stay in a text, smallest half window of each, positions of these and their fingerprints."""
        w = Words(rows)
        ok, h = w.inside(self.length), w.windows(self.half)
        if not ok.any():
            return w, ok, np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.uint64)
        reach = self.length - self.half + 1
        least = sliding(h, reach)
        pad = np.zeros(reach - 1, np.uint64)
        at = np.flatnonzero(sliding(np.concatenate([pad, np.where(ok, least, _U(0)), pad]), reach, np.maximum) == h)
        return w, ok, least, at, h[at]

    def first(self) -> tuple[np.ndarray, np.ndarray]:
        prints, n = np.unique(np.concatenate([np.zeros(0, np.uint64), *(p[4] for p in self.parts)]), return_counts=True)
        return prints, n > 1

    def narrow(self, prints: np.ndarray, repeated: np.ndarray) -> None:
        """Keeps, per part, the first words of the windows whose anchor repeats and the windows' fingerprints."""
        good = prints[repeated]
        self.candidates = []
        for w, ok, least, at, h in self.parts:
            where, wide = np.zeros(0, np.int64), np.zeros(0, KINDS[2])
            if len(h) and len(good):
                kept = good[np.minimum(np.searchsorted(good, h), len(good) - 1)] == h
                held = np.full(len(w.hash) - self.half + 1, _TOP)
                held[at[kept]] = h[kept]
                where = np.flatnonzero(ok & (sliding(held, self.length - self.half + 1) == least))
                if len(where):
                    wide = _wide(w.windows(self.length, other=True)[where], w.windows(self.length)[where])
            self.candidates.append((w, where, wide))

    def second(self) -> tuple[np.ndarray, np.ndarray]:
        p, n = np.unique(np.concatenate([np.zeros(0, KINDS[2]), *(c[2] for c in self.candidates)]), return_counts=True)
        return p, n > 1

    def removed(self, doubled: np.ndarray, repeated: np.ndarray):
        """Per text: flags of its words, true where a repeated target window covers them."""
        good = doubled[repeated]
        for w, where, x in self.candidates:
            cover = np.zeros(len(w.hash) + 1, np.int32)
            if len(good) and len(x):
                i = np.minimum(np.searchsorted(good, x), len(good) - 1)
                at = where[good[i] == x]
                np.add.at(cover, at, 1)
                np.add.at(cover, at + self.length, -1)
            cover = np.cumsum(cover)[:-1] > 0
            for first, n in zip(w.firsts.tolist(), w.counts.tolist()):
                yield cover[first : first + n]


def _rows(docs: pa.Table) -> tuple[list, list[bytes]]:
    ids, raw = [], []
    for b in docs.to_batches():
        ids += b.column(b.schema.get_field_index("doc_id")).to_pylist()
        raw += texts(b)
    return ids, raw


def repeats(docs: DataFrame, length: int = LENGTH, with_text: bool = False, chunk_bytes: int = CHUNK, gathered: int = GATHERED) -> DataFrame:
    """Per document: words, removed words, digest of the kept words; ``with_text`` adds the kept words themselves."""
    parts, size = width(docs.sparkSession), text_bytes(docs)
    chunks, buckets = 1 + size // chunk_bytes, 1 + size // gathered
    picked = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text"))
    dealt = picked.withColumn("chunk", F.pmod(F.xxhash64("doc_id", "text"), F.lit(chunks)).cast("int")).repartition(parts, "chunk")

    def ask_first(key, t):
        c = Chunk(_rows(t)[1], length)
        return pa.Table.from_batches([_ask(key[0].as_py(), 1, *c.first(), buckets)])

    def narrowed(raw, answers):
        c = Chunk(raw, length)
        prints, _ = c.first()
        c.narrow(prints, _repeated(1, prints, answers, buckets))
        return c

    def ask_second(key, t, answers):
        return pa.Table.from_batches([_ask(key[0].as_py(), 2, *narrowed(_rows(t)[1], answers).second(), buckets)])

    def finish(key, t, answers):
        ids, raw = _rows(t)
        c = narrowed(raw, answers)
        doubled, _ = c.second()
        out: dict[str, list] = {k: [] for k in (WITH_TEXT if with_text else REMOVED)}
        for i, text, gone in zip(ids, raw, c.removed(doubled, _repeated(2, doubled, answers, buckets))):
            words = text.split()
            n = int(gone.sum())
            kept = b" ".join(w for w, g in zip(words, gone.tolist()) if not g) if n else b" ".join(words)
            for k, v in zip(out, (i, len(words), n, sha(kept), kept.decode() if with_text else None)):
                out[k].append(v)
        shape = WITH_TEXT if with_text else REMOVED
        return pa.Table.from_batches([arrow_batch(out, shape)])

    by = F.col("chunk")
    asked = dealt.groupBy(by).applyInArrow(ask_first, ddl(ASKED))
    answered = asked.groupBy("bucket").applyInArrow(_answer, ddl(ANSWERED))
    again = dealt.groupBy(by).cogroup(answered.groupBy(by)).applyInArrow(ask_second, ddl(ASKED))
    both = answered.union(again.groupBy("bucket").applyInArrow(_answer, ddl(ANSWERED)))
    return dealt.groupBy(by).cogroup(both.groupBy(by)).applyInArrow(finish, ddl(WITH_TEXT if with_text else REMOVED))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats(table(spark, sf_dir, "documents"))


SQL = r"""
with d as (select doc_id, regexp_extract_all(coalesce(text,''), '[^\x20\x09-\x0D]+') w from documents),
g as (select doc_id, i, md5(array_to_string(w[i:i+34], ' ')) h from d, unnest(range(1, len(w)-33)) u(i) where len(w) >= 35),
r as (select doc_id, i from g where h in (select h from g group by 1 having count(*) > 1)),
c as (select distinct doc_id, j from (select doc_id, unnest(range(i, i+35)) j from r)),
k as (select d.doc_id, string_agg(w[j], ' ' order by j) t from d, unnest(range(1, len(w)+1)) u(j) where not exists (select 1 from c where c.doc_id = d.doc_id and c.j = u.j) group by 1),
n as (select doc_id, count(*) n from c group by 1)
select d.doc_id, cast(len(w) as bigint) n_words, cast(coalesce(n.n,0) as bigint) n_removed, sha256(coalesce(k.t,'')) kept_sha256
from d left join k using (doc_id) left join n using (doc_id)
"""
