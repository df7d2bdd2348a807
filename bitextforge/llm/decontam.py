"""Benchmark decontamination: one Aho-Corasick automaton over the normalised windows of all items.

Normalised text: A-Z lower-cased, every other ASCII character that is not a letter or digit a
separator, words joined by one blank. A window is ``n`` consecutive words of an item; an item of
fewer words (but not none) is one window. The automaton reads each document once, and the ends it
reports are mapped back to word numbers and, for spans, to code points of the original text.

Null texts have no words; empty benchmarks hit nothing; equal windows of several items count for
each of them; items without an id count as one and are left out of the digest of ids; extra columns of either table are ignored. The items are broadcast in blocks of
``block_bytes`` at most; a larger benchmark takes more blocks, scanned one after another over the same
row, which carries what was hit so far: one row comes back per row, whatever its id.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ASCII_LOWER, arrow_batch, ddl, sha, table, texts

WINDOW = 10
BLOCK_BYTES = 32 << 20
#: A-Z to a-z; separators to blanks; everything else as it is.
NORMAL = bytes(b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else b + 32 if 65 <= b <= 90 else 32 for b in range(256))
_WORD = re.compile(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
_built: dict[bytes, object] = {}

FOUND = {"doc_id": pa.int64(), "n_words": pa.int64(), "hits": pa.list_(pa.int32()), "items": pa.list_(pa.int32()), "spans": pa.list_(pa.int32())}


def windows(text: bytes, n: int = WINDOW) -> list[bytes]:
    words = text.translate(NORMAL).split()
    if not words:
        return []
    return [b" ".join(words[i : i + n]) for i in range(max(1, len(words) - n + 1))]


def automaton(items: list[bytes], n: int):
    """Built once per worker and set of items; a pattern's value is its length and the items that have it."""
    told = hashlib.sha256(b"%d" % n)
    for t in items:
        told.update(b" %d:" % len(t) + t)
    key = told.digest()
    if key not in _built:
        owners: dict[bytes, set[int]] = {}
        for k, text in enumerate(items):
            for w in windows(text, n):
                owners.setdefault(w, set()).add(k)
        auto = ahocorasick.Automaton()
        for w, who in owners.items():
            padded = f" {w.decode('latin-1')} "
            auto.add_word(padded, (len(padded), tuple(who)))
        if owners:
            auto.make_automaton()
        _built.clear()
        _built[key] = auto if owners else None
    return _built[key]


def _spans(text: bytes, marked: np.ndarray) -> list[int]:
    """Start and end, in code points of ``text``, of each run of marked words."""
    at = [(m.start(), m.end()) for m in _WORD.finditer(text.translate(ASCII_LOWER))]
    edges = np.flatnonzero(np.diff(np.concatenate([[0], marked.astype(np.int8), [0]])))
    out: list[int] = []
    for a, b in edges.reshape(-1, 2):
        out += [len(text[: at[a][0]].decode()), len(text[: at[b - 1][1]].decode())]
    return out


def scan(batches: Iterator[pa.RecordBatch], items: list[bytes], first: int, n: int) -> Iterator[pa.RecordBatch]:
    """Hits per row; batches that carry ``hits`` and ``items`` of earlier blocks get theirs added."""
    auto = automaton(items, n)
    for batch in batches:
        rows: dict[str, list] = {k: [] for k in FOUND}
        rows["doc_id"] = batch.column(0)
        before = [batch.column(batch.schema.get_field_index(k)).to_pylist() for k in ("hits", "items")] if "hits" in batch.schema.names else None
        for at, text in enumerate(texts(batch)):
            words = text.translate(NORMAL).split()
            hits, owners, spans = (before[0][at], before[1][at], ()) if before else ((), (), ())
            marked = np.zeros(len(words), bool)
            marked[np.array(hits, int)] = True
            if auto is not None and words:
                flat = b" %b " % b" ".join(words)
                found = list(auto.iter(flat.decode("latin-1")))
                if found:
                    blanks = np.flatnonzero(np.frombuffer(flat, np.uint8) == 32)
                    ends = np.array([e for e, _ in found])
                    starts = ends + 1 - np.array([v[0] for _, v in found])
                    marks = np.zeros(len(words) + 1, np.int32)
                    np.add.at(marks, np.searchsorted(blanks, starts), 1)
                    np.add.at(marks, np.searchsorted(blanks, ends), -1)
                    marked |= np.cumsum(marks)[:-1] > 0
                    hits = np.flatnonzero(marked).tolist()
                    owners = sorted({*owners, *(first + k for _, v in found for k in v[1])})
            if len(hits):
                spans = _spans(text, marked)
            for k, v in zip(("n_words", "hits", "items", "spans"), (len(words), hits, owners, spans)):
                rows[k].append(v)
        yield arrow_batch(rows, FOUND)


def _carry(batches: Iterator[pa.RecordBatch], items: list[bytes], first: int, n: int) -> Iterator[pa.RecordBatch]:
    """``scan`` with the text kept for the next block."""
    for batch in batches:
        for out in scan(iter([batch]), items, first, n):
            yield pa.RecordBatch.from_arrays([out.column(0), batch.column(batch.schema.get_field_index("text")).cast(pa.string()), out.column(2), out.column(3)], names=["doc_id", "text", "hits", "items"])


def blocks_of(items: list[bytes], block_bytes: int) -> list[list[bytes]]:
    """The items in order, in runs of at most ``block_bytes`` (one item at least)."""
    blocks: list[list[bytes]] = [[]]
    size = 0
    for t in items:
        if blocks[-1] and size + len(t) > block_bytes:
            blocks.append([])
            size = 0
        blocks[-1].append(t)
        size += len(t)
    return blocks


def find(docs: DataFrame, benchmark: DataFrame, n: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> tuple[DataFrame, list]:
    """Per document: word count, hit word numbers, item numbers, spans in the text; and the item ids by number."""
    rows = [r for r in benchmark.select("item_id", "text").orderBy("item_id", "text").toLocalIterator() if r[1]]
    ids = [r[0] for r in rows]
    blocks = blocks_of([r[1].encode() for r in rows], block_bytes)
    docs = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text"))
    first = 0
    for k, block in enumerate(blocks):
        shared, last = docs.sparkSession.sparkContext.broadcast(block), k == len(blocks) - 1
        docs = docs.mapInArrow(lambda it, b=shared, f=first, step=scan if last else _carry: step(it, b.value, f, n), ddl(FOUND) if last else "doc_id bigint, text string, hits array<int>, items array<int>")
        first += len(block)
    return docs, ids


DIGEST = {"doc_id": pa.int64(), "n_words": pa.int64(), "n_hit": pa.int64(), "n_items": pa.int64(), "items_sha256": pa.string(), "contaminated": pa.bool_()}


def digest(found: DataFrame, ids: list) -> DataFrame:
    names = found.sparkSession.sparkContext.broadcast([None if x is None else str(x) for x in ids])

    def run(batches):
        for b in batches:
            doc, words, hits, items = (b.column(i) for i in range(4))
            owners = [{names.value[k] for k in x} for x in items.to_pylist()]
            hit = [len(x) for x in hits.to_pylist()]
            yield arrow_batch({"doc_id": doc, "n_words": words, "n_hit": hit, "n_items": [len(x) for x in owners], "items_sha256": [sha(",".join(sorted(x - {None})).encode()) for x in owners], "contaminated": [h > 0 for h in hit]}, DIGEST)

    return found.select("doc_id", "n_words", "hits", "items").mapInArrow(run, ddl(DIGEST))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digest(*find(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")))


def clean(docs: DataFrame, benchmark: DataFrame, n: int = WINDOW, max_share: float = 0.0) -> DataFrame:
    """The documents of which at most ``max_share`` of the words is hit; columns and repeated rows stay as they are.

    The verdict is taken row by row in one pass, so neither ids nor their uniqueness matter.
    """
    rows = [r[0].encode() for r in benchmark.select("text").toLocalIterator() if r[0]]
    for block in blocks_of(rows, BLOCK_BYTES):
        shared = docs.sparkSession.sparkContext.broadcast(block)

        def keep(batches, shared=shared):
            for b in batches:
                at = b.schema.get_field_index("text")
                small = pa.RecordBatch.from_arrays([pa.nulls(b.num_rows, pa.int64()), b.column(at)], names=["doc_id", "text"])
                for found in scan(iter([small]), shared.value, 0, n):
                    hits = [len(x) for x in found.column(2).to_pylist()]
                    yield b.filter(pa.array([h <= max_share * w for h, w in zip(hits, found.column(1).to_pylist())], pa.bool_()))

        docs = docs.mapInArrow(keep, docs.schema)
    return docs


SQL = r"""
with low as (select doc_id, translate(coalesce(text,''),'ABCDEFGHIJKLMNOPQRSTUVWXYZ','abcdefghijklmnopqrstuvwxyz') t from documents),
dw as (select doc_id, regexp_extract_all(t, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') w from low),
iw as (select item_id, regexp_extract_all(translate(coalesce(text,''),'ABCDEFGHIJKLMNOPQRSTUVWXYZ','abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') w from benchmark),
ig as (select distinct item_id, least(10, len(w)) k, array_to_string(w[i:i+least(10,len(w))-1], ' ') g
       from iw, unnest(range(1, greatest(2, len(w)-8))) u(i) where len(w) > 0),
ks as (select distinct k from ig),
dg as (select doc_id, k, i, array_to_string(w[i:i+k-1], ' ') g from dw, ks, unnest(range(1, len(w)-k+2)) u(i) where len(w) >= k),
m as (select doc_id, i, dg.k, item_id from dg join ig on dg.g = ig.g and dg.k = ig.k),
h as (select doc_id, count(distinct j) n from (select doc_id, unnest(range(i, i+k)) j from m) group by 1),
it as (select doc_id, count(*) n, string_agg(cast(item_id as varchar), ',' order by cast(item_id as varchar)) s from (select distinct doc_id, item_id from m) group by 1)
select dw.doc_id, cast(len(w) as bigint) n_words, cast(coalesce(h.n,0) as bigint) n_hit, cast(coalesce(it.n,0) as bigint) n_items,
 sha256(coalesce(s,'')) items_sha256, coalesce(h.n,0) > 0 contaminated
from dw left join h using (doc_id) left join it using (doc_id)
"""
