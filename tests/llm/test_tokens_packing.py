import random
import zlib
from collections import defaultdict

import numpy as np
from bitextforge import _tokenizer_assets as P
import pytest
from tokenizers import Tokenizer

from bitextforge.llm import packing, tokencount

from .helpers import ODD, SF, docs


@pytest.fixture(scope="module")
def corpus(spark):
    return [r[0] for r in spark.read.parquet(f"{SF}/documents.parquet").select("text").collect()] + ODD


def test_counts_equal_the_library(spark, corpus):
    lib = Tokenizer.from_file(P.path("word_bpe_49k.json"))
    want = [len(e.ids) for e in lib.encode_batch([t or "" for t in corpus], add_special_tokens=False)]
    got = {r.doc_id: r for r in tokencount.counts(docs(spark, corpus), P.path("word_bpe_49k.json")).collect()}
    assert [got[i].n_tokens for i in range(len(corpus))] == want
    assert all(got[i].n_bytes == len((t or "").encode()) and got[i].over_limit == (want[i] > 2048) for i, t in enumerate(corpus))


def test_random_characters_count_as_in_the_library():
    lib, made, rnd = Tokenizer.from_file(P.path("word_bpe_49k.json")), tokencount.counter(P.path("word_bpe_49k.json")), random.Random(5)
    odd = "ôՠ \u0558\u180e\u2028\x1c\x85\u0345\u0130ẞǅ"
    def one():
        top = rnd.choice([0x250, 0x600, 0x3000, 0x20000, 0x110000])
        c = chr(rnd.randrange(1, top))
        return rnd.choice(odd) if rnd.random() < 0.1 else " " if "\ud800" <= c <= "\udfff" else c
    for _ in range(6000):
        t = "".join(one() for _ in range(rnd.randrange(1, 30)))
        assert made.count(t) == len(lib.encode(t, add_special_tokens=False).ids), ascii(t)


def test_merges_against_plain_loop():
    ranks = {("a", "a"): 0, ("aa", "b"): 1, ("b", "c"): 2, ("aa", "aa"): 3}
    def plain(s):
        s = list(s)
        while pairs := [(ranks[p], i) for i, p in enumerate(zip(s, s[1:])) if p in ranks]:
            _, i = min(pairs)
            s[i : i + 2] = [s[i] + s[i + 1]]
        return len(s)
    import itertools
    for n in range(8):
        for w in itertools.product("abc", repeat=n):
            assert tokencount.merge_count(list(w), ranks) == plain(w)


def test_pieces_rebuild_the_library_ids(spark, corpus):
    lib = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    want = {i: [*lib.encode(t or "", add_special_tokens=False).ids, 0] for i, t in enumerate(corpus)}
    rows = packing.pack(docs(spark, corpus), P.path("byte_bpe_50k.json"), with_ids=True).collect()
    of, seqs = defaultdict(list), defaultdict(list)
    for r in rows:
        of[r.doc_id].append(r)
        seqs[r.sequence_id].append(r)
        assert r.length == len(r.ids) <= 2048 and r.ids_crc32 == zlib.crc32(np.array(r.ids, "<u4").tobytes())
    for i, ids in want.items():
        parts = sorted(of[i], key=lambda r: r.piece)
        assert [x for r in parts for x in r.ids] == ids and len(parts) == -(-len(ids) // 2048)
        assert [r.start for r in parts] == [sum(q.length for q in parts[:k]) for k in range(len(parts))]
    for parts in seqs.values():
        at = 0
        for r in sorted(parts, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 2048
    least = -(-sum(map(len, want.values())) // 2048)
    assert len(seqs) <= least * 1.1 + 4


def test_bounded_bins_close_the_fullest():
    p = packing.Packer(10, open_bins=2)
    assert [p.place(6), p.place(7), p.place(5), p.place(3), p.place(4)] == [(0, 0), (1, 0), (2, 0), (0, 6), (2, 5)]


def test_small_tasks_fill_each_others_sequences(spark, corpus):
    few = corpus[:400]
    rows = packing.pack(docs(spark, few).repartition(40), P.path("byte_bpe_50k.json")).collect()
    seqs = defaultdict(list)
    for r in rows:
        seqs[r.sequence_id].append(r)
    for parts in seqs.values():
        parts.sort(key=lambda r: r.offset)
        assert [r.offset for r in parts] == [sum(q.length for q in parts[:k]) for k in range(len(parts))]
        assert sum(r.length for r in parts) <= 2048
    least = -(-sum(r.length for r in rows) // 2048)
    assert len(rows) == sum(len(packing.cut(sum(r.length for r in rows if r.doc_id == i))) for i in {r.doc_id for r in rows})
    assert len(seqs) <= least * 1.04 + 2


def test_only_loose_sequences_are_placed_anew(spark):
    of = lambda rows: spark.createDataFrame(rows, "sequence_id long, length long, offset long")
    at = lambda df: {(r.sequence_id, r.length, r.offset) for r in df.collect()}
    full = [(1, 10, 0), (2, 4, 0)]
    assert at(packing.repacked(of(full), 10, 4, 8)) == set(full)
    assert at(packing.repacked(of([*full, (3, 2, 0), (3, 3, 2)]), 10, 4, 8)) == {(1, 10, 0), (-1, 4, 0), (-1, 3, 4), (-1, 2, 7)}
    assert at(packing.repacked(of([]), 10, 4, 8)) == set()


def test_empty_table(spark):
    none = docs(spark, [])
    assert packing.pack(none, P.path("byte_bpe_50k.json")).count() == 0
    assert tokencount.counts(none, P.path("word_bpe_49k.json")).count() == 0
