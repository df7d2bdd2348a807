"""Bounded-space online best-fit packing of tokenised documents into fixed-length sequences.

A document is its byte-level ids and then id 0. A longer one than a sequence is cut into full pieces
with the rest first. Each task packs what it reads: at most ``open_bins`` sequences are open; they are
keyed by free space, and a bitset over free spaces finds the tightest fit in one step; when all are
open and nothing fits, the fullest closes. Pieces pass through a window of ``window`` pieces that is
placed longest first, which keeps memory bounded and leaves few gaps. Texts are never shuffled; a task's
sequences depend on its rows alone, and sequence numbers carry the task's number. The pieces' numbers are
written once; the pieces of sequences less than ``LOOSE`` full are then placed anew by the same rule, in
groups of about ``window`` pieces, so that many small tasks cost hardly more sequences than few large ones.

Null and empty texts are the single id 0; repeated rows are packed each; special strings in a text
become their own id, as the library takes them; other columns are ignored.
"""

from __future__ import annotations

import json
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import tiktoken
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import arrow_batch, ddl, durable, table, texts
from .tokencount import byte_symbols

LENGTH, OPEN_BINS, WINDOW = 2048, 4096, 1 << 15
PIECES = {"doc_id": pa.int64(), "piece": pa.int32(), "start": pa.int64(), "length": pa.int64(), "ids_crc32": pa.int64(), "sequence_id": pa.int64(), "offset": pa.int64()}
WITH_IDS = PIECES | {"ids": pa.list_(pa.int32())}
MOVES = {"sequence_id": pa.int64(), "offset": pa.int64(), "into": pa.int64(), "at": pa.int64()}
#: Sequences filled to at most this share are dissolved once all tasks are through.
LOOSE = 15 / 16
#: How the byte-level vocabulary splits text before merging (fixed by the vocabulary).
SPLIT = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
_loaded: dict[str, tiktoken.Encoding] = {}


def encoder(path: str) -> tiktoken.Encoding:
    """The byte-level vocabulary file as ranks: its ids are the order of its merges."""
    if path not in _loaded:
        spec = json.load(open(path, encoding="utf-8"))
        of = {s: b for b, s in enumerate(byte_symbols())}
        special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        ranks = {bytes(of[c] for c in s): i for s, i in spec["model"]["vocab"].items() if s not in special}
        _loaded[path] = tiktoken.Encoding("byte-level", pat_str=SPLIT, mergeable_ranks=ranks, special_tokens=special)
    return _loaded[path]


def token_ids(text: str, made: tiktoken.Encoding) -> list[int]:
    return made.encode(text, allowed_special="all")


class Packer:
    """Open sequences by free space. ``place`` gives a piece's sequence and offset."""

    def __init__(self, length: int = LENGTH, open_bins: int = OPEN_BINS, first: int = 0):
        self.length, self.room, self.next, self.n_open = length, open_bins, first, 0
        self.free = 0  # bit f: some open sequence has f free places
        self.bins: list[list[int]] = [[] for _ in range(length + 1)]

    def _take(self, f: int) -> int:
        b = self.bins[f].pop()
        self.n_open -= 1
        if not self.bins[f]:
            self.free &= ~(1 << f)
        return b

    def place(self, size: int) -> tuple[int, int]:
        fits = self.free >> size
        if fits:
            f = size + (fits & -fits).bit_length() - 1
            b = self._take(f)
        else:
            if self.n_open >= self.room:
                self._take((self.free & -self.free).bit_length() - 1)
            b, f = self.next, self.length
            self.next += 1
        if left := f - size:
            self.bins[left].append(b)
            self.free |= 1 << left
            self.n_open += 1
        return b, self.length - f


def cut(n: int, length: int = LENGTH) -> list[tuple[int, int]]:
    """(start, size) of the pieces of ``n`` ids; the rest comes first."""
    head = n % length or min(n, length)
    return [(0, head)] + [(s, length) for s in range(head, n, length)]


def packed(batches: Iterator[pa.RecordBatch], tokenizer: str, length: int, open_bins: int, window: int, with_ids: bool) -> Iterator[pa.RecordBatch]:
    made, shape = encoder(tokenizer), WITH_IDS if with_ids else PIECES
    bins, held = Packer(length, open_bins, TaskContext.get().partitionId() << 40), []

    def flush():
        held.sort(key=lambda r: (-r[3], r[0] is None, r[0] or 0, r[1]))
        rows = [(*r[:5], *bins.place(r[3]), *r[5:]) for r in held]
        held.clear()
        return arrow_batch(dict(zip(shape, map(list, zip(*rows)))), shape)

    for b in batches:
        for doc, text in zip(b.column(0).to_pylist(), texts(b)):
            ids = np.array([*token_ids(text.decode(), made), 0], dtype="<u4")
            for k, (start, size) in enumerate(cut(len(ids), length)):
                part = ids[start : start + size]
                held.append((doc, k, start, size, zlib.crc32(part.tobytes()), *([part.tolist()] if with_ids else [])))
        if len(held) >= window:
            yield flush()
    if held:
        yield flush()


def repacked(pieces: DataFrame, length: int, open_bins: int, window: int) -> DataFrame:
    """``pieces`` (a written table) with the pieces of loosely filled sequences placed anew; all others stay.

    New sequences have negative numbers. A single loose sequence stays as it is.
    """
    loose = pieces.groupBy("sequence_id").agg(F.sum("length").alias("used"), F.count("*").alias("n")).where(F.col("used") <= LOOSE * length)
    sequences, n = loose.agg(F.count("*"), F.sum("n")).first()
    if sequences < 2:
        return pieces
    groups = -(-n // window)

    def place(key: tuple, group: pa.Table) -> pa.Table:
        rows = sorted(zip(group["length"].to_pylist(), group["sequence_id"].to_pylist(), group["offset"].to_pylist()), key=lambda r: (-r[0], r[1], r[2]))
        bins, moves = Packer(length, open_bins), []
        for size, sequence, offset in rows:
            b, at = bins.place(size)
            moves.append((sequence, offset, -1 - b * groups - key[0].as_py(), at))
        return pa.Table.from_batches([arrow_batch(dict(zip(MOVES, map(list, zip(*moves)))), MOVES)])

    group = F.pmod(F.xxhash64("sequence_id"), F.lit(groups)).alias("group")
    dissolved = pieces.select("sequence_id", "offset", "length").join(loose.select("sequence_id"), "sequence_id", "left_semi")
    moves = durable(dissolved.groupBy(group).applyInArrow(place, ddl(MOVES)), "packing-moves")
    there = {"sequence_id": F.coalesce("into", "sequence_id").alias("sequence_id"), "offset": F.coalesce("at", "offset").alias("offset")}
    return pieces.join(moves, ["sequence_id", "offset"], "left").select(*(there.get(c, F.col(c)) for c in pieces.columns))


def pack(docs: DataFrame, tokenizer: str, length: int = LENGTH, open_bins: int = OPEN_BINS, window: int = WINDOW, with_ids: bool = False) -> DataFrame:
    """One row per piece; ``with_ids`` adds the ids themselves."""
    of_task = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").mapInArrow(lambda it: packed(it, tokenizer, length, open_bins, window, with_ids), ddl(WITH_IDS if with_ids else PIECES))
    return repacked(durable(of_task, "packing"), length, open_bins, window)


def fill(pieces: DataFrame, length: int = LENGTH) -> DataFrame:
    """Sequences used, the fewest that could hold all ids, and their ratio."""
    return pieces.agg(F.count_if(F.col("offset") == 0).alias("sequences"), F.ceil(F.sum("length") / length).alias("least")).withColumn("ratio", F.col("sequences") / F.col("least"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    from bitextforge import _tokenizer_assets

    return pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))
