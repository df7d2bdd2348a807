"""Token counts by byte-pair merging with a heap of adjacent pairs over a linked list.

Each pre-token starts as its byte symbols; the pair of lowest rank (leftmost of equals) is popped
and joined until none is left, so the count is the symbols at the start minus the joins made and no
identifier is ever looked up. No merge crosses white space, so counts are kept per white-space
delimited word in a bounded table of each worker. Words beyond ASCII are normalised and split by the
library's own steps, as letter classes differ between character tables.

Null and empty texts count 0; special strings inside a text are one token each, as the library
takes them; a text without white space costs n log n in its length; other columns are ignored.
"""

from __future__ import annotations

import heapq
import json
from collections.abc import Iterator

import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from .common import arrow_batch, ddl, table, texts

LIMIT = 2048
CACHE = 1 << 18
COUNTS = {"doc_id": pa.int64(), "n_bytes": pa.int64(), "n_tokens": pa.int64(), "over_limit": pa.bool_()}
#: White space of the library's pattern engine; str.split also takes the separators 1C to 1F.
_SPACE = regex.compile("[\\t-\\r \\x85\\xa0\\u1680\\u2000-\\u200a\\u2028\\u2029\\u202f\\u205f\\u3000]+")
_ODD = regex.compile(r"[\x1c-\x1f]")
_loaded: dict[str, MergeCounter] = {}


def byte_symbols() -> list[str]:
    """The printable stand-in of each byte: printable Latin-1 stays, the rest follow from 256 on in order."""
    plain = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b <= 255]
    rest = iter(range(256, 512))
    return [chr(b) if b in set(plain) else chr(next(rest)) for b in range(256)]


def merge_count(symbols: list[str], ranks: dict[tuple[str, str], int]) -> int:
    """Number of symbols left once no adjacent pair has a rank."""
    n = len(symbols)
    if n < 2:
        return n
    symbols, after, before = list(symbols), list(range(1, n + 1)), list(range(-1, n - 1))
    heap = [(r, i, symbols[i], symbols[i + 1]) for i in range(n - 1) if (r := ranks.get((symbols[i], symbols[i + 1]))) is not None]
    heapq.heapify(heap)
    joins = 0
    while heap:
        _, i, a, b = heapq.heappop(heap)
        j = after[i] if symbols[i] else n
        if j >= n or symbols[i] != a or symbols[j] != b:
            continue  # one of the two has been joined since
        symbols[i], symbols[j] = a + b, ""
        after[i] = k = after[j]
        joins += 1
        if k < n:
            before[k] = i
            if (r := ranks.get((symbols[i], symbols[k]))) is not None:
                heapq.heappush(heap, (r, i, symbols[i], symbols[k]))
        if (h := before[i]) >= 0 and (r := ranks.get((symbols[h], symbols[i]))) is not None:
            heapq.heappush(heap, (r, h, symbols[h], symbols[i]))
    return n - joins


class MergeCounter(dict):
    """White-space delimited word to token count, filled on demand and emptied when full."""

    def __init__(self, path: str, room: int = CACHE):
        spec = json.load(open(path, encoding="utf-8"))
        self.ranks = {tuple(m if isinstance(m, list) else m.split(" ")): k for k, m in enumerate(spec["model"]["merges"])}
        self.end = spec["model"].get("end_of_word_suffix") or ""
        self.pattern = regex.compile(spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"])
        self.special = regex.compile("|".join(regex.escape(t["content"]) for t in spec["added_tokens"]) or r"(?!)")
        library = Tokenizer.from_file(path)
        self.normalise, self.split = library.normalizer.normalize_str, library.pre_tokenizer.pre_tokenize_str
        self.stand_in, self.room = byte_symbols(), room

    def __missing__(self, word: str) -> int:
        if word.isascii():
            pieces = [[self.stand_in[b] for b in piece.encode()] for piece in self.pattern.findall(word.lower())]
        else:
            pieces = [list(piece) for piece, _ in self.split(self.normalise(word))]
        total = 0
        for symbols in pieces:
            symbols[-1] += self.end
            total += merge_count(symbols, self.ranks)
        if len(self) >= self.room:
            self.clear()
        if len(word) <= 64:
            self[word] = total
        return total

    def count(self, text: str) -> int:
        if "<|" in text and (found := self.special.findall(text)):
            return len(found) + sum(self.count(t) for t in self.special.split(text))
        return sum(map(self.__getitem__, _SPACE.split(text) if _ODD.search(text) else text.split()))


def counter(path: str) -> MergeCounter:
    if path not in _loaded:
        _loaded[path] = MergeCounter(path)
    return _loaded[path]


def counts(docs: DataFrame, tokenizer: str, limit: int = LIMIT) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        made = counter(tokenizer)
        for b in batches:
            raw = texts(b)
            n = [made.count(t.decode()) for t in raw]
            yield arrow_batch({"doc_id": b.column(0), "n_bytes": [len(t) for t in raw], "n_tokens": n, "over_limit": [x > limit for x in n]}, COUNTS)

    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").mapInArrow(run, ddl(COUNTS))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    from bitextforge import _tokenizer_assets

    return counts(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))
