"""Corpus-trained n-gram scores by deleted interpolation.

Training documents are those outside the held-out fold; a tenth of them is deleted from the counts that
the mixture weights are learned on. A token's probability mixes the maximum-likelihood estimates of every
order up to ``order`` and a uniform floor; the weights depend on a bucket of the frequency of the longest
context, and expectation-maximisation fits them to the deleted tokens, which are kept as a bounded
histogram of (bucket, estimates) cells. Scores use the counts of all training documents.

Documents are dealt once into chunks of about ``CHUNK`` bytes of text. Each chunk sends its distinct
n-grams with their training counts to buckets by fingerprint, and gets back the corpus counts in the same
order, so a frequent n-gram is one entry per chunk and no table of n-grams is broadcast or collected. The
number of chunks and buckets follows the counted bytes: what one task holds does not grow with the input,
and there are never more messages than n-grams. Totals and weights travel as rows of the same lazy plan,
in which the dealt documents are shuffled once and reused. N-grams are told apart by 64-bit fingerprints.

Null and empty texts are the end token alone; an empty table gives an empty result; repeated rows count
each; without deleted tokens the weights are equal; a null id belongs to training or not by the crc of
the empty text; other columns are ignored.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ASCII_LOWER, arrow_batch, ddl, table, text_bytes, texts, width
from .hashing import Words, groups, mix

ORDER, FOLDS, HELD_OUT, DELETED_SHARE = 2, 5, 1, 10
BUCKETS, BINS, STEP = 24, 128, 4.0  # context-frequency buckets; bins of 1/STEP octave for an estimate
ROUNDS = 60
#: Bytes of text of a chunk, and of the texts whose n-grams one bucket gathers.
CHUNK, GATHERED = 8 << 20, 8 << 20
_U = np.uint64
_START, _END = _U(0x243F6A8885A308D3), _U(0x13198A2E03707344)

ASKED = {"bucket": pa.int32(), "level": pa.int32(), "chunk": pa.int32(), "prints": pa.binary(), "rest": pa.binary(), "deleted": pa.binary()}
ANSWERED = {"chunk": pa.int32(), "level": pa.int32(), "bucket": pa.int32(), "counts": pa.binary(), "numbers": pa.list_(pa.float64())}
CELLS = {"cell": pa.int64(), "n": pa.int64()}
SCORES = {"doc_id": pa.int64(), "held_out": pa.bool_(), "n_tokens": pa.int64(), "n_known": pa.int64(), "train_tokens": pa.int64(), "base_score": pa.float64(), "score": pa.float64()}
_DDL_ANSWERED = "chunk int, level int, bucket int, counts binary, numbers array<double>"


def roles(ids: list) -> tuple[np.ndarray, np.ndarray]:
    """Held-out rows, and training rows that are deleted while weights are learned."""
    crc = np.array([zlib.crc32(b"" if i is None else str(i).encode()) for i in ids], np.int64)
    held = crc % FOLDS == HELD_OUT
    return held, ~held & (crc // FOLDS % DELETED_SHARE == 0)


class Part:
    """Tokens of some texts: per order the n-gram that ends at each token, whose it is, and where texts start."""

    def __init__(self, rows: list[bytes], order: int):
        w = Words(rows, ASCII_LOWER)
        self.sizes = w.counts + 1
        self.starts = np.concatenate([[0], np.cumsum(self.sizes)[:-1]])
        ends = np.cumsum(self.sizes) - 1
        tokens = np.empty(int(self.sizes.sum()), np.uint64)
        word = np.ones(len(tokens), bool)
        word[ends] = False
        tokens[word], tokens[ends] = w.hash, _END
        self.grams = [tokens]
        for k in range(2, order + 1):
            before = np.empty_like(tokens)
            before[1:] = self.grams[-1][:-1]
            before[self.starts] = _START
            self.grams.append(mix(before, tokens))


def _bucket(prints: np.ndarray, n: int) -> np.ndarray:
    return ((prints >> _U(32)) * _U(n) >> _U(32)).astype(np.int64)


def _squeeze(prints: np.ndarray) -> bytes:
    """Sorted fingerprints as their differences, byte plane by byte plane."""
    planes = np.diff(prints, prepend=_U(0)).astype("<u8").view(np.uint8).reshape(-1, 8).T
    return len(prints).to_bytes(4, "little") + pa.compress(planes.tobytes(), codec="zstd", asbytes=True)


def _spread(x: bytes) -> np.ndarray:
    n = int.from_bytes(x[:4], "little")
    planes = np.frombuffer(pa.decompress(x[4:], decompressed_size=8 * n, codec="zstd", asbytes=True), np.uint8)
    return np.cumsum(np.ascontiguousarray(planes.reshape(8, n).T).view("<u8").ravel(), dtype=np.uint64)


def _pack(x: np.ndarray) -> bytes:
    return pa.compress(x.astype("<u4").tobytes(), codec="zstd", asbytes=True)


def _unpack(x: bytes, n: int) -> np.ndarray:
    return np.frombuffer(pa.decompress(x, decompressed_size=4 * n, codec="zstd", asbytes=True), "<u4").astype(np.int64)


def ranked(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct values and, per entry, the place of its value among them."""
    order = np.argsort(x)
    y = x[order]
    new = np.empty(len(x), bool)
    new[:1] = True
    np.not_equal(y[1:], y[:-1], out=new[1:])
    at = np.empty(len(x), np.int64)
    at[order] = np.cumsum(new) - 1
    return y[new], at


class Chunk:
    """Texts of one chunk as one run of tokens: per order the distinct n-grams and each token's place among them."""

    def __init__(self, t: pa.Table, order: int, buckets: int, deleted_only: bool = False):
        self.ids, rows, self.buckets = [], [], buckets
        for b in t.to_batches():
            self.ids += b.column(b.schema.get_field_index("doc_id")).to_pylist()
            rows += texts(b)
        self.held, self.deleted = roles(self.ids)
        if deleted_only:
            rows = [r for r, d in zip(rows, self.deleted) if d]
            self.ids = [i for i, d in zip(self.ids, self.deleted) if d]
        parts = [Part(rows[a:b], order) for a, b in groups(rows)]
        none = np.zeros(0, np.int64)
        self.sizes = np.concatenate([p.sizes for p in parts]) if parts else none
        self.starts = np.cumsum(self.sizes) - self.sizes
        self.distinct, self.at = [], []
        for k in range(order):
            d, a = ranked(np.concatenate([p.grams[k] for p in parts]) if parts else np.zeros(0, np.uint64))
            self.distinct.append(d)
            self.at.append(a)
            for p in parts:
                p.grams[k] = None

    def _cut(self, k: int) -> list[tuple[int, int, int]]:
        """(bucket, from, to) of the distinct n-grams of an order."""
        which, at = np.unique(_bucket(self.distinct[k], self.buckets), return_index=True)
        return list(zip(which.tolist(), at.tolist(), np.append(at[1:], len(self.distinct[k])).tolist()))

    def ask(self, chunk: int) -> list[pa.RecordBatch]:
        """Per order and bucket the distinct n-grams with their training counts: in undeleted and in deleted texts."""
        role = np.repeat(np.where(self.held, 2, np.where(self.deleted, 1, 0)), self.sizes)
        out = []
        for k, g in enumerate(self.distinct):
            both = [np.bincount(self.at[k][role == r], minlength=len(g)) for r in (0, 1)]
            cut = self._cut(k)
            out.append(arrow_batch({
                "bucket": [c[0] for c in cut], "level": [k] * len(cut), "chunk": [chunk] * len(cut), "prints": [_squeeze(g[i:j]) for _, i, j in cut],
                "rest": [_pack(both[0][i:j]) for _, i, j in cut], "deleted": [_pack(both[1][i:j]) for _, i, j in cut],
            }, ASKED))
        return out

    def ask_deleted(self, chunk: int) -> list[pa.RecordBatch]:
        """The same n-grams' deleted texts alone, without counts: what the weights are learned on."""
        out = []
        for k, g in enumerate(self.distinct):
            cut = self._cut(k)
            out.append(arrow_batch({"bucket": [c[0] for c in cut], "level": [k + DELETED] * len(cut), "chunk": [chunk] * len(cut), "prints": [_squeeze(g[i:j]) for _, i, j in cut], "rest": [None] * len(cut), "deleted": [None] * len(cut)}, ASKED))
        return out

    def told(self, answers: pa.Table, shift: int) -> tuple[list[np.ndarray], dict[int, np.ndarray]]:
        """Corpus counts of the distinct n-grams of each order, and the plan's numbers."""
        got, numbers = {}, {}
        for lv, b, c, x in zip(*(answers.column(c).to_pylist() for c in ("level", "bucket", "counts", "numbers"))):
            if lv < 0:
                numbers[lv] = np.array(x)
            else:
                got[lv, b] = c
        counts = []
        for k, g in enumerate(self.distinct):
            n = np.zeros(len(g), np.int64)
            for b, i, j in self._cut(k):
                n[i:j] = _unpack(got[k + shift, b], j - i)
            counts.append(n)
        return counts, numbers


DELETED = 8  # added to the level of what deleted texts ask


def _merged(asked) -> tuple[np.ndarray, np.ndarray, np.ndarray, list, list]:
    """The bucket's distinct n-grams with their two corpus counts, and who asked what."""
    prints = [_spread(x) for x in asked.column("prints").to_pylist()]
    rests, gone = asked.column("rest").to_pylist(), asked.column("deleted").to_pylist()
    own = [i for i, x in enumerate(rests) if x is not None]
    keys = np.unique(np.concatenate([prints[i] for i in own])) if own else np.zeros(0, np.uint64)
    rest, deleted = np.zeros(len(keys), np.int64), np.zeros(len(keys), np.int64)
    for i in own:
        at = np.searchsorted(keys, prints[i])
        rest[at] += _unpack(rests[i], len(at))
        deleted[at] += _unpack(gone[i], len(at))
    return keys, rest, deleted, prints, own


def _answers(for_deleted: bool):
    """Replies to the deleted texts (undeleted counts) or to all texts (all training counts)."""

    def answer(asked):
        keys, rest, deleted, prints, own = _merged(asked)
        rows: dict[str, list] = {k: [] for k in ANSWERED}
        counts = rest if for_deleted else rest + deleted
        levels, chunks, buckets = (asked.column(c).to_pylist() for c in ("level", "chunk", "bucket"))
        for i in sorted(set(range(len(prints))) - set(own)) if for_deleted else own:
            for k, v in zip(ANSWERED, (chunks[i], levels[i], buckets[i], _pack(counts[np.searchsorted(keys, prints[i])]), None)):
                rows[k].append(v)
        return pa.Table.from_batches([arrow_batch(rows, ANSWERED)])

    return answer


def _totals(asked):
    """Tokens and distinct tokens of a bucket, over all training texts and over the undeleted ones."""
    _, rest, deleted, _, _ = _merged(asked)
    every = rest + deleted
    return pa.table({"numbers": pa.array([[float(every.sum()), float((every > 0).sum()), float(rest.sum()), float((rest > 0).sum())]], pa.list_(pa.float64()))})


def estimates(c: Chunk, counts: list[np.ndarray], total: float) -> tuple[np.ndarray, list[np.ndarray], np.ndarray]:
    """Context-frequency bucket of each token, its estimates by order (lowest first), and its own count."""
    end = np.searchsorted(c.distinct[0], _END)
    n_docs = counts[0][end]
    own = [n[a] for n, a in zip(counts, c.at)]
    out = [own[0] / max(total, 1.0)]
    context = np.full(len(own[0]), int(total))
    for k in range(1, len(own)):
        context = np.empty_like(own[k])
        context[1:] = own[k - 1][:-1]
        context[c.starts] = n_docs
        out.append(own[k] / np.maximum(context, 1))
    bucket = np.minimum(np.ceil(np.log2(context + 1.0)), BUCKETS - 1).astype(np.int64)
    return bucket, out, own[0]


def cells(bucket: np.ndarray, est) -> np.ndarray:
    """One number per (bucket, binned estimates); bin 0 is an estimate of zero."""
    code = bucket.copy()
    for e in est:
        with np.errstate(divide="ignore"):
            b = np.where(e > 0, np.clip(np.round(-np.log2(e) * STEP), 0, BINS - 2) + 1, 0)
        code = code * BINS + b.astype(np.int64)
    return code


def learn(cell: np.ndarray, n: np.ndarray, order: int, floor: float, rounds: int = ROUNDS) -> np.ndarray:
    """Weights (bucket, order + 1; the uniform floor first) by expectation-maximisation over histogram cells."""
    est = np.empty((order + 1, len(cell)))
    est[0] = floor
    code = cell.copy()
    for k in range(order, 0, -1):
        b = code % BINS
        est[k] = np.where(b > 0, 2.0 ** (-(b - 1) / STEP), 0.0)
        code //= BINS
    weights = np.full((BUCKETS, order + 1), 1.0 / (order + 1))
    if not len(cell):
        return weights
    for _ in range(rounds):
        share = weights[code].T * est
        share *= n / share.sum(axis=0)
        for k in range(order + 1):
            weights[:, k] = np.bincount(code, share[k], BUCKETS) + 0.01
        weights /= weights.sum(axis=1, keepdims=True)
    return weights


def scored(docs: DataFrame, order: int = ORDER, chunk_bytes: int = CHUNK, gathered: int = GATHERED) -> DataFrame:
    """Per document: fold, token counts, smoothed unigram score and interpolated score (log10)."""
    parts, size = width(docs.sparkSession), text_bytes(docs)
    chunks, buckets = 1 + size // chunk_bytes, 1 + size // gathered
    picked = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text"))
    dealt = picked.withColumn("chunk", F.pmod(F.xxhash64("doc_id", "text"), F.lit(chunks)).cast("int")).repartition(parts, "chunk")

    def ask(key, t):
        number = key[0].as_py()
        return pa.Table.from_batches(Chunk(t, order, buckets).ask(number) + Chunk(t, order, buckets, True).ask_deleted(number))

    def deleted_cells(key, t, answers):
        c = Chunk(t, order, buckets, True)
        counts, numbers = c.told(answers, DELETED)
        if not c.ids:
            return pa.table({k: pa.array([], v) for k, v in CELLS.items()})
        bucket, est, _ = estimates(c, counts, numbers[-1][2])
        cell, n = np.unique(cells(bucket, est), return_counts=True)
        return pa.table({"cell": pa.array(cell, pa.int64()), "n": pa.array(n, pa.int64())})

    def fit(t):
        cell, n = t.column("cell").to_numpy(), t.column("n").to_numpy()
        w = learn(cell[cell >= 0], n[cell >= 0], order, 1.0 / (n[cell < 0].sum() + 1.0))
        return pa.table({"numbers": pa.array([w.ravel().tolist()], pa.list_(pa.float64()))})

    def score(key, t, answers):
        c = Chunk(t, order, buckets)
        counts, numbers = c.told(answers, 0)
        total, types = numbers[-1][:2]
        weights = numbers[-2].reshape(BUCKETS, order + 1) if -2 in numbers else np.full((BUCKETS, order + 1), 1.0 / (order + 1))
        bucket, est, own = estimates(c, counts, total)
        prob = weights[:, 0][bucket] / (types + 1)
        for k in range(order):
            prob += weights[:, k + 1][bucket] * est[k]
        base = np.log10((own + 0.5) / (total + 0.5 * (types + 1)))
        by = lambda x: np.add.reduceat(x, c.starts).tolist()
        rows = dict(zip(SCORES, (c.ids, c.held.tolist(), c.sizes.tolist(), by((own > 0).astype(np.int64)), [int(total)] * len(c.ids), by(base), by(np.log10(prob)))))
        return pa.Table.from_batches([arrow_batch(rows, SCORES)])

    by = F.col("chunk")
    none = F.lit(None).cast("binary")
    to_all = F.explode(F.sequence(F.lit(0), F.lit(chunks - 1))).alias("chunk")
    asked = dealt.groupBy(by).applyInArrow(ask, ddl(ASKED)).withColumn("kind", F.col("level") % DELETED).repartition(parts, "bucket", "kind")
    to_deleted = asked.groupBy("bucket", "kind").applyInArrow(_answers(True), _DDL_ANSWERED)
    to_every = asked.groupBy("bucket", "kind").applyInArrow(_answers(False), _DDL_ANSWERED)
    sums = asked.where("kind = 0").groupBy("bucket", "kind").applyInArrow(_totals, "numbers array<double>")
    totals = sums.agg(F.array(*(F.coalesce(F.sum(F.col("numbers")[i]), F.lit(0.0)) for i in range(4))).alias("numbers"))
    total_rows = totals.select(to_all, F.lit(-1), F.lit(0), none, "numbers")
    cell = dealt.groupBy(by).cogroup(to_deleted.union(total_rows).groupBy(by)).applyInArrow(_only_filled(deleted_cells, CELLS), ddl(CELLS)).groupBy("cell").agg(F.sum("n").alias("n"))
    kinds = totals.select(F.lit(-1).cast("bigint"), F.col("numbers")[3].cast("bigint"))
    weights = cell.union(kinds).withColumn("one", F.lit(0)).groupBy("one").applyInArrow(fit, "numbers array<double>")
    every = to_every.union(total_rows).union(weights.select(to_all, F.lit(-2), F.lit(0), none, "numbers"))
    return dealt.groupBy(by).cogroup(every.groupBy(by)).applyInArrow(_only_filled(score, SCORES), ddl(SCORES))


def _only_filled(run, shape):
    """Chunks without documents get numbers too; they give no rows."""

    def guarded(key, t, answers):
        return run(key, t, answers) if t.num_rows else pa.table({k: pa.array([], v) for k, v in shape.items()})

    return guarded


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scored(table(spark, sf_dir, "documents"))
