"""Near-duplicate classes by MinHash bands, odd-sketch estimates and confirmation on full shingle sets.

Per document: the set of its distinct 5-word shingles, ``SAMPLES`` MinHash samples of it, band keys from
runs of samples, and an odd sketch: each shingle of a sample (those of smallest hashes; all of a short
text) flips one bit of a bitmap, so the population count of the XOR of two sketches gives the size of
the symmetric difference, precisely where similarity is high. Documents with equal sets are one node from
the start, numbered by one of its rows. Within a band bucket every node is compared with a head:
buckets are dealt over salts, each node meets the smallest of its salt and these meet the smallest of the
bucket. Heads and members are confirmed on the real words of their full sets, and confirmed links grow
components. Buckets that still hold several components compare, block against block, the nodes outside
the head's component with the rest by sketch alone, and every pair that may still join two components
is confirmed, best estimates first, until none is left untested. So no pair within a component is ever
expanded, and no link between components is left out.

The band settings miss a pair at exactly the least similarity with probability 5e-6. Null and empty
texts have no shingles and no links; a text shorter than a shingle is one shingle; repeated rows are
equal sets; several texts of one ``doc_id`` are nodes of their own; a null ``doc_id`` can join a class but
not name it; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import ASCII_LOWER, SALTS, arrow_batch, ddl, drop, durable, salted, slices, table, texts
from .hashing import exact_shingles, groups, shingles

WORDS, PERCENT = 5, 75
BANDS, ROWS = 32, 4
SAMPLES, BITS = BANDS * ROWS, 2048
BLOCK = 2048
#: Links that one task joins in memory (about 200 MB); beyond, the joining is distributed.
ONE_TASK = 1_000_000
#: A sample for a sketch holds up to about this many shingles: all of them, or those of smallest hashes at a halved rate.
FULL = 512
#: Estimates from samples below this similarity rule a pair out: six standard deviations under the least similarity.
FLOOR = 0.63
_U = np.uint64
_MULTIPLIERS = np.random.Generator(np.random.PCG64(77)).integers(1, 2**63, SAMPLES, dtype=np.uint64) * _U(2) + _U(1)

SIGNED = {"doc_id": pa.int64(), "body": pa.int64(), "n_shingles": pa.int64(), "set_a": pa.int64(), "set_b": pa.int64(), "bands": pa.list_(pa.int64()), "sketch": pa.binary()}


def level_of(size: np.ndarray) -> np.ndarray:
    """How often the sampling rate is halved for a set of this size."""
    return np.maximum(0, np.ceil(np.log2(np.maximum(size, 1) / FULL))).astype(np.int64)


def signatures(sets: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """MinHash samples (one row per non-empty set) and two odd sketches each.

    Shingles whose hash lies under the threshold of the set's level are folded: each flips one bit. The
    second sketch is that of the next level, so sets of similar size always share a level.
    """
    flat = np.concatenate(sets)
    sizes = np.array([len(s) for s in sets])
    starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    samples = np.empty((len(sets), SAMPLES), np.uint64)
    for k, m in enumerate(_MULTIPLIERS):
        samples[:, k] = np.minimum.reduceat(flat * m, starts)
    owner = np.repeat(np.arange(len(sets)), sizes)
    draw = (flat * _MULTIPLIERS[0]) >> _U(11)
    bit = ((flat * _MULTIPLIERS[1]) >> _U(53)).astype(np.int64)  # 11 bits
    out = []
    for more in (0, 1):
        rate = (level_of(sizes) + more)[owner]
        low = draw < (_U(1) << (_U(53) - rate.astype(np.uint64)))
        flips = np.bincount(owner[low] * BITS + bit[low], minlength=len(sets) * BITS).reshape(len(sets), BITS)
        out.append(np.packbits((flips & 1).astype(np.uint8), axis=1))
    return samples, np.concatenate(out, axis=1)


def band_keys(samples: np.ndarray) -> np.ndarray:
    runs = samples.reshape(len(samples), BANDS, ROWS)
    key = np.broadcast_to(np.arange(1, BANDS + 1, dtype=np.uint64), (len(samples), BANDS)).copy()
    for r in range(ROWS):
        key = (key ^ runs[:, :, r]) * _U(0x9E3779B97F4A7C15)
        key ^= key >> _U(32)
    return key.view(np.int64)


def estimate(odd: np.ndarray, sizes: np.ndarray, level: np.ndarray) -> np.ndarray:
    """Similarity from the differing sketch bits (their number gives the symmetric difference) and the sets' summed sizes."""
    apart = -BITS / 2 * np.log(np.maximum(1 - 2.0 * odd / BITS, 1e-9)) * 2.0**level
    return (sizes - apart) / (sizes + apart)


def similarity(bits: np.ndarray, size: np.ndarray, i: int, far: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Estimates of row i against rows ``far`` of two-level sketches, and whether each may be similar enough.

    Where all shingles are folded the differing bits are never more than the differing shingles, so their
    number bounds the similarity from above for certain; only samples need a floor with a margin.
    """
    own, other = level_of(size[i : i + 1])[0], level_of(size[far])
    level = np.maximum(own, other)
    half = bits.shape[1] // 2
    pick = lambda rows, lv: np.where((level > lv)[:, None], rows[:, half:], rows[:, :half])
    odd = np.bitwise_count(pick(bits[far], other) ^ pick(np.broadcast_to(bits[i], (len(far), bits.shape[1])), own)).sum(axis=1, dtype=np.int64)
    sizes = size[far] + size[i]
    est = estimate(odd, sizes, level)
    return est, np.where(level > 0, est >= FLOOR, 100 * (sizes - odd) >= PERCENT * (sizes + odd))


def _sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in slices(batches):
        raw, ids, bodies = texts(b), b.column(0).to_pylist(), b.column(1).to_pylist()
        for lo, hi in groups(raw, 1 << 20, 1 << 10):
            sets = shingles(raw[lo:hi], WORDS, ASCII_LOWER)
            full = [s for s in sets if len(s)]
            keys, sketches = [], np.zeros((0, BITS // 4), np.uint8)
            if full:
                samples, sketches = signatures(full)
                keys = band_keys(samples).tolist()
            rows: dict[str, list] = {k: [] for k in SIGNED}
            at = 0
            for i, body, s in zip(ids[lo:hi], bodies[lo:hi], sets):
                some = len(s) > 0
                one = (s.sum(), np.bitwise_xor.reduce(s * _U(0xD1342543DE82EF95) + (s >> _U(31)))) if some else (_U(0), _U(0))
                for k, v in zip(SIGNED, (i, body, len(s), int(one[0].view(np.int64)), int(one[1].view(np.int64)), keys[at] if some else [], sketches[at].tobytes() if some else b"")):
                    rows[k].append(v)
                at += some
            yield arrow_batch(rows, SIGNED)


PAIRS_OK = {"a": pa.int64(), "b": pa.int64()}


def _similar(x: np.ndarray, y: np.ndarray) -> bool:
    both = len(np.intersect1d(x, y, assume_unique=True))
    return both > 0 and 100 * both >= PERCENT * (len(x) + len(y) - both)


def _confirm(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows in order of head and salt, the head's own row (without ``a``) first; the last head's text is carried on."""
    carried = None
    for b in slices(batches, 1 << 20):
        heads, salts, members, raw = b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), texts(b)
        if members[0] is not None:
            heads, salts, members, raw = [carried[0], *heads], [carried[1], *salts], [None, *members], [carried[2], *raw]
        sets = exact_shingles(raw, WORDS, ASCII_LOWER)
        out: dict[str, list] = {"a": [], "b": []}
        for i, (head, member, own) in enumerate(zip(heads, members, sets)):
            if member is None:
                last = i
            elif _similar(sets[last], own):
                out["a"].append(member)
                out["b"].append(head)
        carried = heads[last], salts[last], raw[last]
        yield arrow_batch(out, PAIRS_OK)


def confirmed(pairs: DataFrame, bodies: DataFrame) -> DataFrame:
    """The pairs (a, b) whose full shingle sets are similar enough; ``bodies`` holds node and text of their ends.

    The text of ``b`` travels once to each salt's share of its pairs, however many those are.
    """
    dealt = pairs.select("a", "b", F.pmod(F.xxhash64("a"), F.lit(SALTS)).cast("int").alias("salt"))
    heads = dealt.select("b", "salt").distinct().join(bodies.select(F.col("node").alias("b"), "text"), "b").select("b", "salt", F.lit(None).cast("bigint").alias("a"), "text")
    members = dealt.join(bodies.select(F.col("node").alias("a"), "text"), "a").select("b", "salt", "a", "text")
    return heads.union(members).repartition("b", "salt").sortWithinPartitions("b", "salt", F.col("a").asc_nulls_first()).mapInArrow(_confirm, ddl(PAIRS_OK))


JOINED = {"node": pa.int64(), "component": pa.int64()}


def _join_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Union-find over all edges of one task; the root of a component is its smallest node."""
    root: dict[int, int] = {}

    def find(x: int) -> int:
        while (up := root.setdefault(x, x)) != x:
            root[x] = x = root[up]
        return x

    for b in batches:
        for u, v in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
            lo, hi = sorted((find(u), find(v)))
            root[hi] = lo
    ids = list(root)
    yield arrow_batch({"node": ids, "component": [find(x) for x in ids]}, JOINED)


def components(links: DataFrame, one_task: int = ONE_TASK, scratch: list[str] | None = None) -> DataFrame:
    """(node, component) of every linked node; a component is named by its smallest node.

    Up to ``one_task`` counted links are joined in one task's memory; more take alternating large-star and
    small-star steps until nothing moves.
    """
    edges = durable(links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct(), "links", scratch)
    if edges.count() <= one_task:
        return edges.coalesce(1).mapInArrow(_join_up, ddl(JOINED))
    before = None
    while True:
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").union(low.select("u", F.col("m").alias("v"))).distinct()
        edges = durable(small, "links", scratch)
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == before:
            break
        before = now
    return edges.groupBy("u").agg(F.min("v").alias("component")).select(F.col("u").alias("node"), "component").union(edges.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())


CROSSING = {"a": pa.int64(), "b": pa.int64(), "similar": pa.float64()}


def _cross(t):
    """Pairs of one bucket's left and right blocks that lie in different components and that sketches allow."""
    side = np.array(t.column("side").to_pylist())
    ids = np.array(t.column("node").to_pylist(), np.int64)
    comp = np.array(t.column("component").to_pylist(), np.int64)
    size = np.array(t.column("n_shingles").to_pylist(), np.int64)
    bits = np.frombuffer(b"".join(t.column("sketch").to_pylist()), np.uint64).reshape(len(ids), BITS // 32)
    bands = np.array(t.column("bands").to_pylist(), np.int64)
    outer = np.array(t.column("outer").to_pylist(), bool)
    here = t.column("band")[0].as_py()
    left, right = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
    a, b, s = [], [], []
    for i in left.tolist():
        far = right[(comp[right] != comp[i]) & (~outer[right] | (ids[right] < ids[i]))]  # two outer ones meet once
        far = far[100 * np.minimum(size[far], size[i]) >= PERCENT * np.maximum(size[far], size[i])]
        if not len(far):
            continue
        est, ok = similarity(bits, size, i, far)
        same = bands[far] == bands[i]
        ok &= bands[far, same.argmax(axis=1)] == here  # a pair of several buckets belongs to its first
        a += [int(ids[i])] * int(ok.sum())
        b += ids[far[ok]].tolist()
        s += est[ok].tolist()
    return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64()), "similar": pa.array(s, pa.float64())})


def link_components(signed: DataFrame, bodies_of, scratch: list[str]) -> DataFrame:
    """(node, component) of nodes that have a link; ``signed`` has one row per node, ``bodies_of(nodes)`` gives node and text."""

    def kept(df: DataFrame, name: str) -> DataFrame:
        return durable(df, name, scratch)

    salt = F.pmod(F.xxhash64("node"), F.lit(SALTS)).cast("int").alias("salt")
    members = signed.select(F.explode("bands").alias("band"), salt, "node").withColumn("near", F.min("node").over(Window.partitionBy("band", "salt")))
    band = Window.partitionBy("band")
    salted_n = Window.partitionBy("band", "salt")
    local = members.withColumn("n", F.count("*").over(salted_n))
    tops = local.where("node = near").withColumn("near", F.min("node").over(band)).withColumn("n", F.sum("n").over(band)).where("n > 1")
    shared = kept(tops.union(local.where("node <> near")).select("band", "salt", "node", "near"), "buckets")
    stars = kept(shared.where("node <> near").select(F.col("node").alias("a"), F.col("near").alias("b")).distinct(), "stars")
    bodies = kept(bodies_of(shared.select("node").distinct()), "bodies")
    links = kept(confirmed(stars, bodies), "confirmed")
    placed = kept(components(links, scratch=scratch), "components")
    known = signed.join(shared.select("node").distinct(), "node", "left_semi").select("node", "n_shingles", "sketch", "bands").join(placed, "node", "left").withColumn("component", F.coalesce("component", "node"))
    # Buckets that hold several components: what lies outside the head's component meets all the rest. Facts
    # of a bucket are gathered and given back over (band, salt), so a hot bucket is no hot key.
    inside = shared.select("band", "salt", "node").join(known.select("node", "component"), "node")
    each = inside.groupBy("band", "salt").agg(F.min("component").alias("lo"), F.max("component").alias("hi"), F.count("*").alias("n"), F.min(F.struct("node", "component")).alias("head"))
    split = each.select("band", "salt", F.min("lo").over(band).alias("lo"), F.max("hi").over(band).alias("hi"), F.sum("n").over(band).alias("n"), F.min("head").over(band)["component"].alias("of_head")).where("lo <> hi and n > 2")
    marked = kept(inside.join(split.select("band", "salt", "n", "of_head"), ["band", "salt"]).select("band", "salt", "node", "n", (F.col("component") != F.col("of_head")).alias("outer")), "marked")
    if marked.isEmpty():
        return placed
    outers = marked.groupBy("band", "salt").agg(F.count_if("outer").alias("m")).select("band", "salt", F.sum("m").over(band).alias("m"))
    blocks = lambda c: F.ceil(F.col(c) / BLOCK).cast("int")
    open_ = kept(marked.join(outers, ["band", "salt"]).select("band", "node", "outer", blocks("n").alias("wide"), blocks("m").alias("high")), "open")
    place = lambda c: F.pmod(F.xxhash64("node"), F.col(c)).cast("int")
    left = open_.where("outer").select("band", "node", "outer", F.lit(0).alias("side"), place("high").alias("i"), F.explode(F.sequence(F.lit(0), F.col("wide") - 1)).alias("j"))
    right = open_.select("band", "node", "outer", F.lit(1).alias("side"), F.explode(F.sequence(F.lit(0), F.col("high") - 1)).alias("i"), place("wide").alias("j"))
    dealt = left.union(right).join(known, "node").select("band", "i", "j", "side", "outer", "node", "component", "n_shingles", "sketch", "bands")
    found = dealt.groupBy("band", "i", "j").applyInArrow(_cross, ddl(CROSSING))
    pairs = found.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"), "similar").groupBy("a", "b").agg(F.max("similar").alias("similar"))
    left_over = kept(pairs.join(stars.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")), ["a", "b"], "left_anti"), "crossing")
    for best_only in (True, False):
        at = placed.select(F.col("node").alias("a"), F.col("component").alias("ca"))
        bt = placed.select(F.col("node").alias("b"), F.col("component").alias("cb"))
        crossing = left_over.join(at, "a", "left").join(bt, "b", "left").withColumn("ca", F.coalesce("ca", "a")).withColumn("cb", F.coalesce("cb", "b")).where("ca <> cb")
        if best_only:  # one pair for each end and opposite component first; what they join need not be tested further
            chosen = crossing.groupBy("a", F.least("ca", "cb").alias("x"), F.greatest("ca", "cb").alias("y")).agg(F.max_by("b", F.struct("similar", "b")).alias("b"))
            now = kept(chosen.select("a", "b").distinct(), "best")
        else:
            now = crossing.select("a", "b")
        won = kept(confirmed(now, bodies), "confirmed")
        if not won.isEmpty():
            links = kept(links.union(won), "confirmed")
            placed = kept(components(links, scratch=scratch), "components")
        left_over = left_over.join(now, ["a", "b"], "left_anti") if best_only else left_over
    return placed


#: What tells a shingle set from others: its size and two 64-bit sums over its fingerprints.
SET = ["n_shingles", "set_a", "set_b"]


def named_rows(docs: DataFrame) -> DataFrame:
    """Per document row: doc_id, ``body`` (hash of its text), size of its shingle set, class id, whether it names the class."""
    spark, scratch = docs.sparkSession, []
    picked = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.xxhash64(F.coalesce("text", F.lit(""))).alias("body"), F.col("text"))
    signed = durable(picked.mapInArrow(_sign, ddl(SIGNED)).withColumn("row", F.monotonically_increasing_id()), "signed")
    full = signed.where("n_shingles > 0").withColumn("salt", F.pmod(F.xxhash64("row"), F.lit(SALTS)).cast("int"))
    parts = full.groupBy(*SET, "salt").agg(F.min("doc_id").alias("doc"), F.min("row").alias("node"))
    one = Window.partitionBy(*SET)
    sets = durable(parts.select(*SET, "salt", F.min("doc").over(one).alias("doc"), F.min("node").over(one).alias("node")), "sets")
    nodes = sets.select("node", "doc").distinct()
    heads = durable(full.join(nodes.select(F.col("node").alias("row")), "row", "left_semi").select(F.col("row").alias("node"), "doc_id", "body", "n_shingles", "sketch", "bands"), "heads", scratch)

    def bodies_of(wanted: DataFrame) -> DataFrame:
        keys = heads.join(wanted, "node", "left_semi").select("node", F.col("doc_id").alias("_id"), "body")
        found = picked.join(keys, (picked["doc_id"].eqNullSafe(keys["_id"])) & (picked["body"] == keys["body"]))
        return found.groupBy("node").agg(F.max("text").alias("text"))

    linked = link_components(heads, bodies_of, scratch).join(nodes, "node")
    names = linked.groupBy("component").agg(F.min("doc").alias("name"))
    named = durable(salted(linked, names, ["component"], F.col("node")).select("node", "name"), "names")
    drop(spark, scratch)
    classes_ = sets.join(named, "node", "left").select(*SET, "salt", F.coalesce("name", "doc").alias("component_id"))
    rows = signed.select("doc_id", "body", *SET, F.pmod(F.xxhash64("row"), F.lit(SALTS)).cast("int").alias("salt"))
    return rows.join(classes_, [*SET, "salt"], "left").select("doc_id", "body", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id")).withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def classes(docs: DataFrame) -> DataFrame:
    """Per document: size of its shingle set, smallest id reachable over links, whether it is that document."""
    return named_rows(docs).drop("body")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classes(table(spark, sf_dir, "documents"))


def keep_one(docs: DataFrame) -> DataFrame:
    """The documents that name their class, with all their columns; rows that repeat one of them are that document."""
    kept = named_rows(docs).where("kept").select(F.col("doc_id").alias("_kept"), "body").distinct()
    same = docs["doc_id"].cast("bigint").eqNullSafe(F.col("_kept")) & (F.xxhash64(F.coalesce(docs["text"], F.lit(""))) == F.col("body"))
    return docs.join(kept, same, "left_semi")


SQL = r"""
with recursive w as (select doc_id, regexp_extract_all(translate(coalesce(text,''),'ABCDEFGHIJKLMNOPQRSTUVWXYZ','abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') w from documents),
s as (select distinct doc_id, hash(array_to_string(w[i:i+least(5,len(w))-1], ' ')) g from w, unnest(range(1, greatest(2, len(w)-3))) u(i) where len(w) > 0),
n as (select doc_id, count(*) n from s group by 1),
sets as (select doc_id, min(doc_id) over (partition by string_agg(cast(g as varchar), ',' order by g)) rep from s group by doc_id),
r as (select doc_id, g from s where doc_id in (select rep from sets)),
p as (select a.doc_id a, b.doc_id b, count(*) c from r a join r b on a.g = b.g and a.doc_id < b.doc_id group by 1, 2),
l as (select a, b from p join n x on x.doc_id = a join n y on y.doc_id = b where 100*c >= 75*(x.n + y.n - c)),
e as (select a, b from l union select b, a from l),
t as (select distinct a as s, a as v from e union select t.s, e.b from t join e on t.v = e.a),
m as (select v, min(s) c from t group by 1)
select w.doc_id, cast(coalesce(n.n,0) as bigint) n_shingles, coalesce(m.c, sets.rep, w.doc_id) component_id, w.doc_id = coalesce(m.c, sets.rep, w.doc_id) kept
from w left join n using (doc_id) left join sets using (doc_id) left join m on m.v = sets.rep
"""
