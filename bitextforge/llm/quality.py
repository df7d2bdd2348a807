"""Host-level quality rules: failures are summed by host, rates shrunk by an empirical beta prior, verdicts joined back.

A host is ``documents.source`` (a null source is one host of its own). Per document the base
measures are taken in one pass; ``base_failed`` marks fewer than 50 words or more than half of the
words in repeated 3-word windows. Hosts share a beta prior fitted by moments to the hosts' own
failure rates. A host's posterior mean is its shrunk rate; it loses all its documents when its failure rate
passes both the prior's mean and ``reject_rate`` with ``SURE`` posterior standard deviations to spare (about
95 in 100). So a host with few documents is judged by the prior and one with many by its own record, and
where hosts are alike, or there is only one, none is rejected.

Null and empty texts have no words and fail; an empty table gives an empty result; repeated rows are
measured each; extra columns are ignored.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import arrow_batch, ddl, drop, durable, table, texts

MIN_WORDS, MAX_REPEAT_PERCENT, REJECT_RATE, SURE, BROADCAST_HOSTS = 50, 50, 0.5, 1.645, 100_000
_NOT_WORD_CHAR = bytes(range(0x80, 0xC0)) + b" \t\n\r\x0b\x0c"
MEASURES = {"doc_id": pa.int64(), "host": pa.string(), "n_words": pa.int64(), "word_chars": pa.int64(), "n_symbols": pa.int64(), "n_dup_lines": pa.int64(), "n_repeat_words": pa.int64()}


def repeat_words(words: list[bytes]) -> int:
    """Words inside 3-word windows that occur at least twice in the list."""
    tri = list(zip(words, words[1:], words[2:]))
    if len(set(tri)) == len(tri):
        return 0
    count = Counter(tri)
    covered, upto = 0, 0
    for i, t in enumerate(tri):
        if count[t] > 1:
            covered += i + 3 - max(upto, i)
            upto = i + 3
    return covered


def measure_text(text: bytes) -> tuple[int, int, int, int, int]:
    words = text.split()
    lines = [x for x in text.split(b"\n") if x and not x.isspace()]
    return len(words), len(text.translate(None, _NOT_WORD_CHAR)), len(text) - len(text.translate(None, b"#*$%&|<>")), len(lines) - len(set(lines)), repeat_words(words)


def _measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names = [k for k in MEASURES if k not in ("doc_id", "host")]
    for b in batches:
        got = list(zip(*map(measure_text, texts(b)))) or [[]] * 5
        yield arrow_batch({"doc_id": b.column(0), "host": b.column(1)} | {k: list(v) for k, v in zip(names, got)}, MEASURES)


def failed_sql(min_words: int = MIN_WORDS, max_repeat: int = MAX_REPEAT_PERCENT) -> str:
    return f"n_words < {min_words} or 100 * n_repeat_words > {max_repeat} * n_words"


def measures(docs: DataFrame, host: str = "source") -> DataFrame:
    picked = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.coalesce(F.col(host).cast("string"), F.lit("")).alias("host"), F.col("text"))
    return picked.mapInArrow(_measure, ddl(MEASURES)).withColumn("base_failed", F.expr(failed_sql()))


def host_rates(measured: DataFrame, sure: float = SURE) -> DataFrame:
    """One row per host: documents, failures, raw rate, the rate shrunk to the prior, its lower posterior bound, the prior mean."""
    hosts = measured.groupBy("host").agg(F.count("*").alias("n_docs"), F.sum(F.col("base_failed").cast("bigint")).alias("n_failed")).withColumn("rate", F.col("n_failed") / F.col("n_docs"))
    m, v, k = hosts.agg(F.avg("rate"), F.coalesce(F.var_pop("rate"), F.lit(0.0)), F.count("*")).first()
    strength = min(1000.0, max(1.0, m * (1 - m) / v - 1)) if k and v else 1000.0
    shrunk = (F.col("n_failed") + F.lit(strength * (m or 0.0))) / (F.col("n_docs") + F.lit(strength))
    spread = F.sqrt(F.col("shrunk") * (1 - F.col("shrunk")) / (F.col("n_docs") + F.lit(strength) + 1))
    return hosts.withColumn("shrunk", shrunk).withColumn("least", F.col("shrunk") - F.lit(sure) * spread).withColumn("prior", F.lit(m or 0.0))


def rejected_hosts(measured: DataFrame, reject_rate: float) -> tuple[DataFrame, bool]:
    """The hosts over the bar, and whether they are few enough (counted) to be broadcast."""
    bad = durable(host_rates(measured).where(F.col("least") > F.greatest(F.lit(reject_rate), "prior")).select(F.col("host").alias("bad_host")), "bad-hosts")
    return bad, bad.limit(BROADCAST_HOSTS + 1).count() <= BROADCAST_HOSTS


def judge(docs: DataFrame, host: str = "source", reject_rate: float = REJECT_RATE) -> DataFrame:
    measured = durable(measures(docs, host), "quality")
    bad, few = rejected_hosts(measured, reject_rate)
    # Rejected hosts only; broadcast below a counted bound, else an adaptive join that splits hot hosts.
    return measured.join(F.broadcast(bad) if few else bad, F.col("host") == F.col("bad_host"), "left").withColumn("kept", ~F.col("base_failed") & F.col("bad_host").isNull())


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(table(spark, sf_dir, "documents")).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def keep(docs: DataFrame, host: str = "source", reject_rate: float = REJECT_RATE) -> DataFrame:
    """The documents that pass, with their columns; judged row by row, so repeated ids are no matter."""
    scratch: list[str] = []
    bad, few = rejected_hosts(durable(measures(docs, host), "quality", scratch), reject_rate)
    drop(docs.sparkSession, scratch)

    def passing(batches):
        for b in batches:
            rows = [measure_text(t) for t in texts(b)]
            yield b.filter(pa.array([not (r[0] < MIN_WORDS or 100 * r[4] > MAX_REPEAT_PERCENT * r[0]) for r in rows], pa.bool_()))

    left = docs.join(F.broadcast(bad) if few else bad, F.coalesce(docs[host].cast("string"), F.lit("")) == F.col("bad_host"), "left_anti")
    return left.mapInArrow(passing, docs.schema)


SQL = r"""
with d as (select doc_id, coalesce(source,'') host, coalesce(text,'') t from documents),
w as (select *, regexp_extract_all(t, '[^\x20\x09-\x0D]+') w from d),
lines as (select doc_id, count(*) - count(distinct l) n from (select doc_id, unnest(string_split(t, chr(10))) l from d) where regexp_matches(l, '[^\x20\x09-\x0D]') group by 1),
tri as (select doc_id, i, w[i] || chr(10) || w[i+1] || chr(10) || w[i+2] g from w, unnest(range(1, len(w)-1)) u(i) where len(w) >= 3),
rep as (select doc_id, i from (select doc_id, i, count(*) over (partition by doc_id, g) c from tri) where c > 1),
cov as (select doc_id, count(distinct j) n from (select doc_id, unnest(range(i, i+3)) j from rep) group by 1),
m as (select w.doc_id, host, cast(len(w) as bigint) n_words, cast(length(array_to_string(w,'')) as bigint) word_chars,
 cast(length(t) - length(translate(t,'#*$%&|<>','')) as bigint) n_symbols, cast(coalesce(lines.n,0) as bigint) n_dup_lines, cast(coalesce(cov.n,0) as bigint) n_repeat_words
 from w left join lines using (doc_id) left join cov using (doc_id)),
f as (select *, n_words < 50 or 100*n_repeat_words > 50*n_words base_failed from m),
h as (select host, count(*) n, sum(base_failed::int) k from f group by 1),
p as (select avg(k/n) mu, coalesce(var_pop(k/n),0) v from h),
s as (select host, n, st, mu, (k + st*mu)/(n + st) shrunk from h, (select mu, case when v > 0 then least(1000.0, greatest(1.0, mu*(1-mu)/v-1)) else 1000.0 end st from p))
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, not base_failed and not (shrunk - 1.645*sqrt(shrunk*(1-shrunk)/(n + st + 1)) > greatest(0.5, mu)) kept from f join s using (host)
"""
