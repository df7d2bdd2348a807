"""Shared plumbing: Arrow row access, word splitting on bytes, durable intermediate tables."""

from __future__ import annotations

import hashlib
import tempfile
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A-Z to a-z, every other byte unchanged.
ASCII_LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def work_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a private one only where one machine is both and none is named."""
    sc = spark.sparkContext
    where = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not where:
        if not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="bitextforge-"))
        where = sc.getCheckpointDir()
    return where.rstrip("/")


def durable(df: DataFrame, name: str, scratch: list[str] | None = None) -> DataFrame:
    """``df`` written once to the shared folder and read back: lineage ends there and survives lost executors.

    ``scratch`` collects the folders that the caller deletes with ``drop`` once nothing reads them.
    """
    spark = df.sparkSession
    path = f"{work_dir(spark)}/bitextforge-{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    if scratch is not None:
        scratch.append(path)
    return spark.read.schema(df.schema).parquet(path)


def drop(spark: SparkSession, scratch: list[str]) -> None:
    """Deletes the collected folders."""
    for where in scratch:
        path = spark._jvm.org.apache.hadoop.fs.Path(where)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
    scratch.clear()


#: A key that may hold any share of all rows is dealt over this many groups.
SALTS = 256


def salted(rows: DataFrame, facts: DataFrame, key: list[str], by: Column) -> DataFrame:
    """``rows`` with the columns of ``facts`` (one row per key); no task gets more than a share of a hot key's rows.

    The facts are joined to the few (key, salt) groups first and reach the rows over both; ``by`` deals the rows.
    """
    dealt = rows.withColumn("_salt", F.pmod(F.xxhash64(by), F.lit(SALTS)))
    groups = dealt.select(*key, "_salt").distinct()
    return dealt.join(groups.join(facts, key), [*key, "_salt"]).drop("_salt")


def width(spark: SparkSession) -> int:
    """Number of shuffle partitions of this session: the unit that chunk and bucket counts follow."""
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def text_bytes(docs: DataFrame, column: str = "text") -> int:
    """Bytes of all texts, counted: chunk numbers follow it, so a chunk does not grow with the input."""
    return docs.agg(F.sum(F.octet_length(F.col(column).cast("string")))).first()[0] or 0


def fold(doc_id: Column, n: int = 5) -> Column:
    """crc32 of the id written as text, modulo ``n`` (a null id counts as the empty text)."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % n


def fold_of(doc_id, n: int = 5) -> int:
    return zlib.crc32(b"" if doc_id is None else str(doc_id).encode()) % n


def sha(data: bytes) -> str:
    return hashlib.sha256(data).hexdigest()


def texts(batch: pa.RecordBatch, column: str = "text") -> list[bytes]:
    """The column's values as UTF-8 bytes; null becomes empty."""
    col = batch.column(batch.schema.get_field_index(column))
    if not pa.types.is_binary(col.type) and not pa.types.is_large_binary(col.type):
        col = col.cast(pa.large_binary() if pa.types.is_large_string(col.type) else pa.binary())
    return [b"" if x is None else x for x in col.to_pylist()]


def slices(batches: Iterator[pa.RecordBatch], most: int = 1 << 22) -> Iterator[pa.RecordBatch]:
    """Cuts batches so that one slice holds at most about ``most`` bytes (one row at least)."""
    for batch in batches:
        if not batch.num_rows:
            continue
        step = max(1, int(batch.num_rows * most / max(1, batch.nbytes)))
        for at in range(0, batch.num_rows, step):
            yield batch.slice(at, step)


def arrow_batch(columns: dict[str, list | pa.Array], types: dict[str, pa.DataType]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays(
        [c if isinstance(c := columns[k], pa.Array) else pa.array(c, t) for k, t in types.items()],
        schema=pa.schema(list(types.items())),
    )


_SQL_TYPES = {pa.int64(): "bigint", pa.int32(): "int", pa.string(): "string", pa.float64(): "double", pa.bool_(): "boolean", pa.binary(): "binary", pa.list_(pa.int32()): "array<int>", pa.list_(pa.int64()): "array<bigint>", pa.list_(pa.string()): "array<string>"}


def ddl(types: dict[str, pa.DataType]) -> str:
    return ", ".join(f"`{k}` {_SQL_TYPES[t]}" for k, t in types.items())
