"""Readers and writers of corpora."""

from .files import read_aligned, read_delimited, read_json_lines, read_parquet, read_shards, write_partitioned, write_shards

__all__ = ["read_aligned", "read_delimited", "read_json_lines", "read_parquet", "read_shards", "write_partitioned", "write_shards"]
