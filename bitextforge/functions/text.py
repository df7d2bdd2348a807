"""Tokenising, lowercasing, segments: column expressions that stay in generated code."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

TOKEN = r"\p{L}+|[^\s\p{L}]"
JOINER = "￭"


def tokenize(c: Column | str) -> Column:
    """Only runs of letters are longer than one character; a digit or sign is a token of its own."""
    return F.regexp_extract_all(F.coalesce(_c(c), F.lit("")), F.lit(TOKEN), F.lit(0))


def tokenize_joined(c: Column | str, joiner: str = JOINER) -> Column:
    """Tokens with a joiner before each that no blank precedes in the text, so that blanks can be put back (single ones)."""
    glued = F.regexp_replace(F.trim(F.coalesce(_c(c), F.lit(""))), r"(?<=\S)(?=[^\s\p{L}])|(?<=[^\s\p{L}])(?=\p{L})", f" {joiner}")
    return F.filter(F.split(glued, r"\s+"), lambda x: x != "")


def detokenize(tokens: Column | str, joiner: str = JOINER) -> Column:
    return F.regexp_replace(F.array_join(_c(tokens), " "), f" ?{joiner}", "")


def words(c: Column | str) -> Column:
    """Lowercased letter runs."""
    return F.regexp_extract_all(F.lower(F.coalesce(_c(c), F.lit(""))), F.lit(r"\p{L}+"), F.lit(0))


def lowercase(c: Column | str) -> Column:
    return F.lower(_c(c))


def shifted(tokens: Column | str, n: int) -> Column:
    """Each ``n`` neighbours of an array as a struct of ``0`` to ``n-1``.

    Slices of equal length are zipped; nothing is captured in a lambda, so the tokens are made once per row.
    """
    t = _c(tokens)
    many = F.greatest(F.size(t) - n + 1, F.lit(0))
    return F.arrays_zip(*(F.slice(t, k + 1, many).alias(str(k)) for k in range(n)))


def ngrams(tokens: Column | str, n: int, sep: str = " ") -> Column:
    """All n-grams of an array, joined; an empty array if it is shorter."""
    return F.transform(shifted(tokens, n), lambda x: F.concat_ws(sep, *(x[str(k)] for k in range(n))))


def to_segments(docs: DataFrame) -> DataFrame:
    """Non-blank lines of documents, numbered within their document; seg_id = doc_id * 100000 + number."""
    lines = docs.select("doc_id", "lang", "source", F.posexplode(F.split(F.coalesce("text", F.lit("")), "\n")).alias("at", "text"))
    return lines.where(F.col("text").rlike(r"\S")).select(
        (F.col("doc_id") * 100000 + F.col("at") + 1).alias("seg_id"), "doc_id", (F.col("at") + 1).cast("bigint").alias("pos"), "lang", "source", "text"
    )


def _c(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c
