"""Cleaning rules as boolean columns; true means the segment pair is flawed. Null sides count as empty."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce
from operator import and_

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..schema import DEFAULTS
from .text import _c, shifted, tokenize


def _s(c: Column | str) -> Column:
    return F.coalesce(_c(c), F.lit(""))


def alpha_share(c: Column | str) -> Column:
    """Share of letters among all characters; 0 for an empty text."""
    n = F.length(_s(c))
    return F.when(n == 0, 0.0).otherwise(F.length(F.regexp_replace(_s(c), r"[^\p{L}]", "")) / n)


def low_alpha(c: Column | str, least: float = DEFAULTS.alpha_share) -> Column:
    return alpha_share(c) < least


def side_distance_limit(src: Column | str, tgt: Column | str, share: float) -> Column:
    return F.floor(F.greatest(F.length(_s(src)), F.length(_s(tgt))) * share).cast("int")


def similar_sides(src: Column | str, tgt: Column | str, share: float = DEFAULTS.side_distance) -> Column:
    """Edit distance at most ``share`` of the longer side; the length gap is a free lower bound, the distance stops early."""
    s, t = _s(src), _s(tgt)
    limit = side_distance_limit(s, t, share)
    gap = F.abs(F.length(s) - F.length(t))
    return F.when(gap > limit, False).when(s == t, True).otherwise(F.call_function("levenshtein", s, t, limit) >= 0)


def too_short(tokens: Column | str, least: int = DEFAULTS.min_tokens) -> Column:
    return F.size(_c(tokens)) < least


def too_long(tokens: Column | str, most: int = DEFAULTS.max_tokens) -> Column:
    return F.size(_c(tokens)) > most


def wrong_language(detected: Column, expected: Column | str) -> Column:
    """Only a reliable verdict removes a segment."""
    return F.coalesce(detected["reliable"] & (detected["lang"] != _c(expected)), F.lit(False))


#: Marks of text decoded with the wrong table: the replacement character, or a lead letter with a continuation sign.
MOJIBAKE = "\\x{FFFD}|[ÃÂ][\\x{80}-\\x{BF}]|â\\x{80}"


def encoding_error(c: Column | str) -> Column:
    return _s(c).rlike(MOJIBAKE)


def length_ratio(src_tokens: Column | str, tgt_tokens: Column | str, most: float = DEFAULTS.length_ratio) -> Column:
    a, b = F.size(_c(src_tokens)), F.size(_c(tgt_tokens))
    return F.greatest(a, b) > F.least(a, b) * F.lit(most)


def numbers(c: Column | str) -> Column:
    return F.array_sort(F.regexp_extract_all(_s(c), F.lit(r"[0-9]+"), F.lit(0)))


def number_mismatch(src: Column | str, tgt: Column | str) -> Column:
    return numbers(src) != numbers(tgt)


def address_mismatch(src: Column | str, tgt: Column | str) -> Column:
    found = lambda c: F.array_sort(F.regexp_extract_all(_s(c), F.lit(r"https?://\S+|[^\s@]+@[^\s@]+"), F.lit(0)))
    return found(src) != found(tgt)


def repeated_run(tokens: Column | str, n: int = 4) -> Column:
    """The same token ``n`` times in a row."""
    return F.exists(shifted(tokens, n), lambda x: reduce(and_, (x["0"] == x[str(k)] for k in range(1, n))))


EXTRA: dict[str, Callable[[Column, Column], Column]] = {
    "identical": lambda s, t: _s(s) == _s(t),
    "no_letters": lambda s, t: ~_s(s).rlike(r"\p{L}") | ~_s(t).rlike(r"\p{L}"),
    "numbers": number_mismatch,
    "addresses": address_mismatch,
    "repeated_run": lambda s, t: repeated_run(tokenize(s)) | repeated_run(tokenize(t)),
    "markup": lambda s, t: _s(s).rlike(r"</?[a-zA-Z][^>]*>") | _s(t).rlike(r"</?[a-zA-Z][^>]*>"),
    "long_token": lambda s, t: _s(s).rlike(r"\S{61}") | _s(t).rlike(r"\S{61}"),
}


def either(rule: Callable[[Column], Column], src: str, tgt: str) -> Column:
    return rule(F.col(src)) | rule(F.col(tgt))
