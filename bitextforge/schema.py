"""Roles of the languages, default parameters and column contracts."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

LR, EN, H1, H2 = "es", "en", "fr", "de"
GOAL = (LR, EN)
PAIRS = ((LR, EN), (LR, H1), (LR, H2), (H1, EN), (H2, EN))


@dataclass(frozen=True)
class Defaults:
    """One place for every default; the comment tells published values from our own choices."""

    min_tokens: int = 3  # published
    max_tokens: int = 100  # published
    alpha_share: float = 0.5  # own
    side_distance: float = 0.2  # own
    length_ratio: float = 2.0  # own
    langid_margin: float = 2.0  # own, nats
    langid_letters: int = 20  # own
    merges: int = 65_000  # published
    lm_order: int = 3  # own
    mdl_alpha: float = 1.0
    mdl_beta: float = 1.0
    mdl_epsilon: float = 1e-4
    mdl_rounds: int = 20
    morph_cap: int = 20
    chain_depth: int = 6
    pool: int = 2_000_000  # published
    target: int = 2_000_000  # published
    batch_tokens: int = 3_000  # published
    warmup: int = 16_000  # published
    checkpoint_step: int = 5_000  # published
    patience: int = 10  # published
    broadcast_rows: int = 2_000_000  # a table above this is joined by shuffle


DEFAULTS = Defaults()


def require_columns(df: DataFrame, *names: str) -> DataFrame:
    missing = [n for n in names if n not in df.columns]
    if missing:
        raise ValueError(f"missing columns {missing}; there are {df.columns}")
    return df
