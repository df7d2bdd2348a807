"""All queries of the library and the SQL that says the same."""

from __future__ import annotations

from . import q_clean, q_models, q_more, q_morph, q_ops, q_work

QUERIES: dict = {}
ORACLES: dict = {}
for _m in (q_clean, q_models, q_morph, q_ops, q_work, q_more):
    QUERIES |= _m.QUERIES
    ORACLES |= _m.ORACLES
