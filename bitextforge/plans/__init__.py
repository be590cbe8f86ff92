"""The registered queries and their SQL twins."""

from __future__ import annotations

from . import basics, decoding, models, selection, translation

MODULES = (basics, models, selection, translation, decoding)
QUERIES = {k: v for m in MODULES for k, v in m.Q.queries.items()}
ORACLE = {k: v for m in MODULES for k, v in m.Q.oracle.items()}
