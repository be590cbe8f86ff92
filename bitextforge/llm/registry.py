"""The queries of this subpackage and the SQL they are compared with."""

from __future__ import annotations

from . import queries as q

QUERIES = {name: getattr(q, name) for name in dir(q) if name.startswith("op")}
ORACLE: dict[str, str] = {}
