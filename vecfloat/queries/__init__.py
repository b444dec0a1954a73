"""Registered queries and their DuckDB SQL, side by side by subject."""

from __future__ import annotations

from vecfloat.queries import codec, profile, ratio, stream, surround
from vecfloat.queries.codec import flagship

__all__ = ["ORACLE_SQL", "QUERIES", "flagship"]

_PARTS = (codec, profile, ratio, surround, stream)
QUERIES = {k: v for part in _PARTS for k, v in part.QUERIES.items()}
ORACLE_SQL = {k: v for part in _PARTS for k, v in part.ORACLE_SQL.items()}
