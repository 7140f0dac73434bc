"""Every query of the library by name, with its SQL where SQL can express it."""

from __future__ import annotations

from routeatlas.queries import builders, evaluation, extras, operators, streams, variants  # noqa: F401  (they register their queries)
from routeatlas.queries.registry import ORACLE_SQL, QUERIES

__all__ = ["ORACLE_SQL", "QUERIES"]
