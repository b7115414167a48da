"""All registered queries of the factorization engine and their SQL."""

from __future__ import annotations

from .queries import core, experiments, relational, structure  # noqa: F401  each module registers its queries
from .queries.base import ORACLE, QUERIES

__all__ = ["ORACLE", "QUERIES"]
