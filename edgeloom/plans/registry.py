"""What the driver sees: named queries and the SQL that checks them."""

from __future__ import annotations

from . import workloads  # noqa: F401 - registers its queries
from .oracles import ORACLES
from .oracles_sessions import SESSIONS
from .oracles_tree import TREES
from .queries import QUERIES, flagship

__all__ = ["QUERIES", "flagship", "oracles"]


def oracles() -> dict[str, str]:
    return {k: v for k, v in (ORACLES | SESSIONS | TREES).items() if k in QUERIES}
