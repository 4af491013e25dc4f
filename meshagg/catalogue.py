"""Every query of the engine by name, and the SQL oracle of those that SQL can express."""

from __future__ import annotations

from meshagg.queries import experiments, extras, items, network, relational, streams  # noqa: F401
from meshagg.registry import QUERIES, SQL

__all__ = ["QUERIES", "SQL"]
