"""Every registered query with its oracle; one module per group of methods."""

from __future__ import annotations

from ..streaming import events, paths
from . import experiments, more_ops, relational_ops, structure

MODULES = [structure, relational_ops, more_ops, experiments, events, paths]


def queries() -> dict:
    return {k: f for m in MODULES for k, f in m.queries().items()}


def oracle_sql() -> dict:
    return {k: q for m in MODULES for k, q in m.oracle_sql().items()}
