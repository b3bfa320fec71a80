"""Registered queries of the graph engine, each next to its SQL."""

from __future__ import annotations

import importlib

from spgraph.queries.registry import QUERIES, SQL

MODULES = ("algebra", "graph", "relational", "streams")


def load() -> tuple[dict, dict[str, str]]:
    for name in MODULES:
        importlib.import_module(f"spgraph.queries.{name}")
    return dict(QUERIES), dict(SQL)
