"""Registered queries and their SQL oracles."""

from __future__ import annotations

import importlib

from .registry import ORACLES, QUERIES, Query

MODULES = ("corpus", "models", "around")


def load() -> tuple[dict[str, Query], dict[str, str]]:
    """All queries and oracles of the package."""
    for name in MODULES:
        importlib.import_module(f"{__name__}.{name}")
    return QUERIES, ORACLES
