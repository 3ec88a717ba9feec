"""Registered queries with the SQL that checks them, by group."""

from __future__ import annotations

from importlib import import_module

GROUPS = ("model", "samplers", "exchange", "workloads", "relational", "streams")


def all_queries() -> dict:
    return {k: f for g in GROUPS for k, f in import_module(f"{__name__}.{g}").QUERIES.items()}


def all_oracles() -> dict[str, str]:
    return {k: q for g in GROUPS for k, q in import_module(f"{__name__}.{g}").ORACLES.items()}
