"""Registered queries of the linkage methods, and their SQL for another engine."""

from __future__ import annotations

from importlib import import_module

PARTS = ("registers", "drift", "encodings", "linkage", "analysis", "relational", "streams")


def queries() -> dict:
    out = {}
    for p in PARTS:
        out |= import_module(f"{__package__}.{p}").QUERIES
    return out


def oracle_sql() -> dict:
    out = {}
    for p in PARTS:
        out |= import_module(f"{__package__}.{p}").SQL
    return out
