"""Registered queries and their SQL counterparts."""

from __future__ import annotations

from importlib import import_module

AREAS = ("graph", "update", "store", "kernel", "whole", "centre", "relational", "stream")


def collect() -> tuple[dict, dict]:
    queries, oracles = {}, {}
    for area in AREAS:
        module = import_module(f"dyngraph.queries.{area}")
        queries |= module.QUERIES
        oracles |= module.ORACLE
    return queries, oracles
