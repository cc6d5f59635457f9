"""One query for each method, variant, baseline, measure, workload and operator, with its oracle beside it."""

from __future__ import annotations

import importlib

from tierfold.queries.registry import ORACLES, QUERIES

for _part in ("chunks", "runs", "collect", "restores", "places", "bills", "stores", "workloads", "surface", "streams"):
    importlib.import_module(f"tierfold.queries.{_part}")

__all__ = ["ORACLES", "QUERIES"]
