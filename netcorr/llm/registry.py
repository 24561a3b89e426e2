"""Queries of this subpackage and, where SQL can express them, their DuckDB counterparts."""

from __future__ import annotations

import importlib

MODULES = ("simhash", "substring", "sentencepieces", "toxicity", "mixing", "warc", "ppm", "topk", "vectors")


def queries() -> dict:
    out = {}
    for name in MODULES:
        out.update(importlib.import_module(f"netcorr.llm.{name}").QUERIES)
    return out


def oracles() -> dict:
    out = {}
    for name in MODULES:
        out.update(getattr(importlib.import_module(f"netcorr.llm.{name}"), "ORACLES", {}))
    return out
