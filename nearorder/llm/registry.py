"""All registered queries of this folder and their SQL twins."""

from __future__ import annotations

import importlib
import pkgutil

import nearorder.llm as here

QUERIES: dict = {}
ORACLES: dict = {}
for _module in sorted(m.name for m in pkgutil.iter_modules(here.__path__)):
    if _module not in ("registry", "common"):
        _found = importlib.import_module(f"nearorder.llm.{_module}")
        QUERIES |= getattr(_found, "QUERIES", {})
        ORACLES |= getattr(_found, "ORACLES", {})
