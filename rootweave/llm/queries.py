"""The queries of this subpackage and their SQL, by name."""

from __future__ import annotations

import importlib
import pkgutil

QUERIES: dict = {}
ORACLES: dict[str, str] = {}

for _found in sorted(m.name for m in pkgutil.iter_modules(__import__("rootweave.llm", fromlist=["x"]).__path__) if m.name.startswith("op")):
    _module = importlib.import_module(f"rootweave.llm.{_found}")
    QUERIES |= _module.QUERIES
    ORACLES |= _module.ORACLES
