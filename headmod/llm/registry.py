"""The operators' queries and their SQL twins, gathered for the entry module."""

from __future__ import annotations

import importlib
import pkgutil

import headmod.llm as package
from headmod.plans.registry import steady


def gathered(kind: str) -> dict:
    out: dict = {}
    for m in sorted(x.name for x in pkgutil.iter_modules(package.__path__) if x.name != "registry"):
        out |= getattr(importlib.import_module(f"{package.__name__}.{m}"), kind, {})
    return out


def queries() -> dict:
    return {name: steady(q) for name, q in gathered("QUERIES").items()}


def oracles() -> dict:
    return gathered("ORACLES")
