"""Every query of the engine by name, with the SQL that must give the same rows."""

from __future__ import annotations

from importlib import import_module

MODULES: list[str] = ["plans.queries", "baselines.queries", "functions.surround", "plans.measures", "plans.workloads", "plans.harness", "streaming.replay", "sources.formats"]


def _merged(attribute: str) -> dict:
    found: dict = {}
    for name in MODULES:
        part = getattr(import_module(f"{__package__}.{name}"), attribute, {})
        clash = found.keys() & part.keys()
        if clash:
            raise ValueError(f"registered twice: {sorted(clash)}")
        found |= part
    return found


def queries() -> dict:
    return _merged("QUERIES")


def oracle_sql() -> dict:
    return _merged("ORACLES")
