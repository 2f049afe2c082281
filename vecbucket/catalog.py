"""All named queries of the library, and their SQL."""

from __future__ import annotations

from vecbucket.plans import analysis, methods, surroundings
from vecbucket.streaming import queries as streams

_ALL = {}
for _module in (methods, analysis, surroundings, streams):
    for _name, _entry in _module.CATALOG.items():
        if _name in _ALL:
            raise ValueError(f"two queries named {_name}")
        _ALL[_name] = _entry


def queries() -> dict:
    return {name: query for name, (query, _) in _ALL.items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in _ALL.items() if sql}
