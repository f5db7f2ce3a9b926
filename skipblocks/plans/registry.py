"""Registry of the engine's queries and of the SQL that checks them."""

from __future__ import annotations

from importlib import import_module

_QUERIES: dict = {}
_SQL: dict[str, str] = {}
_MODULES = ("plans.analysis", "plans.blocking", "plans.answers", "plans.upkeep", "plans.studies", "plans.further", "operators.scans", "operators.relational", "operators.scalars", "streaming.streams", "functions.registered")


def query(name: str, sql: str | None = None):
    """Registers a function of (spark, sf_dir), with SQL for the same rows where SQL can state it."""

    def keep(f):
        _QUERIES[name] = f
        if sql:
            _SQL[name] = sql
        return f

    return keep


def _load() -> None:
    for m in _MODULES:
        import_module(f"skipblocks.{m}")


def queries() -> dict:
    _load()
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    _load()
    return dict(_SQL)


def flagship(spark, sf_dir: str):
    from skipblocks.plans.answers import flagship as run

    return run(spark, sf_dir)
