"""The registry."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from ..sources import fixtures

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(oracle: str | None = None, *needs: str):
    """Registers a function by its name; oracle: DuckDB SQL, in which the fixtures named can be used as tables."""

    def register(function):
        QUERIES[function.__name__] = function
        if oracle is not None:
            ORACLES[function.__name__] = with_fixtures(oracle, *needs)
        return function

    return register


def with_fixtures(sql: str, *needs: str) -> str:
    if not needs:
        return sql
    ctes = ", ".join(f"{n} AS ({fixtures.duck(n)})" for n in needs)
    body = sql.strip()
    return f"WITH {ctes}, {body[5:]}" if body.upper().startswith("WITH ") else f"WITH {ctes} {body}"
