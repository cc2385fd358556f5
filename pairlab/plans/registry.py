"""All queries outside the training-data subpackage, by name, and their SQL."""

from __future__ import annotations

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    """Registers a (spark, sf_dir) -> DataFrame function, with its DuckDB SQL where there is one."""

    def keep(f):
        if name in QUERIES:
            raise ValueError(f"two queries named {name}")
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return keep


def load() -> None:
    from pairlab.plans import corpus, evaluation, media, relational, surface  # noqa: F401  (they register on import)
