"""Queries and their DuckDB statements, by name."""

from __future__ import annotations

from twigstat.operators import relational
from twigstat.plans import experiments, oracles
from twigstat.streaming import queries as streams

QUERIES: dict = experiments.registered() | relational.queries() | streams.registered()
ORACLES: dict[str, str] = {name: sql for name, sql in (oracles.registered() | relational.oracles() | streams.oracles()).items() if name in QUERIES}
