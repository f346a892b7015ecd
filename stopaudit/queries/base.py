"""Registry of queries with their SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from stopaudit.config import AuditConfig
from stopaudit.plans.engine import AuditResult, on_demand

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None) -> Callable[[Query], Query]:
    """Register a query; without SQL it is compared with brute force in the tests."""

    def add(f: Query) -> Query:
        if name in QUERIES:
            raise ValueError(f"two queries are named {name}")
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return add


def audited(spark: SparkSession, sf_dir: str, carrier: str = "town", cfg: AuditConfig | None = None) -> AuditResult:
    """The audit behind a query. Every query reads its tables anew: nothing is kept from another one, or from a table since rewritten."""
    return on_demand(spark, sf_dir, carrier, cfg)
