"""Registered queries and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from issuetext.plans.frames import Frames
from issuetext.plans.twins import sql as with_tables

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, twin: str | None = None) -> Callable[[Callable[[Frames], DataFrame]], Callable[[Frames], DataFrame]]:
    """Register a function of Frames; twin is its DuckDB SQL, without the WITH clause of shared tables."""

    def register(make: Callable[[Frames], DataFrame]) -> Callable[[Frames], DataFrame]:
        if name in QUERIES:
            raise ValueError(f"{name} is registered twice")
        QUERIES[name] = lambda spark, sf_dir: make(Frames(spark, sf_dir))
        if twin:
            ORACLES[name] = with_tables(twin)
        return make

    return register
