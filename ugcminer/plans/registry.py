"""The registered queries of the comment-mining library and the SQL each is compared with."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from ugcminer.plans import q_crawl, q_events, q_general, q_pages, q_streams
from ugcminer.plans.q_crawl import flagship

__all__ = ["flagship", "oracle_sql", "queries"]
_MODULES = (q_pages, q_crawl, q_events, q_general, q_streams)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for m in _MODULES for f, _ in m.QUERIES.values()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for m in _MODULES for name, (_, sql) in m.QUERIES.items() if sql}
