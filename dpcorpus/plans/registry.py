"""All queries of the library but those of the training-data subpackage."""

from __future__ import annotations

from dpcorpus.plans import experiments, methods, relational, surface  # noqa: F401
from dpcorpus.plans.base import QUERIES, SQL, Query


def queries() -> dict[str, Query]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
