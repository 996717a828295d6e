"""All queries and SQL counterparts of the selector, and the flagship."""

from __future__ import annotations

from streamsel.queries import base, measure_queries, points_queries, relational_queries, sketch_queries  # noqa: F401
from streamsel.queries.sketch_queries import flagship  # noqa: F401


def queries():
    return dict(base.QUERIES)


def oracles():
    return dict(base.ORACLES)
