"""All queries of the library and their SQL."""

from rowbridge.queries import methods, studies, surface  # noqa: F401
from rowbridge.queries.base import QUERIES, SQL

__all__ = ["QUERIES", "SQL"]
