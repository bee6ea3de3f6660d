"""All registered queries of the core engine and their SQL."""

from .queries import probability, relational, solving, streams  # noqa: F401
from .queries.base import QUERIES, SQL

__all__ = ["QUERIES", "SQL"]
