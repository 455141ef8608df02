"""All named queries and their SQL twins."""

from .queries import base, choosing, cubing, front, general, maintaining, measuring, routing, streams  # noqa: F401  (modules register on import)

QUERIES, SQL = base.QUERIES, base.SQL
