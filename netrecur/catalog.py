"""All registered network queries and their SQL texts."""

from netrecur import experiments, variants  # noqa: F401  (registering is what importing them does)
from netrecur.queries import ORACLE_SQL, QUERIES

__all__ = ["ORACLE_SQL", "QUERIES"]
