"""Text operators for large training corpora; nothing else in the package imports this one."""

from .queries import oracle_sql, queries

__all__ = ["oracle_sql", "queries"]
