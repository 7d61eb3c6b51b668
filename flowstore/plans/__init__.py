"""Registered queries and the SQL they are held against."""

from .registry import oracle_sql, queries, register

__all__ = ["oracle_sql", "queries", "register"]
