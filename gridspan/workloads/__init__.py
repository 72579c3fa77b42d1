"""Registered queries, each with its SQL twin beside it where SQL can express it."""

from . import layouts, products, relational, runs, solvers, streams, studies  # noqa: F401
from .registry import QUERIES, SQL

__all__ = ["QUERIES", "SQL"]
