"""Exactly balanced parallel sorting on Spark, and what builds on it."""

from __future__ import annotations


def register(spark) -> None:
    """Make the SQL functions known to a session."""
    from evenmerge import functions

    functions.register(spark)
