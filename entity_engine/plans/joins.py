"""Joins of tables that both grow with the documents."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame


def merged(left: DataFrame, right: DataFrame, on: str | list[str] | Column, how: str = "inner") -> DataFrame:
    """A join that is never broadcast: the planner takes compressed files and rows that are still to be exploded for small, and would collect them on the driver."""
    return left.join(right.hint("merge"), on, how)
