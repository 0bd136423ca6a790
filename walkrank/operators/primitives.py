"""Grouped reduce and keyed two-input combine, the two steps that every method is composed of."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def reduce_on(df: DataFrame, keys: list[str], aggregates: list[Column] | None = None, fn: Callable | None = None, schema: str | None = None) -> DataFrame:
    """Group by ``keys``: built-in aggregates, or a user function on each group as pandas."""
    if (aggregates is None) == (fn is None):
        raise ValueError("give either aggregates or a function with its schema")
    return df.groupBy(*keys).agg(*aggregates) if fn is None else df.groupBy(*keys).applyInPandas(fn, schema)


def combine_with(left: DataFrame, right: DataFrame, left_keys: list[str], right_keys: list[str], project: list[Column]) -> DataFrame:
    """Equi-join on the paired keys, then project."""
    l, r = left.alias("l"), right.alias("r")
    on = [F.col(f"l.{a}") == F.col(f"r.{b}") for a, b in zip(left_keys, right_keys, strict=True)]
    return l.join(r, on).select(*project)


def combine_groups(left: DataFrame, right: DataFrame, left_keys: list[str], right_keys: list[str], fn: Callable, schema: str) -> DataFrame:
    """Bring both sides' rows of a key together and hand them to ``fn(left, right)``, two Arrow tables, which
    returns one of ``schema``. For steps that no expression can state; a key's rows must fit in memory."""
    return left.groupBy(*left_keys).cogroup(right.groupBy(*right_keys)).applyInArrow(fn, schema)


def custom_step(rows: DataFrame, fn: Callable, schema: str) -> DataFrame:
    """A user's own row-wise step over Arrow record batches, without a shuffle."""
    return rows.mapInArrow(fn, schema)
