"""Column expressions over arrays of predicates and columns; all stay in the JVM."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def product(xs: Column) -> Column:
    """Product of an array of doubles (1 for an empty one)."""
    return F.aggregate(xs, F.lit(1.0), lambda acc, x: acc * x)


def lookup(cols: Column, name: Column) -> Column:
    """Selectivity that an array of (sel, col) has for a column, 1 without a predicate on it."""
    return F.coalesce(F.get(F.filter(cols, lambda y: y["col"] == name), 0)["sel"], F.lit(1.0))


def contains_all(inner: Column, outer: Column) -> Column:
    return F.size(F.array_except(inner, outer)) == 0


def starts_with(longer: Column, shorter: Column) -> Column:
    return F.when(F.size(shorter) == 0, True).otherwise(F.slice(longer, 1, F.greatest(F.size(shorter), F.lit(1))) == shorter)


def joint_sel(preds: Column, tbl) -> Column:
    """Product of the selectivities of a table's predicates (independence)."""
    return product(F.transform(F.filter(preds, lambda p: p["tbl"] == tbl), lambda p: p["sel"]))
