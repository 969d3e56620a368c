"""Signatures: statements with different ones are infinitely far apart, so they are the join key of all pairs."""

from __future__ import annotations

from math import log

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def signature(w: DataFrame, task: str = "index", s0: float = 0.1, split: bool = True, lead: bool = False, mixed_step: float | None = None) -> DataFrame:
    """Adds ``sig`` and ``sig_id``. For indexes: kind, change target and columns, tables, join columns and, with
    ``split``, one bit a table for a joint selectivity of at most ``s0`` (needs ``tabs``). For samples: the tables.

    ``lead`` adds each table's most selective column. It breaks up a signature with too many statements for one task; distances
    across the parts then count as infinite, an overestimate, which costs compression but not quality. ``mixed_step`` does the same for changes
    with a query: it adds how many rows they touch, in steps of that relative width, for only those that touch about as many can stand for each
    other."""
    tables = F.concat_ws(",", F.array_sort("tables"))
    if task == "aqp":
        sig = tables
    else:
        parts = [F.col("kind"), F.col("target"), F.concat_ws(",", "set_cols"), F.col("has_query").cast("string"), tables, F.concat_ws(",", F.array_sort("join_cols"))]
        if split:
            parts.append(F.concat_ws("", F.transform("tabs", lambda t: F.when((F.size(t["cols"]) > 0) & (t["joint"] <= s0), "1").otherwise("0"))))
        if lead:
            parts.append(F.concat_ws(",", F.transform("tabs", lambda t: F.coalesce(F.get(t["cols"], 0)["col"], F.lit("")))))
        if mixed_step is not None:
            parts.append(F.when((F.col("kind") != "SELECT") & F.col("has_query"), F.floor(F.log(F.greatest("touched", F.lit(1e-9))) / log(1 + mixed_step)).cast("string")))
        sig = F.concat_ws("|", *parts)
    return w.withColumn("sig", sig).withColumn("sig_id", F.xxhash64("sig"))


def partition_counts(w: DataFrame) -> DataFrame:
    """``n_tables``, ``n_statements``, ``n_signatures``: how the number of partitions grows with the tables."""
    return w.groupBy(F.size("tables").cast("long").alias("n_tables")).agg(F.count("*").alias("n_statements"), F.countDistinct("sig").alias("n_signatures"))
