"""Connected components by contraction, every round a written table, nothing but counts on the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written


def connected_components(edges: DataFrame) -> DataFrame:
    """``node`` and ``root`` (the smallest node of its component) of every node that has an edge and isn't its
    own root. ``edges``: ``a`` and ``b`` of one ordered type; loops, nulls and repeats are ignored.

    In a round each node hooks onto its smallest smaller neighbour, the hooks are flattened by pointer jumping, and
    the edges are relabelled; the graph shrinks until no edge is left. All joins are between written tables, so
    adaptive execution can split the rows of a root that many nodes share.
    """
    left = written(edges.select(F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")).where("a <> b").distinct(), "edges")
    total = None
    while not left.isEmpty():
        hooks = _flattened(written(left.groupBy("hi").agg(F.min("lo").alias("up")), "hooks"))
        to = hooks.select(F.col("hi").alias("was"), "up")
        left = written(
            left.join(to.select(F.col("was").alias("hi"), F.col("up").alias("x")), "hi")
            .join(to.select(F.col("was").alias("lo"), F.col("up").alias("y")), "lo", "left")
            .select(F.col("x"), F.coalesce("y", "lo").alias("y")).where("x <> y")
            .select(F.greatest("x", "y").alias("hi"), F.least("x", "y").alias("lo")).distinct(), "edges")
        if total is None:
            total = hooks
        else:
            moved = total.join(to.withColumnRenamed("up", "next"), total.up == F.col("was"), "left").select("hi", F.coalesce("next", "up").alias("up"))
            total = written(moved.unionByName(hooks), "roots")
    if total is None:
        total = left.select("hi", F.col("lo").alias("up"))
    return total.select(F.col("hi").alias("node"), F.col("up").alias("root"))


def _flattened(hooks: DataFrame) -> DataFrame:
    while True:
        above = hooks.select(F.col("hi").alias("was"), F.col("up").alias("next"))
        jumped = written(hooks.join(above, hooks.up == above.was, "left").select("hi", F.coalesce("next", "up").alias("up"), F.col("next").isNotNull().alias("moved")), "hooks")
        done = jumped.where("moved").isEmpty()
        hooks = jumped.drop("moved")
        if done:
            return hooks
