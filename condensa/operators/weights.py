"""Weights of what stays: nothing moved, plain addition, or scaled by benefit."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .distance_index import benefit
from .pairs import SIDE


def benefit_pairs(w: DataFrame, assignment: DataFrame) -> DataFrame:
    """``i``, ``j``, ``a``: benefit of each dropped statement from its kept one's indexes, and of each kept one from its own."""
    side = F.struct(*SIDE)
    both = assignment.select(F.col("src").alias("i"), F.col("dst").alias("j")).unionByName(assignment.select(F.col("dst").alias("i"), F.col("dst").alias("j")).distinct())
    x = both.join(w.select(F.col("stmt_id").alias("i"), side.alias("x")), "i").join(w.select(F.col("stmt_id").alias("j"), side.alias("y")), "j")
    return x.select("i", "j", F.round(benefit(F.col("x"), F.col("y")), 6).alias("a"))


def transfer_weights(w: DataFrame, kept: DataFrame, assignment: DataFrame, mode: str = "benefit", table: DataFrame | None = None, share: Callable[[Column, Column], Column] | None = None) -> DataFrame:
    """COMPRESSED. Modes: ``none``; ``add``; ``benefit`` (a dropped statement counts by its benefit from the kept one's indexes
    in units of the kept one's own; 1 where that is 0). ``table``: benefits (i, j, a) instead of the model's; ``share``: a
    function of the two statements' structs instead of either."""
    base = w.join(kept.select("stmt_id"), "stmt_id", "left_semi").select("stmt_id", "weight")
    moved = assignment.select("src", "dst").join(w.select(F.col("stmt_id").alias("src"), F.col("weight").alias("w")), "src")
    if mode == "none":
        moved = moved.withColumn("part", F.lit(0.0))
    elif mode == "add":
        moved = moved.withColumn("part", F.lit(1.0))
    elif share is not None:
        side = F.struct(*SIDE)
        moved = moved.join(w.select(F.col("stmt_id").alias("src"), side.alias("x")), "src").join(w.select(F.col("stmt_id").alias("dst"), side.alias("y")), "dst").withColumn("part", share(F.col("x"), F.col("y")))
    else:
        a = benefit_pairs(w, assignment) if table is None else table
        cross = a.select(F.col("i").alias("src"), F.col("j").alias("dst"), F.col("a").alias("a_ij"))
        own = a.where("i = j").select(F.col("j").alias("dst"), F.col("a").alias("a_jj"))
        moved = moved.join(cross, ["src", "dst"], "left").join(own, "dst", "left").withColumn("part", F.when(F.col("a_jj") > 0, F.coalesce("a_ij", F.lit(0.0)) / F.col("a_jj")).otherwise(1.0))
    got = moved.groupBy(F.col("dst").alias("stmt_id")).agg(F.sum(F.col("w") * F.col("part")).alias("more"), F.count("*").alias("n"))
    return base.join(got, "stmt_id", "left").select("stmt_id", "weight", F.round(F.col("weight") + F.coalesce("more", F.lit(0.0)), 6).alias("weight_adj"), F.coalesce("n", F.lit(0)).cast("long").alias("n_absorbed"))
