"""Measures of compression, time, quality and error."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .advisor import workload_cost


def pct_pruned(w: DataFrame, kept: DataFrame) -> DataFrame:
    """``n``, ``k``, ``pct``."""
    return w.agg(F.count("*").alias("n")).join(kept.agg(F.count("*").alias("k"))).select("n", "k", F.round(100.0 * (F.col("n") - F.col("k")) / F.greatest(F.col("n"), F.lit(1)), 6).alias("pct"))


def efficiency(t_compress: float, t_small: float, t_full: float) -> bool:
    """Whether finding the subset and working on it is faster than the full work."""
    return t_compress + t_small < t_full


def pct_time_saved(t_compress: float, t_small: float, t_full: float) -> float:
    return 100.0 * (1 - (t_compress + t_small) / t_full) if t_full > 0 else 0.0


def overhead_share(t_compress: float, t_small: float) -> float:
    return t_compress / (t_compress + t_small) if t_compress + t_small > 0 else 0.0


def relative_quality_loss(quality: Callable[[object], float], r_full, r_small) -> float:
    """|F(W, R) - F(W, R')| / F(W, R) of any task's quality function over the full workload."""
    full = quality(r_full)
    return abs(full - quality(r_small)) / full if full else 0.0


def pct_quality_loss(w: DataFrame, r_full: DataFrame, r_small: DataFrame) -> float:
    """Rise, in per cent, of the full workload's estimated cost under the recommendation for the subset."""
    full = workload_cost(w, r_full)
    return 100.0 * (workload_cost(w, r_small) - full) / full if full else 0.0


def relative_error(exact: Column, approx: Column) -> Column:
    """|exact - approx| / |exact|; of a zero: 0 if the answer is zero too, else 1."""
    return F.when(exact == 0, F.when(approx == 0, 0.0).otherwise(1.0)).otherwise(F.abs(exact - approx) / F.abs(exact))


def group_errors(exact: DataFrame, approx: DataFrame) -> DataFrame:
    """``stmt_id``, ``grp``, ``err_cnt``, ``err_total``; a group missing on either side counts 1."""
    a = approx.select("stmt_id", "grp", F.col("cnt").alias("cnt_a"), F.col("total").alias("total_a"))
    both = exact.join(a, ["stmt_id", "grp"], "full_outer")
    miss = F.col("cnt").isNull() | F.col("cnt_a").isNull()
    return both.select("stmt_id", "grp", F.when(miss, 1.0).otherwise(relative_error(F.col("cnt"), F.col("cnt_a"))).alias("err_cnt"), F.when(miss, 1.0).otherwise(relative_error(F.col("total"), F.col("total_a"))).alias("err_total"))


def statement_errors(exact: DataFrame, approx: DataFrame) -> DataFrame:
    """``stmt_id``, ``n_groups``, ``err``: the mean over the groups, and over COUNT and SUM."""
    return group_errors(exact, approx).groupBy("stmt_id").agg(F.count("*").alias("n_groups"), F.round(F.avg((F.col("err_cnt") + F.col("err_total")) / 2), 6).alias("err"))


def workload_error(errors: DataFrame, weights: DataFrame | None = None) -> DataFrame:
    """One row ``err``: the mean over statements, weighted if ``weights`` (stmt_id, weight) are given."""
    if weights is None:
        return errors.agg(F.round(F.avg("err"), 6).alias("err"))
    return errors.join(weights.select("stmt_id", "weight"), "stmt_id").agg(F.round(F.sum(F.col("err") * F.col("weight")) / F.sum("weight"), 6).alias("err"))


def distance_calls(w: DataFrame, *, k: int | None = None, rounds: int = 1, kept: int | None = None) -> DataFrame:
    """``search``, ``calls``: logical distance computations: greedy (all ordered pairs of a signature), medoid (assignments and
    re-centring of ``rounds`` rounds at size k, clusters of equal size), samples (dropped times kept)."""
    sizes = w.groupBy("sig_id").agg(F.count("*").alias("m"))
    greedy = sizes.agg(F.coalesce(F.sum(F.col("m") * (F.col("m") - 1)), F.lit(0)).cast("double").alias("calls")).select(F.lit("greedy").alias("search"), "calls")
    n = w.agg(F.count("*").alias("n"))
    out = greedy
    if k:
        out = out.unionByName(n.select(F.lit("medoid").alias("search"), (rounds * ((F.col("n") - k) * k + k * F.pow(F.col("n") / k, F.lit(2)))).cast("double").alias("calls")))
    if kept is not None:
        out = out.unionByName(n.select(F.lit("sample").alias("search"), ((F.col("n") - kept) * kept).cast("double").alias("calls")))
    return out


def estimate_vs_exact(estimated: DataFrame, exact: DataFrame, tol: float = 1e-6) -> DataFrame:
    """``n``, ``over``, ``under``, ``mean_gap`` of estimated against exact distances of the same pairs."""
    both = estimated.select("src", "dst", F.col("d").alias("e")).join(exact.select("src", "dst", F.col("d").alias("x")), ["src", "dst"])
    return both.agg(F.count("*").alias("n"), F.sum((F.col("e") > F.col("x") + tol).cast("long")).alias("over"), F.sum((F.col("e") < F.col("x") - tol).cast("long")).alias("under"), F.round(F.avg(F.abs(F.col("e") - F.col("x"))), 6).alias("mean_gap"))
