"""Progressive samples: uniform or by signature, grown until the constraint holds. Samples are nested."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .constraint import total_loss
from .pairs import as_near


def ranked(w: DataFrame, seed: int = 1, stratified: bool = True) -> DataFrame:
    """``stmt_id``, ``sig_id``, ``place`` and ``n`` (size of its stratum): ranks by a hash of seed and id, once for all fractions."""
    r = F.md5(F.concat(F.lit(f"{seed}:"), F.col("stmt_id").cast("string")))
    if stratified:
        return w.select("stmt_id", "sig_id", F.row_number().over(Window.partitionBy("sig_id").orderBy(r, "stmt_id")).alias("place"), F.count("*").over(Window.partitionBy("sig_id")).alias("n"))
    # A global rank without one task: positions inside ranges of the hash's first byte, and the counts of ranges before.
    cells = w.select("stmt_id", "sig_id", r.alias("r")).withColumn("cell", F.substring("r", 1, 2))
    counts = cells.groupBy("cell").agg(F.count("*").alias("c"))
    before = counts.withColumn("before", F.coalesce(F.sum("c").over(Window.orderBy("cell").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).withColumn("n", F.sum("c").over(Window.partitionBy()))
    own = F.row_number().over(Window.partitionBy("cell").orderBy("r", "stmt_id"))
    return cells.withColumn("own", own).join(F.broadcast(before), "cell").select("stmt_id", "sig_id", (F.col("own") + F.col("before")).alias("place"), "n")


def sample_at(ranks: DataFrame, f: float, least: int = 1) -> DataFrame:
    """``stmt_id`` of the sample of fraction ``f``."""
    return ranks.where(F.col("place") <= F.greatest(F.lit(least), F.ceil(F.col("n") * F.lit(f)))).select("stmt_id")


def _grow(w, p, delta, ranks, f0, m, least) -> tuple[DataFrame, int]:
    f, rounds = f0, 0
    ranks, p = ranks.persist(), as_near(w, p).persist()
    while True:
        rounds += 1
        kept = sample_at(ranks, min(1.0, f), least)
        if f >= 1.0 or total_loss(w, p, kept) < delta:
            return kept, rounds
        f *= m


def compress_uniform(w: DataFrame, p: DataFrame, delta: float, *, f0: float = 0.05, m: float = 1.5, seed: int = 1) -> DataFrame:
    return _grow(w, p, delta, ranked(w, seed, False), f0, m, 1)[0]


def compress_stratified(w: DataFrame, p: DataFrame, delta: float, *, f0: float = 0.05, m: float = 1.5, min_per_stratum: int = 1, seed: int = 1) -> DataFrame:
    return _grow(w, p, delta, ranked(w, seed, True), f0, m, min_per_stratum)[0]


def clusters_missed(w: DataFrame, kept: DataFrame) -> DataFrame:
    """``sig`` of signatures that a sample has no statement of."""
    held = w.join(kept.select("stmt_id"), "stmt_id", "left_semi").select("sig_id").distinct()
    return w.select("sig_id", "sig").distinct().join(held, "sig_id", "left_anti").select("sig")
