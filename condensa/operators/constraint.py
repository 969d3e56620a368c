"""The constraint: the weighted loss of what is dropped, under several linkages.

What is kept is laid out as one row of arrays over profiles for each signature, so that the statements are only projected.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .pairs import as_near, beside, laid


def kept_frame(spark, kept) -> DataFrame:
    """``stmt_id`` rows of kept ids, given as a DataFrame or as literal ids."""
    return kept.select("stmt_id") if isinstance(kept, DataFrame) else spark.createDataFrame([(int(k),) for k in kept], "stmt_id bigint")


def reached(near: DataFrame, kept: DataFrame) -> DataFrame:
    """The statements that aren't kept, each with its nearest kept one: ``sig_id``, ``stmt_id``, ``weight``, ``d`` and ``dst`` (null:
    none in reach; ties: the smallest id), and for other linkages the greatest and the mean distance (``d_max``, ``d_avg``) to the
    kept ones of its signature (null: one is out of reach, or there is none)."""
    kept = kept.select("stmt_id")
    held = near.select("sig_id", "k", "stmt_id").join(kept, "stmt_id", "left_semi").groupBy("sig_id", "k").agg(F.min("stmt_id").alias("dst"), F.count("*").alias("n"))
    places = near.select("sig_id", "k").distinct().persist()
    state = laid(places, held, F.struct("dst", "n"), "held")
    rows = beside(near.join(kept, "stmt_id", "left_anti"), state, places.count())
    to = F.transform(F.filter("near", lambda x: F.get("held", x["k"]).isNotNull()), lambda x: F.struct(x["d"], F.get("held", x["k"])["dst"].alias("dst"), F.get("held", x["k"])["n"].alias("n")))
    rows = rows.withColumn("to", to).withColumn("every", F.aggregate("held", F.lit(0).cast("long"), lambda acc, x: acc + F.coalesce(x["n"], F.lit(0))))
    some = F.aggregate("to", F.lit(0).cast("long"), lambda acc, x: acc + x["n"])
    whole = (some == F.col("every")) & (some > 0)
    least = F.array_min(F.transform("to", lambda x: F.struct(x["d"], x["dst"])))
    mean = F.aggregate("to", F.lit(0.0), lambda acc, x: acc + x["n"] * x["d"]) / some
    return rows.withColumn("m", least).select("sig_id", "stmt_id", "weight", F.col("m.d").alias("d"), F.col("m.dst").alias("dst"), F.when(whole, F.array_max(F.transform("to", lambda x: x["d"]))).alias("d_max"), F.when(whole, mean).alias("d_avg"))


def linked(w: DataFrame, p: DataFrame, kept: DataFrame, linkage: str = "min") -> DataFrame:
    """``src``, ``weight`` and ``d`` of every dropped statement: its distance to the kept ones by ``linkage``, null if
    infinite. For ``max`` and ``avg`` the kept statements of its own partition count, and a missing pair is infinite."""
    r = reached(as_near(w, p), kept)
    return r.select(F.col("stmt_id").alias("src"), "weight", F.col({"min": "d", "max": "d_max", "avg": "d_avg"}[linkage]).alias("d"))


def loss_row(w: DataFrame, p: DataFrame, kept: DataFrame, linkage: str = "min") -> DataFrame:
    """One row: ``loss`` (null: infinite) of dropping what isn't kept."""
    l = linked(w, p, kept, linkage)
    return l.agg(F.sum(F.when(F.col("d").isNull(), 1).otherwise(0)).alias("lost"), F.coalesce(F.sum(F.col("weight") * F.col("d")), F.lit(0.0)).alias("x")).select(F.when(F.coalesce("lost", F.lit(0)) == 0, F.round("x", 6)).alias("loss"))


def total_loss(w: DataFrame, p: DataFrame, kept: DataFrame, linkage: str = "min") -> float:
    loss = loss_row(w, p, kept, linkage).first()["loss"]
    return float("inf") if loss is None else loss


def feasible(w: DataFrame, p: DataFrame, kept: DataFrame, delta: float, linkage: str = "min") -> bool:
    """Strictly below the limit."""
    return total_loss(w, p, kept, linkage) < delta


def assign(w: DataFrame, p: DataFrame, kept: DataFrame) -> DataFrame:
    """ASSIGNMENT: each dropped statement with its nearest kept one (ties: the smallest id) and its weighted loss."""
    r = reached(as_near(w, p), kept).where("dst is not null")
    return r.select(F.col("stmt_id").alias("src"), "dst", "d", F.round(F.col("weight") * F.col("d"), 6).alias("wd"))


def delta_index(w: DataFrame, share: float = 0.10) -> float:
    """A limit as a share of the workload's cost without indexes."""
    return float(w.agg(F.round(share * F.coalesce(F.sum(F.col("weight") * F.col("cost0")), F.lit(0.0)), 6)).first()[0])


def delta_aqp(w: DataFrame, average: float) -> float:
    """A limit on the average error, as the sum that the constraint compares with."""
    return float(w.agg(F.round(average * F.coalesce(F.sum("weight"), F.lit(0.0)), 6)).first()[0])


def kmedian_cost(graph: DataFrame, medians) -> DataFrame:
    """One row ``cost``: sum over the other nodes of the least cost to a median. ``graph``: src, dst, d."""
    m = kept_frame(graph.sparkSession, medians).select(F.col("stmt_id").alias("dst"))
    return graph.join(m, "dst", "left_semi").join(m.select(F.col("dst").alias("src")), "src", "left_anti").groupBy("src").agg(F.min("d").alias("d")).agg(F.round(F.coalesce(F.sum("d"), F.lit(0.0)), 6).alias("cost"))
