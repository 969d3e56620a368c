"""The exact optimum of small workloads, by enumeration of all subsets in Spark."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def compress_exact(w: DataFrame, p: DataFrame, delta: float, most: int = 16) -> DataFrame:
    """One row: ``k``, ``loss`` and ``kept`` (ids, joined by commas) of the smallest feasible set, then the least loss, then the smallest ids."""
    ids = [r[0] for r in w.select("stmt_id").orderBy("stmt_id").collect()]
    n = len(ids)
    if not 0 < n <= most:
        raise ValueError(f"enumeration is for 1 to {most} statements, not {n}")
    spark = w.sparkSession
    bit = F.create_map(*[x for k, i in enumerate(ids) for x in (F.lit(i), F.lit(k))])
    # Per statement its neighbours in order of distance: the first that a subset has is the nearest kept one.
    near = p.groupBy("src").agg(F.array_sort(F.collect_list(F.struct("d", F.try_element_at(bit, F.col("dst")).alias("b")))).alias("near"))
    all_rows = w.select(F.col("stmt_id").alias("src"), "weight").join(near, "src", "left").agg(F.array_sort(F.collect_list(F.struct(F.col("src"), F.try_element_at(bit, F.col("src")).alias("b"), "weight", "near"))).alias("stmts"))
    masks = spark.range(1, 1 << n).withColumnRenamed("id", "mask")
    # Powers of two by position.
    powers = F.array(*[F.lit(1 << k).cast("long") for k in range(n)])
    inside = lambda b: F.col("mask").bitwiseAND(F.get(powers, b)) != 0
    loss = F.aggregate("stmts", F.lit(0.0), lambda acc, s: acc + F.when(inside(s["b"]), 0.0).otherwise(s["weight"] * F.coalesce(F.get(F.filter(s["near"], lambda x: inside(x["b"])), 0)["d"], F.lit(1e300))))
    kept = F.array_join(F.transform(F.filter("stmts", lambda s: inside(s["b"])), lambda s: s["src"].cast("string")), ",")
    key = F.array_sort(F.transform(F.filter("stmts", lambda s: inside(s["b"])), lambda s: s["src"]))
    tried = masks.crossJoin(F.broadcast(all_rows)).select("mask", F.bit_count("mask").cast("long").alias("k"), F.round(loss, 6).alias("loss"), kept.alias("kept"), key.alias("ids")).where(F.col("loss") < delta)
    return tried.orderBy("k", "loss", "ids").limit(1).select("k", "loss", "kept")
