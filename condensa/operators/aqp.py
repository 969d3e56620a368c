"""Stand-ins for the approximate-answer task: samples made for a workload, answers, and their errors."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .distance_aqp import cells


def row_hash(seed: int, *key: str):
    """A number in [0, 1) from the md5 of seed and key, the same in every engine that has md5."""
    text = F.concat_ws(":", F.lit(str(seed)), *[F.col(k).cast("string") for k in key])
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("double") / float(1 << 32)


def sample_uniform(base: DataFrame, rate: float, key: list[str], seed: int = 1) -> DataFrame:
    """Rows below a hash threshold, with scale ``_w``."""
    return base.where(row_hash(seed, *key) < rate).withColumn("_w", F.lit(1.0 / rate))


def hit_weights(conditions: list[tuple[int, str]], weights: dict[int, float]):
    """Weight of the statements that select a row, as an expression."""
    total = F.lit(0.0)
    for i, c in conditions:
        total = total + F.when(F.expr(c), float(weights[i])).otherwise(0.0)
    return total


def sample_weighted(base: DataFrame, conditions, weights: dict[int, float], rows: float, key: list[str], seed: int = 1, floor: float = 0.1) -> DataFrame:
    """A row's chance grows with the weight of the statements that select it (``floor`` for none); ``_w`` is one over the chance."""
    h = hit_weights(conditions, weights) + floor
    total = base.agg(F.coalesce(F.sum(h), F.lit(1.0))).first()[0]
    p = F.least(F.lit(1.0), h * float(rows / total))
    return base.withColumn("_p", p).where(row_hash(seed, *key) < F.col("_p")).withColumn("_w", 1 / F.col("_p")).drop("_p")


def allocation(base: DataFrame, conditions, weights: dict[int, float], rows: float) -> DataFrame:
    """``ids``, ``n``, ``take``: rows of each cell (same selecting statements), and how many the sample takes: shares by
    weight times size; at least one where the sample has room for two a cell (else a part of one: its rows' chance)."""
    c = cells(base, conditions)
    w = F.create_map(*[x for i, v in weights.items() for x in (F.lit(i).cast("long"), F.lit(float(v)))])
    c = c.withColumn("v", F.col("n") * (F.lit(0.1) + F.aggregate("ids", F.lit(0.0), lambda acc, i: acc + F.coalesce(F.try_element_at(w, i), F.lit(0.0)))))
    total = F.sum("v").over(Window.partitionBy())
    share, room = rows * F.col("v") / total, F.count("*").over(Window.partitionBy()) * 2 <= rows
    return c.withColumn("take", F.least(F.col("n").cast("double"), F.when(room, F.greatest(F.lit(1.0), F.ceil(share).cast("double"))).otherwise(share))).select("ids", "n", "take")


def sample_stratified(base: DataFrame, conditions, weights: dict[int, float], rows: float, key: list[str], seed: int = 1) -> DataFrame:
    """Each cell keeps rows under its own hash threshold take / n; ``_w`` = n / take. No sort: the thresholds are broadcast, at most
    one for each distinct outcome of the predicates."""
    hits = F.filter(F.array(*[F.when(F.expr(c), F.lit(i).cast("long")) for i, c in conditions]), lambda x: x.isNotNull())
    plan = allocation(base, conditions, weights, rows).select(F.col("ids").alias("_ids"), (F.col("take") / F.col("n")).alias("_p"))
    return base.withColumn("_ids", hits).join(plan, "_ids").where(row_hash(seed, *key) < F.col("_p")).withColumn("_w", 1 / F.col("_p")).drop("_p", "_ids")


def answers(rows: DataFrame, specs, weight: str | None = None) -> DataFrame:
    """``stmt_id``, ``grp``, ``cnt``, ``total`` of COUNT and SUM statements in one scan: every row goes to the statements that select it."""
    one = F.lit(1.0) if weight is None else F.col(weight)
    kinds = []
    for s in specs:
        cond = F.expr(" AND ".join(c for _, _, c in s.preds) or "TRUE")
        grp = F.concat_ws("|", *[F.col(c).cast("string") for c in s.gb]) if s.gb else F.lit("")
        value = next((a[4:-1] for a in s.aggs if a.startswith("SUM")), None)
        kinds.append(F.when(cond, F.struct(F.lit(s.stmt_id).cast("long").alias("stmt_id"), grp.alias("grp"), (F.col(value) if value else F.lit(0.0)).cast("double").alias("v"))))
    hit = rows.select(F.explode(F.filter(F.array(*kinds), lambda x: x.isNotNull())).alias("h"), one.alias("w"))
    return hit.groupBy("h.stmt_id", "h.grp").agg(F.sum("w").alias("cnt"), F.sum(F.col("w") * F.col("h.v")).alias("total"))


def exact_answer(base: DataFrame, specs) -> DataFrame:
    return answers(base, specs)


def approx_answer(sample: DataFrame, specs) -> DataFrame:
    return answers(sample, specs, "_w")
