"""As-of, range and interval joins by bins of time: no window or equal key is wider than a bin, so a hot key is spread over its bins."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

HOUR = 3_600_000_000


def micros(ts: str | Column) -> Column:
    """Microseconds since the epoch."""
    return F.unix_micros((F.col(ts) if isinstance(ts, str) else ts).cast("timestamp"))


def _bin(x: Column, width: int) -> Column:
    return F.floor(x / F.lit(width))


def as_of(left: DataFrame, right: DataFrame, width: int = HOUR) -> DataFrame:
    """Every row of ``left`` (key, id, at) with ``found``, the id of the last row of ``right`` (key, id, at) of its key at or before it:
    of rows at one time the largest id, null where there is none. Rows of a null key or time find nothing and are not found.

    A bin's last row is carried over to later bins through a table of one row a key and bin; inside a bin one window looks back."""
    known = right.where("key is not null and at is not null")
    both = left.select("key", "id", "at", F.lit(1).alias("side")).unionByName(known.select("key", "id", "at", F.lit(0).alias("side"))).withColumn("bin", _bin(F.col("at"), width))
    bins = both.groupBy("key", "bin").agg(F.max(F.when(F.col("side") == 0, F.struct("at", "id"))).alias("newest"))
    before = Window.partitionBy("key").orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)
    carried = bins.select("key", "bin", F.last("newest", ignorenulls=True).over(before)["id"].alias("carried")).where("carried is not null")
    inside = Window.partitionBy("key", "bin").orderBy("at", "side", F.when(F.col("side") == 0, F.col("id"))).rowsBetween(Window.unboundedPreceding, 0)
    seen = both.withColumn("seen", F.last(F.when(F.col("side") == 0, F.col("id")), ignorenulls=True).over(inside)).where("side = 1")
    found = F.when(F.col("key").isNotNull() & F.col("at").isNotNull(), F.coalesce("seen", "carried"))
    return seen.join(carried, ["key", "bin"], "left").select("key", "id", "at", found.alias("found"))


def in_range(points: DataFrame, spans: DataFrame, width: int = HOUR) -> DataFrame:
    """``span`` and ``point``, the ids of each span (key, id, lo, hi) and point (key, id, at) of one key with lo <= at <= hi. Nulls match nothing."""
    covered = spans.where("lo <= hi").select("key", F.col("id").alias("span"), "lo", "hi", F.explode(F.sequence(_bin(F.col("lo"), width), _bin(F.col("hi"), width))).alias("bin"))
    placed = points.select("key", F.col("id").alias("point"), "at", _bin(F.col("at"), width).alias("bin"))
    return covered.join(placed, ["key", "bin"]).where("at between lo and hi").select("span", "point")


def overlapping(a: DataFrame, b: DataFrame, width: int = HOUR) -> DataFrame:
    """``a`` and ``b``, the ids of spans (key, id, lo, hi) of one key that share a time, ends included. Two spans meet in every bin that both
    cover; the one where the later of them begins counts, so each pair comes once. Nulls match nothing."""
    sides = [x.where("lo <= hi").select("key", F.struct("id", "lo", "hi").alias(n), F.explode(F.sequence(_bin(F.col("lo"), width), _bin(F.col("hi"), width))).alias("bin")) for x, n in ((a, "x"), (b, "y"))]
    met = sides[0].join(sides[1], ["key", "bin"]).where((F.col("x.lo") <= F.col("y.hi")) & (F.col("y.lo") <= F.col("x.hi")))
    return met.where(F.col("bin") == _bin(F.greatest("x.lo", "y.lo"), width)).select(F.col("x.id").alias("a"), F.col("y.id").alias("b"))
