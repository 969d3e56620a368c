"""Sample-error distance: what an approximate answer loses if the sample was made for another statement."""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from contextlib import contextmanager
from itertools import chain

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def is_aqp(w: DataFrame) -> DataFrame:
    """Statements in scope: COUNT and SUM, with or without selection and groups, no changes."""
    return w.where((F.col("kind") == "SELECT") & (F.size("aggs") > 0) & F.forall("aggs", lambda a: a.startswith("COUNT") | a.startswith("SUM")))


def conditions_of(specs, pure: bool = True) -> list[tuple[int, str]]:
    """(id, condition) of literal statements; pure selections only, or all."""
    return [(s.stmt_id, " AND ".join(c for _, _, c in s.preds) or "TRUE") for s in specs if s.preds and not s.gb or not pure]


def cells(base: DataFrame, conditions: list[tuple[int, str]]) -> DataFrame:
    """``ids`` and ``n``: rows by the set of statements that select them, one scan with map-side counts."""
    hits = F.filter(F.array(*[F.when(F.expr(c), F.lit(i).cast("long")) for i, c in conditions]), lambda x: x.isNotNull())
    return base.select(hits.alias("ids")).groupBy("ids").agg(F.count("*").alias("n"))


def sel_difference(base: DataFrame, conditions: list[tuple[int, str]], mode: str = "cells", stats: DataFrame | None = None, predicates: DataFrame | None = None) -> DataFrame:
    """``src``, ``dst``, ``d``: the share of src's rows that dst doesn't select; 0 where src selects none.

    Modes: ``cells`` (one scan), ``except`` (the difference of the two selections, per pair), ``cbo`` (the optimizer's estimate
    of it), ``sketch`` (theta sketches of row hashes)."""
    ids = [i for i, _ in conditions]
    spark = base.sparkSession
    if mode == "cells":
        c = cells(base, conditions)
        sizes = c.select(F.explode("ids").alias("src"), "n").groupBy("src").agg(F.sum("n").alias("size"))
        both = c.select(F.explode("ids").alias("src"), "ids", "n").select("src", F.explode("ids").alias("dst"), "n").groupBy("src", "dst").agg(F.sum("n").alias("both"))
        every = spark.createDataFrame([(a, b) for a in ids for b in ids if a != b], "src bigint, dst bigint")
        return every.join(sizes, "src", "left").join(both, ["src", "dst"], "left").select("src", "dst", F.round(F.when(F.coalesce("size", F.lit(0)) == 0, 0.0).otherwise(1 - F.coalesce("both", F.lit(0)) / F.col("size")), 6).alias("d"))
    if mode == "sketch":
        rows = base.select(F.xxhash64(*base.columns, F.monotonically_increasing_id()).alias("h"), *[F.expr(c).alias(f"c{i}") for i, c in conditions])
        one = rows.agg(*[F.expr(f"theta_sketch_agg(h, 14) FILTER (WHERE c{i})").alias(f"s{i}") for i in ids])
        pair = F.array(*[F.struct(F.lit(a).cast("long").alias("src"), F.lit(b).cast("long").alias("dst"), F.expr(f"theta_sketch_estimate(s{a})").alias("size"), F.expr(f"theta_sketch_estimate(theta_difference(s{a}, s{b}))").alias("gap")) for a in ids for b in ids if a != b])
        return one.select(F.explode(pair).alias("p")).select("p.src", "p.dst", F.round(F.least(F.lit(1.0), F.when(F.coalesce("p.size", F.lit(0)) == 0, 0.0).otherwise(F.col("p.gap") / F.col("p.size"))), 6).alias("d"))
    if mode == "cbo":
        with _analysed(base) as view:
            size = {i: _estimated_rows(spark, f"SELECT 1 FROM {view} WHERE {c}") for i, c in conditions}
            rows = [(a, b, round(min(1.0, _estimated_rows(spark, f"SELECT 1 FROM {view} WHERE ({x}) AND NOT ({y})") / size[a]) if size[a] else 0.0, 6)) for a, x in conditions for b, y in conditions if a != b]
        return spark.createDataFrame(rows, "src bigint, dst bigint, d double")
    tagged = base.withColumn("_row", F.monotonically_increasing_id())
    out = None
    for a, x in conditions:
        mine = tagged.where(F.expr(x)).select("_row")
        for b, y in conditions:
            if a != b:
                gap = mine.exceptAll(tagged.where(F.expr(y)).select("_row")).agg(F.count("*").alias("gap"))
                row = gap.join(mine.agg(F.count("*").alias("size"))).select(F.lit(a).cast("long").alias("src"), F.lit(b).cast("long").alias("dst"), F.round(F.when(F.col("size") == 0, 0.0).otherwise(F.col("gap") / F.col("size")), 6).alias("d"))
                out = row if out is None else out.unionByName(row)
    return out


@contextmanager
def _analysed(base: DataFrame) -> Iterator[str]:
    """A view of ``base`` whose rows and columns Spark has counted, under an optimizer that estimates by such counts."""
    spark, view = base.sparkSession, f"cbo_{uuid.uuid4().hex}"
    held = {k: spark.conf.get(k) for k in ("spark.sql.cbo.enabled", "spark.sql.statistics.histogram.enabled")}
    base = base.persist()
    try:
        for k in held:
            spark.conf.set(k, "true")
        base.createOrReplaceTempView(view)
        base.count()
        spark.sql(f"ANALYZE TABLE {view} COMPUTE STATISTICS FOR ALL COLUMNS")
        yield view
    finally:
        spark.catalog.dropTempView(view)
        base.unpersist()
        for k, v in held.items():
            spark.conf.set(k, v)


def _estimated_rows(spark, sql: str) -> float:
    return float(str(spark.sql(sql)._jdf.queryExecution().optimizedPlan().stats().rowCount().get()))


def analytic_difference(ranges: DataFrame) -> DataFrame:
    """``src``, ``dst``, ``d`` from ranges alone: 1 minus the product, over the columns that either side filters, of the share of
    src's range that dst's covers (independence; a side without a range on a column has all of it).

    ``ranges``: stmt_id, tbl, col, lo_mass and hi_mass (masses below the range's ends)."""
    ids = ranges.select("stmt_id", "tbl").distinct()
    pair = ids.select(F.col("stmt_id").alias("src"), "tbl").join(ids.select(F.col("stmt_id").alias("dst"), "tbl"), "tbl").where("src <> dst")
    cols = ranges.select("stmt_id", "col")
    used = pair.join(cols.withColumnRenamed("stmt_id", "src"), "src").select("src", "dst", "col").unionByName(pair.join(cols.withColumnRenamed("stmt_id", "dst"), "dst").select("src", "dst", "col")).distinct()
    a = ranges.select(F.col("stmt_id").alias("src"), "col", F.col("lo_mass").alias("a_lo"), F.col("hi_mass").alias("a_hi"))
    b = ranges.select(F.col("stmt_id").alias("dst"), "col", F.col("lo_mass").alias("b_lo"), F.col("hi_mass").alias("b_hi"))
    x = used.join(a, ["src", "col"], "left").join(b, ["dst", "col"], "left").fillna({"a_lo": 0.0, "a_hi": 1.0, "b_lo": 0.0, "b_hi": 1.0})
    own = F.col("a_hi") - F.col("a_lo")
    shared = F.greatest(F.lit(0.0), F.least("a_hi", "b_hi") - F.greatest("a_lo", "b_lo"))
    share = F.when(own <= 0, 1.0).otherwise(shared / F.greatest(own, F.lit(1e-12)))
    return x.groupBy("src", "dst").agg(F.array_sort(F.collect_list(share)).alias("s")).select("src", "dst", F.round(1 - F.aggregate("s", F.lit(1.0), lambda acc, v: acc * v), 6).alias("d"))


def group_counts(base: DataFrame, sets: list[tuple[str, ...]], approx: bool = False) -> DataFrame:
    """``cols`` (joined by commas) and ``n`` groups on each set of columns, without selections; one pass with grouping sets, or sketches."""
    sets = sorted({tuple(sorted(s)) for s in sets if s})
    names = sorted(set(chain.from_iterable(sets)))
    if approx:
        row = base.agg(*[F.approx_count_distinct(F.struct(*s), 0.02).alias(",".join(s)) for s in sets])
        return row.select(F.explode(F.array(*[F.struct(F.lit(",".join(s)).alias("cols"), F.col(f"`{','.join(s)}`").alias("n")) for s in sets])).alias("x")).select("x.*")
    one = base.select(*names).groupingSets([[F.col(c) for c in s] for s in sets], *names).agg(F.grouping_id().alias("g"))
    bits = {s: sum(1 << (len(names) - 1 - k) for k, c in enumerate(names) if c not in s) for s in sets}
    label = F.create_map(*[x for s, g in bits.items() for x in (F.lit(g).cast("long"), F.lit(",".join(s)))])
    return one.groupBy("g").agg(F.count("*").alias("n")).select(F.try_element_at(label, F.col("g").cast("long")).alias("cols"), "n")


def group_distance(spark, specs, counts: DataFrame) -> DataFrame:
    """``src``, ``dst``, ``d`` of grouped statements over the same tables: 1 - groups on the common columns / groups on src's own."""
    g = [(s.stmt_id, ",".join(sorted(s.tables)), sorted(s.gb)) for s in specs if s.gb]
    rows = [(a, b, ",".join(x), ",".join(c for c in x if c in y)) for a, t, x in g for b, u, y in g if a != b and t == u]
    p = spark.createDataFrame(rows, "src bigint, dst bigint, own string, common string")
    n = counts.select("cols", "n")
    return p.join(F.broadcast(n.withColumnRenamed("cols", "own").withColumnRenamed("n", "n_own")), "own").join(F.broadcast(n.withColumnRenamed("cols", "common").withColumnRenamed("n", "n_common")), "common", "left").select("src", "dst", F.round(F.greatest(F.lit(0.0), 1 - F.coalesce("n_common", F.lit(1)) / F.col("n_own")), 6).alias("d"))


def common_sets(specs) -> list[tuple[str, ...]]:
    """The column sets whose numbers of groups the distances of grouped statements need."""
    g = [(tuple(sorted(s.tables)), tuple(sorted(s.gb))) for s in specs if s.gb]
    return sorted({x for _, x in g} | {tuple(c for c in x if c in y) for t, x in g for u, y in g if t == u} - {()})


def aqp_pairs(spark, bases: dict[str, DataFrame], specs) -> DataFrame:
    """PAIR of the sampling task: selections with selections, groups with groups, of the same tables; all else is infinite."""
    out = None
    for tables in sorted({",".join(sorted(s.tables)) for s in specs}):
        mine = [s for s in specs if ",".join(sorted(s.tables)) == tables]
        base, parts = bases[tables], []
        pure = [s for s in mine if s.preds and not s.gb]
        if len(pure) > 1:
            parts.append(sel_difference(base, conditions_of(pure)))
        if sum(bool(s.gb) for s in mine) > 1:
            parts.append(group_distance(spark, mine, group_counts(base, common_sets(mine))))
        for x in parts:
            x = x.select(F.xxhash64(F.lit(tables)).alias("sig_id"), "src", "dst", "d")
            out = x if out is None else out.unionByName(x)
    return out
