"""Table and column statistics, selectivity estimates, statement costs."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.arrays import joint_sel
from ..schema import COLUMNS, PAGE_BYTES
from ..sources.tables import load_table


NUMERIC = (("lineitem", "l_quantity"), ("lineitem", "l_discount"), ("lineitem", "l_tax"), ("lineitem", "l_extendedprice"), ("orders", "o_totalprice"), ("customer", "c_acctbal"))


def table_stats(spark: SparkSession, sf_dir: str, tables=tuple(COLUMNS)) -> DataFrame:
    """``tbl``, ``n_rows``, ``row_bytes`` and ``pages`` of each table; strings count with their mean width."""
    parts = []
    for t in tables:
        cols = COLUMNS[t]
        wide = sum(w for w in cols.values() if w)
        mean = [F.coalesce(F.avg(F.octet_length(c)), F.lit(0.0)) for c, w in cols.items() if w is None]
        parts.append(load_table(spark, sf_dir, t).agg(F.count("*").alias("n_rows"), F.round(reduce(lambda a, b: a + b, mean, F.lit(float(wide))), 6).alias("row_bytes")).select(F.lit(t).alias("tbl"), "n_rows", "row_bytes"))
    return reduce(DataFrame.unionByName, parts).withColumn("pages", F.ceil(F.col("n_rows") * F.col("row_bytes") / PAGE_BYTES).cast("long"))


def column_widths(spark: SparkSession, sf_dir: str, tables=tuple(COLUMNS)) -> DataFrame:
    """``tbl``, ``col`` ("table.column") and ``width`` in bytes."""
    parts = []
    for t in tables:
        pairs = [F.struct(F.lit(f"{t}.{c}").alias("col"), (F.lit(float(w)) if w else F.round(F.coalesce(F.avg(F.octet_length(c)), F.lit(0.0)), 6)).alias("width")) for c, w in COLUMNS[t].items()]
        parts.append(load_table(spark, sf_dir, t).agg(F.array(*pairs).alias("x")).select(F.lit(t).alias("tbl"), F.explode("x").alias("x")).select("tbl", "x.col", "x.width"))
    return reduce(DataFrame.unionByName, parts)


def column_stats(spark: SparkSession, sf_dir: str, columns=NUMERIC, buckets: int = 64) -> DataFrame:
    """``tbl``, ``col``, ``n_rows``, ``nulls``, ``lo``, ``hi`` and equi-depth ``bounds`` of numeric columns, one scan a table."""
    parts = []
    for t in sorted({t for t, _ in columns}):
        mine = [c for tt, c in columns if tt == t]
        steps = [k / buckets for k in range(buckets + 1)]
        row = F.array(*[F.struct(F.lit(c).alias("col"), F.count("*").alias("n_rows"), F.sum(F.col(c).isNull().cast("long")).alias("nulls"), F.min(F.col(c).cast("double")).alias("lo"), F.max(F.col(c).cast("double")).alias("hi"), F.percentile_approx(F.col(c).cast("double"), steps, 10_000).alias("bounds")) for c in mine])
        parts.append(load_table(spark, sf_dir, t).agg(row.alias("x")).select(F.lit(t).alias("tbl"), F.explode("x").alias("x")).select("tbl", "x.*"))
    return reduce(DataFrame.unionByName, parts)


def all_statistics(spark: SparkSession, sf_dir: str, tables=tuple(COLUMNS), buckets: int = 64) -> dict[str, list]:
    """The rows of table_stats, column_widths, column_stats and value_shares: one scan a table, a row a column of the schema on the driver."""
    steps, parts = [k / buckets for k in range(buckets + 1)], []
    none = F.lit(None).cast("array<double>")
    for t in tables:
        numbers = {c for tt, c in NUMERIC if tt == t}
        cols = [F.struct(F.lit(c).alias("col"), (F.lit(float(width)) if width else F.round(F.coalesce(F.avg(F.octet_length(c)), F.lit(0.0)), 6)).alias("width"), (F.percentile_approx(F.col(c).cast("double"), steps, 10_000) if c in numbers else none).alias("bounds")) for c, width in COLUMNS[t].items()]
        wide = sum(x for x in COLUMNS[t].values() if x)
        mean = [F.coalesce(F.avg(F.octet_length(c)), F.lit(0.0)) for c, x in COLUMNS[t].items() if x is None]
        parts.append(load_table(spark, sf_dir, t).agg(F.count("*").alias("n_rows"), F.round(reduce(lambda a, b: a + b, mean, F.lit(float(wide))), 6).alias("row_bytes"), F.array(*cols).alias("cols")).select(F.lit(t).alias("tbl"), "n_rows", "row_bytes", F.ceil(F.col("n_rows") * F.col("row_bytes") / PAGE_BYTES).cast("long").alias("pages"), "cols"))
    rows = reduce(DataFrame.unionByName, parts).collect()
    columns = [{"tbl": r["tbl"], "col": c["col"], "bounds": c["bounds"]} for r in rows for c in r["cols"] if (r["tbl"], c["col"]) in NUMERIC]
    return {"tables": rows, "widths": [{"tbl": r["tbl"], "col": f"{r['tbl']}.{c['col']}", "width": c["width"]} for r in rows for c in r["cols"]], "columns": columns, "shares": value_shares(spark, sf_dir).collect()}


def value_shares(spark: SparkSession, sf_dir: str, columns=(("orders", "o_orderstatus"),)) -> DataFrame:
    """``tbl``, ``col``, ``value`` and ``share`` of discrete columns."""
    parts = [load_table(spark, sf_dir, t).groupBy(F.col(c).cast("string").alias("value")).agg(F.count("*").alias("n")).select(F.lit(t).alias("tbl"), F.lit(c).alias("col"), "value", "n") for t, c in columns]
    out = []
    for p in parts:
        total = p.agg(F.sum("n").alias("total"))
        out.append(p.join(F.broadcast(total)).select("tbl", "col", "value", (F.col("n") / F.col("total")).alias("share")))
    return reduce(DataFrame.unionByName, out)


def below(bounds: Column, x: Column) -> Column:
    """Share of values up to ``x`` by interpolation between equi-depth bounds."""
    k = F.size(F.filter(bounds, lambda b: b <= x))
    lo, hi = F.get(bounds, k - 1), F.get(bounds, k)
    steps = F.size(bounds) - 1
    return F.when(k == 0, 0.0).when(k > steps, 1.0).otherwise((k - 1 + F.coalesce(F.try_divide(x - lo, hi - lo), F.lit(0.0))) / steps)


def _rows(x) -> list:
    return x.collect() if isinstance(x, DataFrame) else x


def estimate_selectivity(w: DataFrame, columns, shares) -> DataFrame:
    """Fill ``sel`` of ranges from bounds and of equalities from value shares (DataFrames, or their rows).

    The statistics (one row a referenced column, collected: their number is the schema's) become a literal map, so
    the statements are only projected."""
    bounds = F.create_map(*[x for r in _rows(columns.select("tbl", "col", "bounds") if isinstance(columns, DataFrame) else columns) for x in (F.lit(f"{r['tbl']}.{r['col']}"), F.array(*map(F.lit, r["bounds"] or [0.0])))])
    values = [x for r in _rows(shares) for x in (F.lit(f"{r[0]}.{r[1]}={r[2]}"), F.lit(r[3]))]
    value = F.create_map(*values) if values else F.from_json(F.lit("{}"), "map<string,double>")

    def sel(p: Column) -> Column:
        own = F.try_element_at(bounds, F.concat_ws(".", p["tbl"], p["col"]))
        equal = F.aggregate(p["vals"], F.lit(0.0), lambda acc, x: acc + F.coalesce(F.try_element_at(value, F.concat(p["tbl"], F.lit("."), p["col"], F.lit("="), x)), F.lit(0.0)))
        return F.coalesce(F.when(p["op"] == "=", equal).when(p["op"].isin("<", "<="), below(own, p["hi"])).when(p["op"] == ">", 1 - below(own, p["lo"])), F.lit(1.0))

    return w.withColumn("preds", F.transform("preds", lambda p: p.withField("sel", F.least(F.lit(1.0), F.greatest(F.lit(0.0), sel(p))))))


def with_tables(w: DataFrame, stats, widths=None) -> DataFrame:
    """Adds ``tabs`` (a table's pages, joint selectivity, columns by rising selectivity, required columns, widths),
    ``cost0`` (pages scanned without indexes, at least one) and ``touched`` (rows of the target that a change touches).

    Selectivities are held within [1/rows, 1] and predicates that keep everything leave the column lists; both keep
    the zero-distance property. ``stats`` and ``widths`` have a row a table or column of the schema and become literals."""
    rows = {r["tbl"]: r for r in _rows(stats)}
    wide = {r["col"]: r["width"] for r in _rows(widths)} if widths is not None else {}
    number = lambda f: F.create_map(*[x for t, r in rows.items() for x in (F.lit(t), F.lit(float(f(r))))])
    pages, n_rows, row_bytes = number(lambda r: max(1, r["pages"])), number(lambda r: max(1, r["n_rows"])), number(lambda r: r["row_bytes"])
    width = F.create_map(*[x for c, v in wide.items() for x in (F.lit(c), F.lit(float(v)))]) if wide else None

    def tab(t: Column) -> Column:
        mine = F.filter("preds", lambda p: p["tbl"] == t)
        held = lambda s: F.least(F.lit(1.0), F.greatest(s, 1 / F.try_element_at(n_rows, t)))
        cols = F.array_sort(F.transform(F.filter(mine, lambda p: p["sel"] < 1), lambda p: F.struct(held(p["sel"]).alias("sel"), p["col"].alias("col"))))
        reqd = F.filter("reqd", lambda c: F.substring_index(c, ".", 1) == t)
        total = F.aggregate(reqd, F.lit(0.0), lambda acc, c: acc + F.coalesce(F.try_element_at(width, c), F.lit(8.0))) if width is not None else F.lit(0.0)
        return F.struct(t.alias("tbl"), F.try_element_at(pages, t).alias("pages"), F.aggregate(cols, F.lit(1.0), lambda acc, c: acc * c["sel"]).alias("joint"), cols.alias("cols"), reqd.alias("reqd"), total.alias("reqd_width"), F.try_element_at(row_bytes, t).alias("row_bytes"), F.try_element_at(n_rows, t).alias("n_rows"))

    out = w.withColumn("tabs", F.transform(F.array_sort("tables"), tab))
    out = out.withColumn("cost0", F.greatest(F.lit(1.0), F.aggregate("tabs", F.lit(0.0), lambda acc, t: acc + t["pages"])))
    target = F.get(F.filter("tabs", lambda t: t["tbl"] == F.col("target")), 0)
    return out.withColumn("touched", F.when(F.col("target") == "", 0.0).when(~F.col("has_query"), 1.0).otherwise(F.coalesce(target["n_rows"] * target["joint"], F.lit(1.0))))


def statement_cost(w: DataFrame, source: str = "pages", observed: str = "seconds") -> DataFrame:
    """``stmt_id``, ``cost0`` by scanned pages, by the optimizer's plan size (one plan a distinct text) or from a column of the log."""
    if source == "pages":
        return w.select("stmt_id", "cost0")
    if source == "observed":
        return w.select("stmt_id", F.col(observed).cast("double").alias("cost0"))
    spark = w.sparkSession
    texts = [r[0] for r in w.select("sql").where("sql like 'SELECT%'").distinct().collect()]  # templates, not statements
    sizes = [(t, float(str(spark.sql(t)._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))) for t in texts]
    known = spark.createDataFrame(sizes, "sql string, plan_bytes double")
    return w.join(F.broadcast(known), "sql", "left").select("stmt_id", F.coalesce("plan_bytes", F.lit(1.0)).alias("cost0"))


__all__ = ["all_statistics", "below", "column_stats", "column_widths", "estimate_selectivity", "joint_sel", "statement_cost", "table_stats", "value_shares", "with_tables"]
