"""Workloads: literal ones over the star tables, one statement per event, and a synthetic generator."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schema import STATEMENT
from .tables import load_table


@dataclass(frozen=True)
class Spec:
    """A literal statement. Predicates are (table, column, condition), the condition in SQL that any engine reads."""

    stmt_id: int
    tables: tuple[str, ...]
    preds: tuple[tuple[str, str, str], ...] = ()
    reqd: tuple[str, ...] = ()
    gb: tuple[str, ...] = ()
    ob: tuple[str, ...] = ()
    weight: float = 1.0
    kind: str = "SELECT"
    joins: tuple[str, ...] = ()
    target: str = ""
    set_cols: tuple[str, ...] = ()
    has_query: bool = True
    aggs: tuple[str, ...] = field(default=())


L, O, C, P = "lineitem", "orders", "customer", "part"
LO = ("lineitem.l_orderkey", "orders.o_orderkey")

FIXED = (
    Spec(1, (L,), ((L, "l_quantity", "l_quantity < 3"),), ("lineitem.l_extendedprice",)),
    Spec(2, (L,), ((L, "l_quantity", "l_quantity < 4"),), ("lineitem.l_extendedprice",), weight=2),
    Spec(3, (L,), ((L, "l_quantity", "l_quantity < 6"),), ("lineitem.l_discount", "lineitem.l_extendedprice")),
    Spec(4, (L,), ((L, "l_quantity", "l_quantity < 26"),), ("lineitem.l_extendedprice",), gb=("lineitem.l_returnflag",)),
    Spec(5, (L,), ((L, "l_quantity", "l_quantity > 48"),), ("lineitem.l_extendedprice",), ob=("lineitem.l_shipdate",)),
    Spec(6, (L,), ((L, "l_quantity", "l_quantity > 1"),), ("lineitem.l_extendedprice",), gb=("lineitem.l_linestatus", "lineitem.l_returnflag"), weight=3),
    Spec(7, (L,), ((L, "l_discount", "l_discount <= 0.01"),), ("lineitem.l_quantity",)),
    Spec(8, (L,), ((L, "l_discount", "l_discount <= 0.05"),), ("lineitem.l_extendedprice", "lineitem.l_quantity")),
    Spec(9, (L,), ((L, "l_tax", "l_tax <= 0.02"), (L, "l_quantity", "l_quantity < 26"))),
    Spec(10, (L,), ((L, "l_returnflag", "l_returnflag = 'R'"), (L, "l_discount", "l_discount <= 0.05")), gb=("lineitem.l_linestatus",)),
    Spec(11, (L,), ((L, "l_shipdate", "l_shipdate < DATE '1996-01-01'"),), ob=("lineitem.l_shipdate", "lineitem.l_quantity")),
    Spec(12, (L,), ((L, "l_extendedprice", "l_extendedprice > 95000"),), weight=0.5),
    Spec(13, (O,), ((O, "o_totalprice", "o_totalprice < 20000"),), ("orders.o_orderdate",)),
    Spec(14, (O,), ((O, "o_totalprice", "o_totalprice < 45000"),), ("orders.o_orderdate",), ob=("orders.o_orderdate",)),
    Spec(15, (O,), ((O, "o_totalprice", "o_totalprice < 250000"),)),
    Spec(16, (O,), ((O, "o_orderstatus", "o_orderstatus = 'F'"), (O, "o_totalprice", "o_totalprice < 250000")), gb=("orders.o_orderpriority",)),
    Spec(17, (O,), ((O, "o_orderdate", "o_orderdate < DATE '1995-06-01'"),), ob=("orders.o_orderdate",)),
    Spec(18, (O,), ((O, "o_orderpriority", "o_orderpriority = '1-URGENT'"),), gb=("orders.o_orderstatus",)),
    Spec(19, (C,), ((C, "c_acctbal", "c_acctbal < 0"),), weight=4),
    Spec(20, (C,), ((C, "c_acctbal", "c_acctbal < 5000"),), gb=("customer.c_mktsegment",)),
    Spec(21, (C,), ((C, "c_mktsegment", "c_mktsegment = 'BUILDING'"), (C, "c_acctbal", "c_acctbal < 5000"))),
    Spec(22, (C,), ((C, "c_nationkey", "c_nationkey < 3"),)),
    Spec(23, (P,), ((P, "p_size", "p_size <= 5"),), ob=("part.p_retailprice",)),
    Spec(24, (P,), ((P, "p_type", "p_type = 'PROMO'"),), ("part.p_size",)),
    Spec(25, (L, O), ((L, "l_quantity", "l_quantity > 48"), (O, "o_orderstatus", "o_orderstatus = 'F'")), ("lineitem.l_extendedprice",), gb=("orders.o_orderpriority",), joins=LO),
    Spec(26, (L, O), ((L, "l_quantity", "l_quantity > 47"), (O, "o_orderpriority", "o_orderpriority = '1-URGENT'")), gb=("lineitem.l_returnflag", "orders.o_orderpriority"), joins=LO, weight=2),
    Spec(27, (O,), kind="INSERT", target=O, has_query=False, weight=5),
    Spec(28, (O,), kind="INSERT", target=O, has_query=False, weight=3),
    Spec(29, (L,), ((L, "l_quantity", "l_quantity < 3"),), kind="UPDATE", target=L, set_cols=("l_discount",)),
    Spec(30, (L,), ((L, "l_quantity", "l_quantity < 4"),), kind="UPDATE", target=L, set_cols=("l_discount",)),
)
#: Statements few enough for enumeration of all subsets: those over lineitem alone.
FIXED12 = FIXED[:12]

#: Three statements of the weight example: two ranges of one column, one of another.
EX3 = (
    Spec(1, (C,), ((C, "c_acctbal", "c_acctbal < 2000"),)),
    Spec(2, (C,), ((C, "c_acctbal", "c_acctbal < 3000"),)),
    Spec(3, (C,), ((C, "c_nationkey", "c_nationkey < 3"),)),
)
EX4 = (Spec(1, (L,), ((L, "l_quantity", "l_quantity > 48"),)), Spec(2, (L,), ((L, "l_quantity", "l_quantity > 1"),)))
#: Two statements over the same three columns, whose orders by selectivity differ.
EX5 = (
    Spec(1, (L,), ((L, "l_quantity", "l_quantity < 6"), (L, "l_discount", "l_discount <= 0.02"), (L, "l_tax", "l_tax <= 0.01"))),
    Spec(2, (L,), ((L, "l_quantity", "l_quantity < 26"), (L, "l_discount", "l_discount <= 0.01"), (L, "l_tax", "l_tax <= 0.03"))),
)

#: Sixteen aggregate statements of the sampling task: pure selections, then grouped ones.
AQP = (
    *(Spec(k + 1, (L,), ((L, c.split()[0], c),), aggs=("COUNT", "SUM(l_extendedprice)")) for k, c in enumerate((
        "l_quantity < 5", "l_quantity < 10", "l_quantity < 25", "l_quantity > 40", "l_discount <= 0.02", "l_discount <= 0.05", "l_tax <= 0.03", "l_extendedprice > 60000"))),
    Spec(9, (L,), gb=("l_returnflag",), aggs=("COUNT", "SUM(l_extendedprice)")),
    Spec(10, (L,), gb=("l_linestatus", "l_returnflag"), aggs=("COUNT", "SUM(l_extendedprice)")),
    Spec(11, (L,), gb=("l_linenumber", "l_linestatus", "l_returnflag"), aggs=("COUNT", "SUM(l_extendedprice)")),
    Spec(12, (L,), gb=("l_linenumber",), aggs=("COUNT", "SUM(l_extendedprice)")),
    Spec(13, (O,), gb=("o_orderpriority",), aggs=("COUNT", "SUM(o_totalprice)")),
    Spec(14, (O,), gb=("o_orderpriority", "o_orderstatus"), aggs=("COUNT", "SUM(o_totalprice)")),
    Spec(15, (O,), gb=("o_orderstatus",), aggs=("COUNT", "SUM(o_totalprice)")),
    Spec(16, (O,), ((O, "o_totalprice", "o_totalprice < 100000"),), aggs=("COUNT", "SUM(o_totalprice)")),
)


def sql_of(s: Spec) -> str:
    where = " AND ".join([*(c for _, _, c in s.preds), *([f"{s.joins[0].split('.')[1]} = {s.joins[1].split('.')[1]}"] if s.joins else [])])
    tail = (f" WHERE {where}" if where else "") + (f" GROUP BY {', '.join(s.gb)}" if s.gb else "") + (f" ORDER BY {', '.join(s.ob)}" if s.ob else "")
    if s.kind == "INSERT":
        return f"INSERT INTO {s.target} VALUES (1, 1, 'O', 1.0, TIMESTAMP_NTZ '2024-01-01 00:00:00', '5-LOW')"
    if s.kind == "UPDATE":
        return f"UPDATE {s.target} SET {', '.join(f'{c} = 0' for c in s.set_cols)}{tail}"
    out = [*s.gb, *(c for c in s.reqd if c not in s.gb), *s.aggs]
    if s.gb and not s.aggs:
        out = [*s.gb, "COUNT(*)", *(f"SUM({c})" for c in s.reqd)]
    return f"SELECT {', '.join(out) or 'COUNT(*)'} FROM {', '.join(s.tables)}{tail}"


def sql_text() -> Column:
    """The SQL text of a STATEMENT row."""
    number = lambda x: x.cast("decimal(18,4)").cast("string")
    value = lambda p: F.when(F.size(p["vals"]) > 0, F.concat(F.lit("'"), F.get(p["vals"], 0), F.lit("'"))).otherwise(number(F.coalesce(p["hi"], p["lo"])))
    conditions = F.transform("preds", lambda p: F.concat_ws(" ", F.concat_ws(".", p["tbl"], p["col"]), p["op"], value(p)))
    joined = F.when(F.size("join_cols") > 0, F.array(F.concat_ws(" = ", "join_cols"))).otherwise(F.array().cast("array<string>"))
    clause = lambda word, parts, by: F.when(F.size(parts) > 0, F.concat(F.lit(f" {word} "), F.concat_ws(by, parts))).otherwise("")
    where = clause("WHERE", F.concat(conditions, joined), " AND ")
    aggs = F.transform("aggs", lambda a: F.when(a == "COUNT", "COUNT(*)").otherwise(a))
    shown = F.concat_ws(", ", "gb", F.array_except("reqd", "gb"), aggs)
    source = F.concat(F.lit(" FROM "), F.concat_ws(", ", "tables"), where)
    select = F.concat(F.lit("SELECT "), F.when(shown == "", "COUNT(*)").otherwise(shown), source, clause("GROUP BY", F.col("gb"), ", "), clause("ORDER BY", F.col("ob"), ", "))
    return (
        F.when((F.col("kind") == "INSERT") & ~F.col("has_query"), F.concat(F.lit("INSERT INTO "), "target", F.lit(" VALUES (1, 1, 'O', 1.0, TIMESTAMP_NTZ '2024-01-01 00:00:00', '5-LOW')")))
        .when(F.col("kind") == "INSERT", F.concat(F.lit("INSERT INTO "), "target", F.lit(" SELECT *"), source))
        .when(F.col("kind") == "UPDATE", F.concat(F.lit("UPDATE "), "target", F.lit(" SET "), F.concat_ws(", ", F.transform("set_cols", lambda c: F.concat(c, F.lit(" = 0")))), where))
        .when(F.col("kind") == "DELETE", F.concat(F.lit("DELETE FROM "), "target", where)).otherwise(select)
    )


def selectivities(spark: SparkSession, sf_dir: str, specs) -> DataFrame:
    """``stmt_id``, ``tbl``, ``col``, ``sel``: exact fractions, one scan a table for all its predicates."""
    out = None
    for t in sorted({t for s in specs for t, _, _ in s.preds}):
        mine = [(s.stmt_id, c, cond) for s in specs for tt, c, cond in s.preds if tt == t]
        conditions = list(dict.fromkeys(cond for _, _, cond in mine))
        hit = load_table(spark, sf_dir, t).agg(F.count("*").alias("n"), *[F.sum(F.when(F.expr(c), 1).otherwise(0)).alias(f"h{k}") for k, c in enumerate(conditions)])
        rows = F.array(*[F.struct(F.lit(i).cast("long").alias("stmt_id"), F.lit(t).alias("tbl"), F.lit(c).alias("col"), F.col(f"h{conditions.index(cond)}").alias("hits")) for i, c, cond in mine])
        part = hit.select("n", F.explode(rows).alias("r")).select("r.stmt_id", "r.tbl", "r.col", F.when(F.col("n") > 0, F.coalesce("r.hits", F.lit(0)) / F.col("n")).otherwise(F.lit(0.0)).alias("sel"))
        out = part if out is None else out.unionByName(part)
    return out


def from_specs(spark: SparkSession, sf_dir: str, specs) -> DataFrame:
    """STATEMENT rows of literal statements, with exact selectivities."""
    rows = [(s.stmt_id, sql_of(s), float(s.weight), s.kind, sorted(s.tables), sorted(s.joins), sorted(s.reqd), sorted(s.gb), list(s.ob), list(s.aggs), s.target, sorted(s.set_cols), s.has_query) for s in specs]
    base = spark.createDataFrame(rows, "stmt_id bigint, sql string, weight double, kind string, tables array<string>, join_cols array<string>, reqd array<string>, gb array<string>, ob array<string>, aggs array<string>, target string, set_cols array<string>, has_query boolean")
    none = F.lit(None).cast("double")
    pred = F.struct("tbl", "col", F.lit("").alias("op"), none.alias("lo"), none.alias("hi"), F.lit(None).cast("array<string>").alias("vals"), "sel")
    sels = selectivities(spark, sf_dir, specs)
    preds = sels.groupBy("stmt_id").agg(F.array_sort(F.collect_list(pred)).alias("preds")) if sels is not None else spark.createDataFrame([], "stmt_id bigint, preds array<string>")
    empty = F.from_json(F.lit("[]"), STATEMENT.split("preds ")[1].split(", reqd")[0])
    return base.join(F.broadcast(preds), "stmt_id", "left").withColumn("preds", F.coalesce("preds", empty)).select(*[c.split()[0] for c in STATEMENT.replace("struct<tbl:string,col:string,op:string,lo:double,hi:double,vals:array<string>,sel:double>", "x").split(", ")])


def _pred(tbl: str, col: str, op: str, lo: Column | None = None, hi: Column | None = None, vals=()) -> Column:
    number = lambda x: F.lit(None).cast("double") if x is None else x.cast("double")
    return F.struct(F.lit(tbl).alias("tbl"), F.lit(col).alias("col"), F.lit(op).alias("op"), number(lo).alias("lo"), number(hi).alias("hi"), F.array(*map(F.lit, vals)).cast("array<string>").alias("vals"), F.lit(None).cast("double").alias("sel"))


def workload_from_events(spark: SparkSession, sf_dir: str, profile: str = "mixed", limit: int | None = None) -> DataFrame:
    """One statement an event, by arithmetic on its fields. Profiles: ``mixed``; ``updates`` (nine in ten are changes);
    ``dss`` (joins, groups and orders only). ``limit``: the first so many events (a size parameter of experiments)."""
    e = load_table(spark, sf_dir, "events").select("event_id", "event_type", F.coalesce("value", F.lit(0.0)).alias("v"), F.coalesce(F.get_json_object("props", "$.k").cast("int"), F.lit(0)).alias("k"))
    if limit is not None:
        e = e.where(F.col("event_id") < limit)
    k, v, kind = F.col("k"), F.col("v"), F.col("event_type")
    if profile == "updates":
        kind = F.when(F.col("event_id") % 10 != 0, "error").otherwise(kind)
    if profile == "dss":
        e = e.where(~F.col("event_type").isin("view", "click", "error"))
    e = e.withColumn("shape", kind)
    s = F.col("shape")
    arr = lambda *x: F.array(*x).cast("array<string>")
    strings = lambda *x: arr(*map(F.lit, x))
    some = lambda cond, x: F.when(cond, F.array(x)).otherwise(F.array().cast(f"array<{_PRED}>"))
    ins, upd, dele = (k % 7 != 0) & (k % 3 == 0), (k % 7 != 0) & (k % 3 == 1), (k % 7 != 0) & (k % 3 == 2)
    preds = F.when(s == "view", F.concat(F.array(_pred(L, "l_quantity", "<", hi=1 + v / 4)), some(k % 3 == 0, _pred(L, "l_discount", "<=", hi=(k % 11) / 100)))) \
        .when(s == "click", F.concat(F.array(_pred(O, "o_totalprice", "<", hi=1500 * v)), some(k % 2 == 0, _pred(O, "o_orderstatus", "=", vals=("F",))))) \
        .when(s == "purchase", F.array(_pred(L, "l_quantity", ">", lo=50 - v / 4))) \
        .when(s == "signup", F.array(_pred(C, "c_acctbal", "<", hi=60 * v - 1000))) \
        .when(upd, F.array(_pred(L, "l_quantity", "<", hi=1 + v / 4))).when(dele | (k % 7 == 0), F.array(_pred(O, "o_totalprice", "<", hi=300 * v))) \
        .otherwise(F.array().cast(f"array<{_PRED}>"))
    none = strings()
    return e.select(
        F.col("event_id").alias("stmt_id"),
        F.lit(None).cast("string").alias("sql"),
        F.lit(1.0).alias("weight"),
        F.when(s != "error", "SELECT").when(k % 7 == 0, "INSERT").when(k % 3 == 0, "INSERT").when(k % 3 == 1, "UPDATE").otherwise("DELETE").alias("kind"),
        F.when(s == "view", strings(L)).when(s == "click", strings(O)).when(s == "purchase", strings(L, O)).when((s == "signup") & (k % 2 == 1), strings(C, "nation")).when(s == "signup", strings(C))
        .when(upd, strings(L)).otherwise(strings(O)).alias("tables"),
        F.when(s == "purchase", strings(*LO)).when((s == "signup") & (k % 2 == 1), strings("customer.c_nationkey", "nation.n_nationkey")).otherwise(none).alias("join_cols"),
        preds.alias("preds"),
        F.when(s == "view", F.when(k % 2 == 1, strings("lineitem.l_extendedprice", "lineitem.l_tax")).otherwise(strings("lineitem.l_extendedprice"))).when(s == "click", strings("orders.o_custkey")).when(s == "purchase", strings("lineitem.l_extendedprice")).otherwise(none).alias("reqd"),
        F.when(s == "purchase", F.when(k % 3 == 0, strings("lineitem.l_returnflag")).when(k % 3 == 1, strings("orders.o_orderpriority")).otherwise(strings("lineitem.l_returnflag", "orders.o_orderpriority")))
        .when((s == "signup") & (k % 3 == 1), strings("customer.c_mktsegment")).when((s == "signup") & (k % 3 == 2), strings("customer.c_nationkey")).otherwise(none).alias("gb"),
        F.when((s == "view") & (k % 5 == 0), strings("lineitem.l_shipdate")).when((s == "click") & (k % 7 == 0), strings("orders.o_orderdate", "orders.o_totalprice")).when((s == "click") & (k % 4 == 0), strings("orders.o_orderdate")).otherwise(none).alias("ob"),
        F.when(s == "purchase", strings("SUM(l_extendedprice)")).when(s == "signup", strings("COUNT")).otherwise(none).alias("aggs"),
        F.when(s != "error", "").when(upd, L).otherwise(O).alias("target"),
        F.when((s == "error") & upd, strings("l_discount")).otherwise(none).alias("set_cols"),
        (~((s == "error") & ins)).alias("has_query"),
    )


_PRED = "struct<tbl:string,col:string,op:string,lo:double,hi:double,vals:array<string>,sel:double>"


def generate_workload(spark: SparkSession, n: int, *, joins: int = 1, gb: int = 2, ob: int = 1, sel: int = 2, pct_change: int = 0, templates: int = 12, seed: int = 1) -> DataFrame:
    """``n`` statements of ``templates`` shapes by arithmetic on the row number: up to ``joins`` joins, ``gb`` group-by
    columns, ``ob`` order-by columns, ``sel`` predicates, and ``pct_change`` per cent changes."""
    r = lambda salt, m, *by: F.pmod(F.xxhash64(F.lit(seed), F.lit(salt), *by), F.lit(m)).cast("int")
    base = spark.range(n).select(F.col("id").alias("stmt_id"), r("t", templates, F.col("id")).alias("t"))
    t, i = F.col("t"), F.col("stmt_id")
    u = lambda salt: r(salt, 10_000, i) / 10_000.0
    change = r("c", 100, i) < pct_change
    joined = (r("j", joins + 1, t) > 0) & ~change
    pred = lambda k: F.element_at(F.array(
        _pred(L, "l_quantity", "<", hi=1 + 49 * u(f"q{k}")), _pred(L, "l_discount", "<=", hi=F.floor(u(f"d{k}") * 11) / 100), _pred(L, "l_tax", "<=", hi=F.floor(u(f"x{k}") * 9) / 100), _pred(L, "l_extendedprice", "<", hi=1000 + 100_000 * u(f"e{k}"))), r(f"p{k}", 4, t) + 1)
    preds = F.array_distinct(F.array(*[pred(k) for k in range(max(1, sel))]))
    # One predicate a column: the first of each stays.
    preds = F.filter(preds, lambda x, k: F.size(F.filter(F.slice(preds, 1, F.greatest(k, F.lit(1))), lambda y: (k > 0) & (y["col"] == x["col"]))) == 0)
    pick = lambda salt, names, most: F.slice(F.array(*map(F.lit, names)), r(salt, len(names) - max(1, most) + 1, t) + 1, r(salt + "n", most + 1, t)).cast("array<string>") if most else F.array().cast("array<string>")
    none = F.array().cast("array<string>")
    return base.select(
        "stmt_id", F.lit(None).cast("string").alias("sql"), F.lit(1.0).alias("weight"),
        F.when(change, "UPDATE").otherwise("SELECT").alias("kind"),
        F.when(joined, F.array(F.lit(L), F.lit(O))).otherwise(F.array(F.lit(L))).alias("tables"),
        F.when(joined, F.array(*map(F.lit, LO))).otherwise(none).alias("join_cols"),
        preds.alias("preds"),
        F.when(change, none).otherwise(F.array_sort(pick("r", ("lineitem.l_extendedprice", "lineitem.l_partkey", "lineitem.l_suppkey"), 2))).alias("reqd"),
        F.when(change, none).otherwise(F.array_sort(pick("g", ("lineitem.l_linestatus", "lineitem.l_returnflag", "lineitem.l_linenumber", "lineitem.l_shipdate"), gb))).alias("gb"),
        F.when(change, none).otherwise(pick("o", ("lineitem.l_shipdate", "lineitem.l_quantity", "lineitem.l_discount"), ob)).alias("ob"),
        none.alias("aggs"), F.when(change, L).otherwise("").alias("target"), F.when(change, F.array(F.lit("l_tax"))).otherwise(none).alias("set_cols"), F.lit(True).alias("has_query"),
    )
