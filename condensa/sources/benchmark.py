"""The benchmark and OLAP workloads as statements: features of each query, flattened into one block, with several literal draws."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..schema import STATEMENT
from .parse import OWNER

#: Foreign keys between neighbouring tables.
KEYS = (
    ("lineitem.l_orderkey", "orders.o_orderkey"), ("lineitem.l_partkey", "part.p_partkey"), ("lineitem.l_suppkey", "supplier.s_suppkey"), ("orders.o_custkey", "customer.c_custkey"),
    ("customer.c_nationkey", "nation.n_nationkey"), ("supplier.s_nationkey", "nation.n_nationkey"), ("nation.n_regionkey", "region.r_regionkey"),
)
#: By query: tables, filtered columns with the share that the first draw keeps, group-by, order-by and other columns.
BENCH = {
    "b1": ("lineitem", {"l_shipdate": 0.9}, "l_linestatus l_returnflag", "l_returnflag l_linestatus", "l_quantity l_extendedprice l_discount l_tax"),
    "b3": ("customer orders lineitem", {"c_mktsegment": 0.2, "o_orderdate": 0.4, "l_shipdate": 0.5}, "l_orderkey o_orderdate", "", "l_extendedprice l_discount"),
    "b5": ("customer orders lineitem supplier nation region", {"r_name": 0.2, "o_orderdate": 0.15}, "n_name", "", "l_extendedprice l_discount"),
    "b6": ("lineitem", {"l_shipdate": 0.15, "l_discount": 0.27, "l_quantity": 0.4}, "", "", "l_extendedprice"),
    "b7": ("supplier lineitem orders customer nation", {"n_name": 0.08, "l_shipdate": 0.3}, "n_name l_shipdate", "n_name l_shipdate", "l_extendedprice l_discount"),
    "b8": ("part lineitem supplier orders customer nation region", {"r_name": 0.2, "o_orderdate": 0.3, "p_type": 0.16}, "o_orderdate", "o_orderdate", "l_extendedprice l_discount n_name"),
    "b9": ("part lineitem supplier orders nation", {"p_name": 0.05}, "n_name o_orderdate", "n_name", "l_extendedprice l_discount l_quantity"),
    "b10": ("customer orders lineitem nation", {"o_orderdate": 0.04, "l_returnflag": 0.33}, "c_custkey c_name c_acctbal n_name", "", "l_extendedprice l_discount"),
    "b12": ("orders lineitem", {"l_returnflag": 0.66, "l_shipdate": 0.15}, "l_linestatus", "l_linestatus", "o_orderpriority"),
    "b13": ("customer orders", {"o_orderstatus": 0.66}, "c_custkey", "", "o_orderkey"),
    "b14": ("lineitem part", {"l_shipdate": 0.013}, "", "", "p_type l_extendedprice l_discount"),
    "b15": ("lineitem supplier", {"l_shipdate": 0.04}, "l_suppkey", "s_suppkey", "l_extendedprice l_discount s_name"),
    "b17": ("lineitem part", {"p_brand": 0.04, "l_quantity": 0.2}, "", "", "l_extendedprice"),
    "b18": ("customer orders lineitem", {"l_quantity": 0.3}, "c_name c_custkey o_orderkey o_orderdate o_totalprice", "o_totalprice o_orderdate", "l_quantity"),
    "b19": ("lineitem part", {"p_brand": 0.12, "l_quantity": 0.5, "p_size": 0.3}, "", "", "l_extendedprice l_discount"),
}
_SALES = "lineitem orders customer nation region"
OLAP = {
    "o1": (_SALES, {"r_name": 0.2}, "n_name", "n_name", "l_extendedprice"),
    "o2": (_SALES, {}, "r_name n_name c_mktsegment", "r_name n_name c_mktsegment", "l_extendedprice"),
    "o3": (_SALES, {"o_orderdate": 0.15}, "o_orderpriority c_mktsegment", "", "l_extendedprice"),
    "o4": ("lineitem part", {"p_type": 0.16}, "p_brand", "p_brand", "l_extendedprice"),
    "o5": ("lineitem part", {}, "p_type p_brand p_size", "p_type p_brand", "l_extendedprice"),
    "o6": ("lineitem orders", {"o_orderdate": 0.3}, "o_orderdate", "o_orderdate", "l_extendedprice"),
    "o7": ("lineitem supplier nation", {"n_name": 0.12}, "s_suppkey", "", "l_extendedprice"),
    "o8": (_SALES + " part", {"r_name": 0.2, "p_type": 0.16}, "r_name p_type o_orderdate", "", "l_extendedprice"),
}


def benchmark_statements(spark: SparkSession, queries: dict[str, tuple], draws: int = 10) -> DataFrame:
    """STATEMENT rows: each query with ``draws`` draws of its literals, which keep a little more of the rows one after the other."""
    full = lambda names: [f"{OWNER[c]}.{c}" for c in names.split()]
    rows = []
    for q, (tables, preds, gb, ob, reqd) in enumerate(queries.values()):
        own = set(tables.split())
        joins = sorted({c for a, b in KEYS if {a.split(".")[0], b.split(".")[0]} <= own for c in (a, b)})
        for draw in range(draws):
            sel = [(OWNER[c], c, "<", None, None, [], min(0.98, round(s * (1 + draw / 20), 6))) for c, s in preds.items()]
            rows.append((q * draws + draw, None, 1.0, "SELECT", sorted(own), joins, sel, sorted(full(reqd)), sorted(full(gb)), full(ob), [], "", [], True))
    return spark.createDataFrame(rows, STATEMENT)
