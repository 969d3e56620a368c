"""Fixed schemas of the engine's tables."""

PRED = "struct<tbl:string,col:string,op:string,lo:double,hi:double,vals:array<string>,sel:double>"
STATEMENT = (
    f"stmt_id bigint, sql string, weight double, kind string, tables array<string>, join_cols array<string>, preds array<{PRED}>, "
    "reqd array<string>, gb array<string>, ob array<string>, aggs array<string>, target string, set_cols array<string>, has_query boolean"
)
PAIR = "sig_id bigint, src bigint, dst bigint, d double"
#: Distances by profile: ``k`` is a statement's own profile in its signature, ``near`` the profiles at a finite distance, least first.
NEAR = "sig_id bigint, stmt_id bigint, weight double, k int, near array<struct<d:double,k:int>>"
#: Rows of per-signature state (arrays over its profiles) up to which it is broadcast; beyond it is joined on the signature.
BROADCAST_PROFILES = 200_000
ASSIGNMENT = "src bigint, dst bigint, d double, wd double"
COMPRESSED = "stmt_id bigint, weight double, weight_adj double, n_absorbed bigint"
TRACE = "sig_id bigint, step int, stmt_id bigint, d_min double, total_after double"

PAGE_BYTES = 8192
#: Columns of the base tables that statements may name, with their widths in bytes (None: a string's mean width).
COLUMNS: dict[str, dict[str, int | None]] = {
    "lineitem": {"l_orderkey": 8, "l_partkey": 8, "l_suppkey": 8, "l_linenumber": 4, "l_quantity": 8, "l_extendedprice": 8, "l_discount": 8, "l_tax": 8, "l_returnflag": None, "l_linestatus": None, "l_shipdate": 8},
    "orders": {"o_orderkey": 8, "o_custkey": 8, "o_orderstatus": None, "o_totalprice": 8, "o_orderdate": 8, "o_orderpriority": None},
    "customer": {"c_custkey": 8, "c_name": None, "c_nationkey": 4, "c_acctbal": 8, "c_mktsegment": None},
    "part": {"p_partkey": 8, "p_name": None, "p_brand": None, "p_type": None, "p_size": 4, "p_retailprice": 8},
    "supplier": {"s_suppkey": 8, "s_name": None, "s_nationkey": 4, "s_acctbal": 8},
    "nation": {"n_nationkey": 4, "n_name": None, "n_regionkey": 4},
    "region": {"r_regionkey": 4, "r_name": None},
}
