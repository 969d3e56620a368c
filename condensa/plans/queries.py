"""Every method, variant, baseline, measure and workload as a query over a folder of tables, with its SQL where there is one."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import advisor, aqp, constraint, distance_aqp, measures, search_greedy, search_medoid, search_sample, time_joins, weights
from ..operators import pairs as pair_ops
from ..operators.distance_index import prefix_share
from ..operators.search_exact import compress_exact
from ..operators.signature import partition_counts, signature
from ..operators.stats import column_stats, table_stats
from ..sources.stage import staged
from ..sources.tables import load_table, register_views
from ..functions.udtf import register_all
from ..sources.parse import extract_features
from ..sources.workloads import AQP, EX3, EX4, EX5, FIXED, FIXED12, selectivities, sql_text, workload_from_events
from ..streaming import capture
from . import experiments, oracle
from .benchmark_queries import BENCH
from .compress import column_gap_task, compress, events_workload, fixed_workload, index_task

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def _w(spark, sf_dir, specs=FIXED, split=True) -> DataFrame:
    return staged(signature(fixed_workload(spark, sf_dir, specs), split=split), "statements")


def _p(w: DataFrame, **options) -> DataFrame:
    return staged(pair_ops.pairs(w, **options), "pairs")


def _keep(spark) -> DataFrame:
    return constraint.kept_frame(spark, oracle.fixed_kept())


# --- joins by time ---


def _moments(spark, sf_dir, kind: str | None = None) -> DataFrame:
    e = load_table(spark, sf_dir, "events")
    return (e if kind is None else e.where(F.col("event_type") == kind)).select(F.col("user_id").alias("key"), F.col("event_id").alias("id"), time_joins.micros("ts").alias("at"))


def _spans(spark, sf_dir, kind: str, hours: int) -> DataFrame:
    return _moments(spark, sf_dir, kind).select("key", "id", F.col("at").alias("lo"), (F.col("at") + hours * time_joins.HOUR).alias("hi"))


_SPANS = "SELECT x.event_id AS {a}, y.event_id AS {b} FROM events x JOIN events y ON x.user_id = y.user_id AND x.event_type = '{of}'"
query("join_as_of", "SELECT x.user_id AS key, x.event_id AS id, (SELECT y.event_id FROM events y WHERE y.event_type = 'click' AND y.user_id = x.user_id AND y.ts <= x.ts ORDER BY y.ts DESC, y.event_id DESC LIMIT 1) AS found FROM events x WHERE x.event_type = 'purchase'")(
    lambda s, d: time_joins.as_of(_moments(s, d, "purchase"), _moments(s, d, "click"), 24 * time_joins.HOUR).drop("at")
)
query("join_range", _SPANS.format(a="span", b="point", of="signup") + " AND y.ts BETWEEN x.ts AND x.ts + INTERVAL 24 HOUR")(lambda s, d: time_joins.in_range(_moments(s, d), _spans(s, d, "signup", 24), 24 * time_joins.HOUR))
query("join_interval", _SPANS.format(a="a", b="b", of="purchase") + " AND y.event_type = 'error' AND x.ts <= y.ts + INTERVAL 6 HOUR AND y.ts <= x.ts + INTERVAL 24 HOUR")(
    lambda s, d: time_joins.overlapping(_spans(s, d, "purchase", 24), _spans(s, d, "error", 6), 24 * time_joins.HOUR)
)

# --- statistics, log and features ---

query("table_stats", f"SELECT * FROM ({oracle.stats_sql()})")(lambda s, d: table_stats(s, d))
query("column_stats", " UNION ALL ".join(f"SELECT '{t}' AS tbl, '{c}' AS col, count(*) AS n_rows, count(*) - count({c}) AS nulls, CAST(min({c}) AS DOUBLE) AS lo, CAST(max({c}) AS DOUBLE) AS hi FROM {t}" for t, c in (("lineitem", "l_quantity"), ("lineitem", "l_discount"), ("lineitem", "l_tax"), ("lineitem", "l_extendedprice"), ("orders", "o_totalprice"), ("customer", "c_acctbal"))))(lambda s, d: column_stats(s, d).drop("bounds"))
query("selectivity_exact", f"SELECT stmt_id, tbl, col, round(sel, 6) AS sel FROM ({oracle.selectivity_sql(FIXED)})")(lambda s, d: selectivities(s, d, FIXED).withColumn("sel", F.round("sel", 6)))
query("selectivity_joint", oracle.prelude() + " SELECT stmt_id, tbl, round(joint, 6) AS joint FROM tab")(lambda s, d: fixed_workload(s, d).select("stmt_id", F.explode("tabs").alias("t")).select("stmt_id", "t.tbl", F.round("t.joint", 6).alias("joint")))
query("cost0_pages", oracle.prelude() + " SELECT stmt_id, cost0 FROM feat")(lambda s, d: fixed_workload(s, d).select("stmt_id", "cost0"))
query("selectivity_ex4", f"SELECT stmt_id, round(sel, 6) AS sel, sel <= 0.1 AS selective FROM ({oracle.selectivity_sql(EX4)})")(lambda s, d: selectivities(s, d, EX4).select("stmt_id", F.round("sel", 6).alias("sel"), (F.col("sel") <= 0.1).alias("selective")))


@query("selectivity_histogram")
def _(s, d):
    """Estimated beside exact selectivities of the one-range statements."""
    w = events_workload(s, d)
    return w.select("stmt_id", F.explode("preds").alias("p")).select("stmt_id", "p.tbl", "p.col", F.round("p.sel", 6).alias("sel"))


_K = "coalesce(CAST(json_extract_string(props, '$.k') AS INTEGER), 0)"
query("log_kinds", f"""SELECT CASE WHEN event_type <> 'error' THEN 'SELECT' WHEN k % 7 = 0 OR k % 3 = 0 THEN 'INSERT' WHEN k % 3 = 1 THEN 'UPDATE' ELSE 'DELETE' END AS kind, count(*) AS n FROM (SELECT event_type, {_K} AS k FROM events) GROUP BY 1""")(
    lambda s, d: workload_from_events(s, d).groupBy("kind").agg(F.count("*").alias("n")))
query("log_templates", f"""SELECT event_type, k % 2 AS k2, k % 3 AS k3, count(*) AS n FROM (SELECT event_type, {_K} AS k FROM events) GROUP BY ALL""")(
    lambda s, d: load_table(s, d, "events").select("event_type", F.coalesce(F.get_json_object("props", "$.k").cast("int"), F.lit(0)).alias("k")).groupBy("event_type", (F.col("k") % 2).alias("k2"), (F.col("k") % 3).alias("k3")).agg(F.count("*").alias("n")))
query("features_events", f"""SELECT event_id AS stmt_id, CASE event_type WHEN 'view' THEN 'lineitem' WHEN 'click' THEN 'orders' WHEN 'purchase' THEN 'lineitem,orders' WHEN 'signup' THEN CASE WHEN k % 2 = 1 THEN 'customer,nation' ELSE 'customer' END
 ELSE CASE WHEN k % 7 <> 0 AND k % 3 = 1 THEN 'lineitem' ELSE 'orders' END END AS tables,
 CASE event_type WHEN 'view' THEN CASE WHEN k % 3 = 0 THEN 2 ELSE 1 END WHEN 'click' THEN CASE WHEN k % 2 = 0 THEN 2 ELSE 1 END WHEN 'purchase' THEN 1 WHEN 'signup' THEN 1 ELSE CASE WHEN k % 7 <> 0 AND k % 3 = 0 THEN 0 ELSE 1 END END AS n_preds,
 CASE WHEN event_type = 'view' AND k % 5 = 0 THEN 'lineitem.l_shipdate' WHEN event_type = 'click' AND k % 7 = 0 THEN 'orders.o_orderdate,orders.o_totalprice' WHEN event_type = 'click' AND k % 4 = 0 THEN 'orders.o_orderdate' ELSE '' END AS ob
 FROM (SELECT event_id, event_type, {_K} AS k FROM events)""")(
    lambda s, d: workload_from_events(s, d).select("stmt_id", F.concat_ws(",", "tables").alias("tables"), F.size("preds").alias("n_preds"), F.concat_ws(",", "ob").alias("ob")))


@query("log_weights", f"SELECT event_type, k % 3 AS shape, CAST(count(*) AS DOUBLE) AS weight FROM (SELECT event_type, {_K} AS k FROM events) GROUP BY ALL")
def _(s, d):
    return capture.weights(load_table(s, d, "events"))


# --- signatures ---

query("sig_index_base", oracle.prelude(split=False) + " SELECT stmt_id, sig FROM feat")(lambda s, d: _w(s, d, split=False).select("stmt_id", "sig"))
query("sig_index_split", oracle.prelude() + " SELECT stmt_id, sig FROM feat")(lambda s, d: _w(s, d).select("stmt_id", "sig"))
query("sig_aqp", f"SELECT stmt_id, tables AS sig FROM ({SQL['features_events']}) JOIN events ON event_id = stmt_id WHERE event_type IN ('purchase', 'signup')")(
    lambda s, d: signature(distance_aqp.is_aqp(workload_from_events(s, d)), "aqp").select("stmt_id", "sig"))
query("partition_growth", oracle.prelude() + " SELECT CAST(len(string_split(tables, ',')) AS BIGINT) AS n_tables, count(*) AS n_statements, count(DISTINCT sig) AS n_signatures FROM feat GROUP BY 1")(lambda s, d: partition_counts(_w(s, d)))

# --- index-loss distance ---


@query("dist_sel_ex5", oracle.ex5_sql())
def _(s, d):
    """The share that the first statement reads beyond its own with the first p columns of the second one's index."""
    cols = selectivities(s, d, EX5).groupBy("stmt_id").agg(F.array_sort(F.collect_list(F.struct("sel", "col"))).alias("cols"))
    side = lambda i, name: cols.where(F.col("stmt_id") == i).select(F.col("cols").alias(name))
    own = lambda p: F.aggregate(F.slice(F.col("a"), 1, p), F.lit(1.0), lambda acc, c: acc * c["sel"])
    one = s.range(1, 4).select(F.col("id").alias("p")).crossJoin(side(1, "a")).crossJoin(side(2, "b"))
    return one.select("p", F.round(prefix_share(F.col("a"), F.col("b"), F.col("p").cast("int")) - own(F.col("p").cast("int")), 6).alias("share"))


def _term(name: str, column: str, **options) -> None:
    sql = oracle.prelude(strict=bool(options.get("strict")), width=options.get("reqd") == "width")
    query(name, sql + f" SELECT src, dst, {column} AS d FROM pair")(lambda s, d: pair_ops.pair_terms(_w(s, d), **options).select("src", "dst", F.col(column).alias("d")))


_term("dist_sel", "d_sel")
_term("dist_sel_prefix", "d_sel", strict=True)
_term("dist_reqd", "d_reqd")
_term("dist_reqd_width", "d_reqd", reqd="width")
_term("dist_gb", "d_gb")
_term("dist_ob", "d_ob")
_ALL = ("src", "dst", "d_sel", "d_reqd", "d_gb", "d_ob", "d")
query("dist_index", oracle.prelude() + f" SELECT {', '.join(_ALL)} FROM pair")(lambda s, d: pair_ops.pair_terms(_w(s, d), collapse=False).select(*_ALL))
query("dist_index_collapsed", oracle.prelude() + f" SELECT {', '.join(_ALL)} FROM pair")(lambda s, d: pair_ops.pair_terms(_w(s, d)).select(*_ALL))
query("dist_index_unsplit", oracle.prelude(split=False) + f" SELECT {', '.join(_ALL)} FROM pair")(lambda s, d: pair_ops.pair_terms(_w(s, d, split=False)).select(*_ALL))
query("dist_updates", oracle.prelude() + " SELECT p.src, p.dst, p.d FROM pair p JOIN feat f ON f.stmt_id = p.src WHERE NOT f.has_query")(lambda s, d: _p(w := _w(s, d)).join(w.where("not has_query").select(F.col("stmt_id").alias("src")), "src").select("src", "dst", "d"))
query("dist_mixed", oracle.prelude() + " SELECT src, dst, round(moved, 6) AS query_ratio, round(ratio, 6) AS change_ratio, abs(moved - ratio) > 0.1 * ratio AS infinite FROM terms WHERE mixed")(lambda s, d: _mixed(_w(s, d)))


def _mixed(w: DataFrame) -> DataFrame:
    from ..operators.distance_index import transfer_ratio

    m = w.where("kind <> 'SELECT' and has_query").select("sig_id", F.struct(*pair_ops.SIDE).alias("i"))
    both = m.join(m.select("sig_id", F.col("i").alias("j")), "sig_id").where("i.stmt_id <> j.stmt_id")
    q, c = transfer_ratio(F.col("i"), F.col("j")), F.col("i.touched") / F.col("j.touched")
    return both.select(F.col("i.stmt_id").alias("src"), F.col("j.stmt_id").alias("dst"), F.round(q, 6).alias("query_ratio"), F.round(c, 6).alias("change_ratio"), (F.abs(q - c) > 0.1 * c).alias("infinite"))


query("asymmetric_pairs", oracle.prelude() + " SELECT a.src, a.dst, a.d, b.d AS d_back FROM pair a JOIN pair b ON a.src = b.dst AND a.dst = b.src WHERE a.src < a.dst AND a.d <> b.d")(lambda s, d: pair_ops.asymmetric(_p(_w(s, d))))
query("triangle_violations", oracle.prelude(split=False, width=True) + " SELECT x.src AS a, x.dst AS b, y.dst AS c FROM pair x JOIN pair y ON x.dst = y.src JOIN pair z ON z.src = x.src AND z.dst = y.dst WHERE z.d > x.d + y.d + 1e-5")(lambda s, d: pair_ops.triangle_violations(_p(_w(s, d, split=False), reqd="width")))
query("interchange_violations", oracle.prelude() + ", same AS (SELECT x.src AS a, x.dst AS b FROM pair x JOIN pair y ON x.src = y.dst AND x.dst = y.src WHERE x.d = 0 AND y.d = 0 AND x.src < x.dst) SELECT count(*) AS n FROM same s JOIN pair p ON p.dst = s.a JOIN pair q ON q.src = p.src AND q.dst = s.b WHERE abs(p.d - q.d) > 1e-6")(lambda s, d: pair_ops.interchange_violations(_p(_w(s, d))).agg(F.count("*").alias("n")))


@query("dist_column_gap")
def _(s, d):
    """The third task: a distance over columns alone, through the same searches."""
    return compress(fixed_workload(s, d), column_gap_task(), "greedy").weights


# --- sample-error distance ---

_line = lambda s, d: load_table(s, d, "lineitem").select("l_quantity", "l_discount", "l_tax", "l_extendedprice")
_pure = oracle.aqp_pure()
_conditions = distance_aqp.conditions_of(_pure)
_bases = lambda s, d: {t: load_table(s, d, t) for t in ("lineitem", "orders")}
_sets = lambda t: distance_aqp.common_sets([x for x in AQP if x.tables == (t,)])
query("aqp_diff_cells", oracle.diff_sql())(lambda s, d: distance_aqp.sel_difference(_line(s, d), _conditions))
query("aqp_diff_except", f"SELECT * FROM ({oracle.diff_sql()}) WHERE src IN (1, 2, 7) AND dst IN (1, 2, 7)")(lambda s, d: distance_aqp.sel_difference(_line(s, d), [c for c in _conditions if c[0] in (1, 2, 7)], "except"))
query("aqp_diff_sketch")(lambda s, d: distance_aqp.sel_difference(_line(s, d), _conditions, "sketch"))
query("aqp_diff_cbo")(lambda s, d: distance_aqp.sel_difference(_line(s, d), _conditions, "cbo"))
query("aqp_cells", "SELECT ids, count(*) AS n FROM (SELECT concat_ws(',', " + ", ".join(f"CASE WHEN {c} THEN '{i}' END" for i, c in _conditions) + ") AS ids FROM lineitem) GROUP BY ids")(lambda s, d: distance_aqp.cells(_line(s, d), _conditions).select(F.concat_ws(",", F.col("ids").cast("array<string>")).alias("ids"), "n"))

_MASS = {1: ("l_quantity", "l_quantity < 5"), 2: ("l_quantity", "l_quantity < 10"), 3: ("l_quantity", "l_quantity < 25"), 4: ("l_quantity", "l_quantity > 40"), 5: ("l_discount", "l_discount <= 0.02"), 6: ("l_discount", "l_discount <= 0.05"), 7: ("l_tax", "l_tax <= 0.03"), 8: ("l_extendedprice", "l_extendedprice > 60000")}
_mass_sql = " UNION ALL ".join(f"SELECT CAST({i} AS BIGINT) AS stmt_id, '{c}' AS col, CASE WHEN {'true' if '>' in cond else 'false'} THEN 1 - m ELSE 0 END AS lo_mass, CASE WHEN {'true' if '>' in cond else 'false'} THEN 1 ELSE m END AS hi_mass FROM (SELECT count(*) FILTER ({cond}) / count(*) AS m FROM lineitem)" for i, (c, cond) in _MASS.items())


@query("aqp_diff_analytic", f"""WITH r AS ({_mass_sql}), p AS (SELECT a.stmt_id AS src, b.stmt_id AS dst FROM r a, r b WHERE a.stmt_id <> b.stmt_id)
SELECT p.src, p.dst, round(CASE WHEN a.col = b.col THEN CASE WHEN a.hi_mass - a.lo_mass <= 0 THEN 0 ELSE 1 - greatest(0, least(a.hi_mass, b.hi_mass) - greatest(a.lo_mass, b.lo_mass)) / (a.hi_mass - a.lo_mass) END ELSE 1 - (b.hi_mass - b.lo_mass) END, 6) AS d FROM p JOIN r a ON a.stmt_id = p.src JOIN r b ON b.stmt_id = p.dst""")
def _(s, d):
    sel = selectivities(s, d, _pure)
    above = F.col("stmt_id").isin([i for i, (_, c) in _MASS.items() if ">" in c])
    return distance_aqp.analytic_difference(sel.select("stmt_id", "tbl", "col", F.when(above, 1 - F.col("sel")).otherwise(0.0).alias("lo_mass"), F.when(above, 1.0).otherwise(F.col("sel")).alias("hi_mass")))


query("aqp_group_counts", oracle.group_count_sql([(t, x) for t in ("lineitem", "orders") for x in _sets(t)]))(lambda s, d: reduce(DataFrame.unionByName, [distance_aqp.group_counts(b, _sets(t)) for t, b in _bases(s, d).items()]))
query("aqp_group_counts_approx")(lambda s, d: reduce(DataFrame.unionByName, [distance_aqp.group_counts(b, _sets(t), True) for t, b in _bases(s, d).items()]))
query("aqp_group_dist", oracle.group_dist_sql())(lambda s, d: reduce(DataFrame.unionByName, [distance_aqp.group_distance(s, [x for x in AQP if x.tables == (t,)], distance_aqp.group_counts(b, _sets(t))) for t, b in _bases(s, d).items()]))
query("aqp_dist_all", f"{oracle.diff_sql()} UNION ALL {oracle.group_dist_sql()}")(lambda s, d: distance_aqp.aqp_pairs(s, _bases(s, d), AQP).select("src", "dst", "d"))


@query("aqp_kept", oracle.aqp_kept_sql())
def _(s, d):
    """The sampling task through the greedy search at an average error of 0.1."""
    w = signature(s.createDataFrame([(x.stmt_id, float(x.weight), list(x.tables)) for x in AQP], "stmt_id bigint, weight double, tables array<string>"), "aqp").persist()
    p = distance_aqp.aqp_pairs(s, _bases(s, d), AQP).persist()
    kept = search_greedy.compress_greedy(w, p, constraint.delta_aqp(w, 0.1)).persist()
    return weights.transfer_weights(w, kept, constraint.assign(w, p, kept), "add")


# --- constraint and searches ---

for _linkage in ("min", "max", "avg"):
    def _loss(s, d, linkage=_linkage):
        w = _w(s, d)
        delta = constraint.delta_index(w)
        return constraint.loss_row(w, _p(w), _keep(s), linkage).select(F.lit(linkage).alias("linkage"), F.lit(delta).alias("delta"), "loss", F.coalesce(F.col("loss") < delta, F.lit(False)).alias("feasible"))

    query(f"loss_{_linkage}", oracle.loss_sql(_linkage))(_loss)

query("nearest_kept", oracle.prelude() + oracle.assignment_ctes() + " SELECT a.src, a.dst, a.d, round(f.weight * a.d, 6) AS wd FROM asg a JOIN feat f ON f.stmt_id = a.src")(lambda s, d: constraint.assign(w := _w(s, d), _p(w), _keep(s)))
query("kmedian_cost", oracle.kmedian_sql([2, 5]))(lambda s, d: constraint.kmedian_cost(_graph(s, d), [2, 5]))


def _graph(s, d) -> DataFrame:
    """``src``, ``dst``, ``d``: a complete directed graph over line numbers; the cost from one to another is how many orders have a line of
    the first, but none of the second."""
    sets = load_table(s, d, "lineitem").groupBy("l_orderkey").agg(F.array_sort(F.collect_set(F.col("l_linenumber").cast("long"))).alias("has")).groupBy("has").agg(F.count("*").alias("n"))
    nodes = lambda x: sets.select(F.explode("has").alias(x)).distinct()
    edges = nodes("src").crossJoin(nodes("dst")).where("src <> dst")
    lacks = F.array_contains("has", F.col("src")) & ~F.array_contains("has", F.col("dst"))
    return edges.crossJoin(F.broadcast(sets)).groupBy("src", "dst").agg(F.sum(F.when(lacks, F.col("n")).otherwise(0)).cast("double").alias("d"))


@query("kmedian_as_loss", oracle.kmedian_sql([2, 5]))
def _(s, d):
    """The same graph as a workload of weight 1: its loss is the median cost."""
    g = staged(_graph(s, d), "graph").withColumn("sig_id", F.lit(0).cast("long"))
    w = g.select(F.col("src").alias("stmt_id")).distinct().select("stmt_id", F.lit(0).cast("long").alias("sig_id"), F.lit(1.0).alias("weight"))
    return constraint.loss_row(w, g, constraint.kept_frame(s, [2, 5])).select(F.col("loss").alias("cost"))


query("delta_index", oracle.prelude() + " SELECT delta FROM delta")(lambda s, d: s.createDataFrame([(constraint.delta_index(_w(s, d)),)], "delta double"))
query("delta_aqp", f"SELECT CAST(round(0.1 * sum(weight), 6) AS DOUBLE) AS delta FROM ({SQL['log_weights']})")(lambda s, d: s.createDataFrame([(constraint.delta_aqp(capture.weights(load_table(s, d, "events")), 0.1),)], "delta double"))
query("exact_optimum", oracle.exact_sql())(lambda s, d: compress_exact(w := _w(s, d, FIXED12), _p(w), constraint.delta_index(w)))
query("greedy_trace", oracle.greedy_sql() + " SELECT step, stmt_id, action, total FROM walk WHERE stmt_id IS NOT NULL")(lambda s, d: search_greedy.greedy_trace(w := _w(s, d), _p(w), constraint.delta_index(w)))
query("greedy_kept", oracle.greedy_sql() + " SELECT unnest(list_concat(undecided, kept)) AS stmt_id FROM (SELECT * FROM walk ORDER BY step DESC LIMIT 1)")(lambda s, d: search_greedy.compress_greedy(w := _w(s, d), _p(w), constraint.delta_index(w)))
query("greedy_small", oracle.greedy_sql(FIXED12) + " SELECT unnest(list_concat(undecided, kept)) AS stmt_id FROM (SELECT * FROM walk ORDER BY step DESC LIMIT 1)")(lambda s, d: search_greedy.compress_greedy(w := _w(s, d, FIXED12), _p(w), constraint.delta_index(w)))
query("greedy_inline_weights", oracle.inline_greedy_sql())(lambda s, d: search_greedy.compress_greedy(w := _w(s, d, FIXED12), _p(w), constraint.delta_index(w), inline_weights=True))
query("greedy_deduplicated", oracle.deduplicated_sql())(lambda s, d: search_greedy.compress_greedy(w := _w(s, d), _p(w), constraint.delta_index(w), dedupe_exact=True))
query("greedy_events")(lambda s, d: compress(events_workload(s, d), index_task(), "greedy").weights)
query("medoid_one_round", oracle.medoid_round_sql(16))(lambda s, d: search_medoid.medoid_one_round(w := _w(s, d), _p(w), 16))
query("medoid_rounds_fixed", oracle.prelude() + oracle.medoid_ctes(oracle.hashed_seeds(), "SELECT 16") + f" SELECT stmt_id, seed, d FROM c{oracle.ROUNDS}")(lambda s, d: search_medoid.medoid_clusters(w := _w(s, d), _p(w), 16))
query("medoid_bisect", oracle.prelude() + oracle.bisected(oracle.hashed_seeds()))(lambda s, d: search_medoid.compress_medoid(w := _w(s, d), _p(w), constraint.delta_index(w)))
query("medoid_weighted", oracle.prelude() + oracle.bisected(oracle.hashed_seeds(), weighted=True))(lambda s, d: search_medoid.compress_medoid(w := _w(s, d), _p(w), constraint.delta_index(w), weighted_recentre=True))
query("medoid_uniform_seeds", oracle.prelude() + oracle.bisected(oracle.hashed_seeds(False)))(lambda s, d: search_medoid.compress_medoid(w := _w(s, d), _p(w), constraint.delta_index(w), seed_mode="uniform"))
query("hybrid_kept", oracle.hybrid_sql())(lambda s, d: search_medoid.compress_hybrid(w := _w(s, d), p := _p(w), delta := constraint.delta_index(w), search_greedy.compress_greedy(w, p, delta).persist()))
query("sample_uniform_kept", oracle.sample_sql("uniform"))(lambda s, d: search_sample.sample_at(search_sample.ranked(_w(s, d), 1, False), 0.3))
query("sample_strat_kept", oracle.sample_sql("stratified"))(lambda s, d: search_sample.sample_at(search_sample.ranked(_w(s, d), 1, True), 0.3))
query("sample_uniform_progressive", oracle.progressive_sql("uniform"))(lambda s, d: search_sample.compress_uniform(w := _w(s, d), _p(w), constraint.delta_index(w)))
query("sample_strat_progressive", oracle.progressive_sql("stratified"))(lambda s, d: search_sample.compress_stratified(w := _w(s, d), _p(w), constraint.delta_index(w)))
query("clusters_missed", oracle.prelude() + ", kept AS (SELECT stmt_id FROM (SELECT stmt_id, row_number() OVER (ORDER BY md5('1:' || stmt_id), stmt_id) AS place, count(*) OVER () AS n FROM feat) WHERE place <= greatest(1, ceil(n * 0.3))) SELECT DISTINCT sig FROM feat WHERE sig NOT IN (SELECT sig FROM feat JOIN kept USING (stmt_id))")(
    lambda s, d: search_sample.clusters_missed(w := _w(s, d), search_sample.sample_at(search_sample.ranked(w, 1, False), 0.3)))

# --- weights ---

for _mode in ("none", "add", "benefit"):
    query(f"weights_{_mode}", oracle.weights_sql(_mode))(lambda s, d, m=_mode: weights.transfer_weights(w := _w(s, d), k := _keep(s), constraint.assign(w, _p(w), k), m))


@query("weights_ex3", oracle.ex3_sql())
def _(s, d):
    """A range goes to a wider one of its column: it counts by its benefit from that one's index."""
    w, kept = _w(s, d, EX3), constraint.kept_frame(s, [2, 3])
    return weights.transfer_weights(w, kept, constraint.assign(w, _p(w), kept), "benefit")


query("benefit_matrix", oracle.prelude() + oracle.assignment_ctes() + " SELECT b.src AS i, b.dst AS j, round(b.a, 6) AS a FROM ben b WHERE EXISTS (SELECT 1 FROM asg WHERE asg.dst = b.dst AND (asg.src = b.src OR b.src = b.dst))")(lambda s, d: weights.benefit_pairs(w := _w(s, d), constraint.assign(w, _p(w), _keep(s))))

# --- consumers ---

_strip = lambda x: x.select("index_id", "tbl", F.concat_ws(",", "cols").alias("cols"), F.concat_ws(",", "incl").alias("incl"), "pages")
_WITH = oracle.prelude() + oracle.advisor_ctes()
query("index_candidates", _WITH + " SELECT index_id, tbl, array_to_string(ks, ',') AS cols, array_to_string(incl, ',') AS incl, pages FROM cand")(lambda s, d: _strip(advisor.candidates(_w(s, d))))
query("index_costs", _WITH + " SELECT stmt_id, tbl, index_id, cost FROM opt")(lambda s, d: advisor.index_costs(w := _w(s, d), advisor.candidates(w)))
query("what_if_cost", oracle.cost_sql())(lambda s, d: advisor.what_if_cost(w := _w(s, d), advisor.candidates(w)))
query("what_if_none", oracle.cost_sql("SELECT 0 AS index_id"))(lambda s, d: advisor.what_if_cost(w := _w(s, d), advisor.candidates(w).limit(0)))
query("advise_greedy", oracle.advise_sql(600.0))(lambda s, d: _strip(advisor.advise_greedy(_w(s, d), 600.0)))
query("advise_density", oracle.density_sql(600.0))(lambda s, d: _strip(advisor.advise_density(_w(s, d), 600.0)))
query("advise_density_swap")(lambda s, d: _strip(advisor.advise_density(_w(s, d), 600.0, swap=True)))
query("index_benefits", _WITH + " SELECT * FROM alone")(lambda s, d: advisor.single_benefits(w := _w(s, d), advisor.candidates(w)))


@query("quality_loss_index")
def _(s, d):
    """Loss of quality when each advisor sees the compressed workload only."""
    w = _w(s, d)
    small = compress(fixed_workload(s, d), index_task(), "greedy")
    kept = w.drop("weight").join(small.weights.select("stmt_id", F.col("weight_adj").alias("weight")), "stmt_id").persist()
    rows = [(n, round(measures.pct_quality_loss(w, f(w, 600.0), f(kept, 600.0)), 6)) for n, f in (("greedy", advisor.advise_greedy), ("density", advisor.advise_density))]
    return s.createDataFrame(rows, "advisor string, pct_loss double")


_specs = [x for x in AQP if x.tables == ("lineitem",)]
_weights = {x.stmt_id: x.weight for x in _pure}
_KEY = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice"]
_HASH = f"CAST(('0x' || substr(md5('1:' || concat_ws(':', {', '.join(f'CAST(CAST(floor({c}) AS BIGINT) AS VARCHAR)' for c in _KEY)})), 1, 8)) AS BIGINT) / 4294967296.0"
_base = lambda s, d: load_table(s, d, "lineitem").withColumns({f"k_{c}": F.floor(c).cast("long") for c in _KEY})
_keys = [f"k_{c}" for c in _KEY]


def _answers_sql(table: str, weight: str = "1.0") -> str:
    out = []
    for x in _specs:
        cond = " AND ".join(c for _, _, c in x.preds) or "TRUE"
        grp = "concat_ws('|', " + ", ".join(f"CAST({c} AS VARCHAR)" for c in x.gb) + ")" if x.gb else "''"
        out.append(f"SELECT CAST({x.stmt_id} AS BIGINT) AS stmt_id, {grp} AS grp, CAST(sum({weight}) AS DOUBLE) AS cnt, sum({weight} * l_extendedprice) AS total FROM {table} WHERE {cond} GROUP BY 2")
    return " UNION ALL ".join(out)


_sample = f"(SELECT * FROM lineitem WHERE {_HASH} < 0.2)"
_errors = f"""WITH e AS ({_answers_sql('lineitem')}), a AS ({_answers_sql(_sample, '5.0')}), b AS (SELECT coalesce(e.stmt_id, a.stmt_id) AS stmt_id, coalesce(e.grp, a.grp) AS grp,
 CASE WHEN e.cnt IS NULL OR a.cnt IS NULL THEN 1.0 ELSE abs(e.cnt - a.cnt) / e.cnt END AS err_cnt, CASE WHEN e.cnt IS NULL OR a.cnt IS NULL THEN 1.0 ELSE abs(e.total - a.total) / abs(e.total) END AS err_total FROM e FULL JOIN a ON e.stmt_id = a.stmt_id AND e.grp = a.grp)"""
_round = lambda x: x.select("stmt_id", "grp", F.round("cnt", 2).alias("cnt"), F.round("total", 2).alias("total"))
_uniform = lambda s, d: aqp.approx_answer(aqp.sample_uniform(_base(s, d), 0.2, _keys), _specs)
query("aqp_exact_answers", f"SELECT stmt_id, grp, round(cnt, 2) AS cnt, round(total, 2) AS total FROM ({_answers_sql('lineitem')})")(lambda s, d: _round(aqp.exact_answer(_base(s, d), _specs)))
query("aqp_uniform_answers", f"SELECT stmt_id, grp, round(cnt, 2) AS cnt, round(total, 2) AS total FROM ({_answers_sql(_sample, '5.0')})")(lambda s, d: _round(_uniform(s, d)))
query("aqp_group_error", _errors + " SELECT stmt_id, grp, round(err_cnt, 6) AS err_cnt, round(err_total, 6) AS err_total FROM b")(lambda s, d: measures.group_errors(aqp.exact_answer(_base(s, d), _specs), _uniform(s, d)).select("stmt_id", "grp", F.round("err_cnt", 6).alias("err_cnt"), F.round("err_total", 6).alias("err_total")))
query("aqp_rel_error", _errors + " SELECT stmt_id, count(*) AS n_groups, round(avg((err_cnt + err_total) / 2), 6) AS err FROM b GROUP BY stmt_id")(lambda s, d: measures.statement_errors(aqp.exact_answer(_base(s, d), _specs), _uniform(s, d)))
query("aqp_avg_error", _errors + " SELECT round(avg(err), 6) AS err FROM (SELECT stmt_id, round(avg((err_cnt + err_total) / 2), 6) AS err FROM b GROUP BY stmt_id)")(lambda s, d: measures.workload_error(measures.statement_errors(aqp.exact_answer(_base(s, d), _specs), _uniform(s, d))))
query("aqp_hit_weights", "SELECT CAST(round(w, 6) AS DOUBLE) AS w, count(*) AS n FROM (SELECT " + " + ".join(f"CASE WHEN {c} THEN 1.0 ELSE 0.0 END" for _, c in _conditions) + " AS w FROM lineitem) GROUP BY 1")(lambda s, d: _line(s, d).select(F.round(aqp.hit_weights(_conditions, _weights), 6).alias("w")).groupBy("w").agg(F.count("*").alias("n")))
query("aqp_sample_cells")(lambda s, d: aqp.allocation(_line(s, d), _conditions, _weights, 1000).select(F.concat_ws(",", F.col("ids").cast("array<string>")).alias("ids"), "n", "take"))
query("aqp_weighted_error")(lambda s, d: measures.workload_error(measures.statement_errors(aqp.exact_answer(_base(s, d), _specs), aqp.approx_answer(aqp.sample_weighted(_base(s, d), _conditions, _weights, 6000, _keys), _specs))))
query("aqp_stratified_error")(lambda s, d: measures.workload_error(measures.statement_errors(aqp.exact_answer(_base(s, d), _specs), aqp.approx_answer(aqp.sample_stratified(_base(s, d), _conditions, _weights, 6000, _keys), _specs))))

# --- measures ---

query("pct_pruned", f"SELECT CAST({len(FIXED)} AS BIGINT) AS n, CAST({len(oracle.fixed_kept())} AS BIGINT) AS k, round(100.0 * {len(FIXED) - len(oracle.fixed_kept())} / {len(FIXED)}, 6)::DOUBLE AS pct")(lambda s, d: measures.pct_pruned(_w(s, d), _keep(s)))
query("distance_calls", oracle.prelude() + " SELECT 'greedy' AS search, CAST(sum(m * (m - 1)) AS DOUBLE) AS calls FROM (SELECT count(*) AS m FROM feat GROUP BY sig) UNION ALL SELECT 'medoid', CAST(3 * ((30 - 15) * 15 + 15 * (30 / 15.0) * (30 / 15.0)) AS DOUBLE) UNION ALL SELECT 'sample', CAST((30 - 16) * 16 AS DOUBLE)")(lambda s, d: measures.distance_calls(_w(s, d), k=15, rounds=3, kept=16))
query("estimate_vs_exact", f"SELECT count(*) AS n, CAST(sum(CASE WHEN e.d > x.d + 1e-6 THEN 1 ELSE 0 END) AS BIGINT) AS over, CAST(sum(CASE WHEN e.d < x.d - 1e-6 THEN 1 ELSE 0 END) AS BIGINT) AS under, round(avg(abs(e.d - x.d)), 6) AS mean_gap FROM ({SQL['aqp_diff_analytic']}) e JOIN ({oracle.diff_sql()}) x ON x.src = e.src AND x.dst = e.dst")(lambda s, d: measures.estimate_vs_exact(QUERIES["aqp_diff_analytic"](s, d), QUERIES["aqp_diff_cells"](s, d)))
query("constraint_used", oracle.greedy_sql() + " SELECT round(total / (SELECT delta FROM delta), 6) AS used FROM (SELECT * FROM walk ORDER BY step DESC LIMIT 1)")(lambda s, d: constraint.loss_row(w := _w(s, d), p := _p(w), search_greedy.compress_greedy(w, p, delta := constraint.delta_index(w))).select(F.round(F.col("loss") / delta, 6).alias("used")))

# --- workloads run as queries ---


def _run_sql(sql: str) -> Query:
    def run(s, d):
        register_views(s, d)
        return s.sql(sql)

    return run


for _name, _sql in BENCH.items():
    query(_name, _sql)(_run_sql(_sql))

# --- streaming ---

query("stream_tumbling", "SELECT CAST(epoch(date_trunc('day', ts)) AS BIGINT) AS starts, event_type, count(*) AS n FROM events GROUP BY ALL")(lambda s, d: capture.drained(capture.tumbling(capture.event_stream(s, d))))
query("stream_sliding", "SELECT CAST(floor(epoch(ts) / 900) AS BIGINT) * 900 - 900 * k AS starts, event_type, count(*) AS n FROM events, (SELECT unnest(range(0, 4)) AS k) GROUP BY ALL")(lambda s, d: capture.drained(capture.sliding(capture.event_stream(s, d))))
query("stream_session", """SELECT user_id, CAST(floor(epoch(min(ts))) AS BIGINT) AS starts, CAST(floor(epoch(max(ts)) + 1800) AS BIGINT) AS ends, count(*) AS n FROM (SELECT user_id, ts, sum(CASE WHEN gap IS NULL OR gap >= 1800 THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g
 FROM (SELECT user_id, ts, event_id, epoch(ts) - epoch(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) AS gap FROM events)) GROUP BY user_id, g""")(lambda s, d: capture.drained(capture.sessions(capture.event_stream(s, d))))
query("stream_weights", SQL["log_weights"])(lambda s, d: capture.drained(capture.weights(capture.event_stream(s, d))))

# --- text, SQL surface ---


@query("parsed_fixed", f"""SELECT stmt_id, CASE WHEN event_type <> 'error' THEN 'SELECT' WHEN k % 7 = 0 OR k % 3 = 0 THEN 'INSERT' WHEN k % 3 = 1 THEN 'UPDATE' ELSE 'DELETE' END AS kind, tables,
 CASE WHEN event_type = 'purchase' THEN CASE k % 3 WHEN 0 THEN 'lineitem.l_returnflag' WHEN 1 THEN 'orders.o_orderpriority' ELSE 'lineitem.l_returnflag,orders.o_orderpriority' END
 WHEN event_type = 'signup' THEN CASE k % 3 WHEN 0 THEN '' WHEN 1 THEN 'customer.c_mktsegment' ELSE 'customer.c_nationkey' END ELSE '' END AS gb,
 CASE WHEN event_type = 'error' AND k % 7 <> 0 AND k % 3 = 1 THEN 'l_discount' ELSE '' END AS set_cols, NOT (event_type = 'error' AND k % 7 <> 0 AND k % 3 = 0) AS has_query
 FROM ({SQL['features_events']}) JOIN (SELECT event_id, event_type, {_K} AS k FROM events) ON event_id = stmt_id""")
def _(s, d):
    """Features from the SQL texts of the events' statements: the same as those the texts were made from."""
    log = workload_from_events(s, d).select("stmt_id", sql_text().alias("sql"))
    return extract_features(log).select("stmt_id", "kind", F.concat_ws(",", "tables").alias("tables"), F.concat_ws(",", "gb").alias("gb"), F.concat_ws(",", "set_cols").alias("set_cols"), "has_query")


@query("log_source_weights", f"SELECT CASE WHEN (event_id + {_K}) % 100 % 4 = 3 THEN 'UPDATE' ELSE 'SELECT' END AS kind, CAST(count(*) AS DOUBLE) AS weight FROM events GROUP BY 1")
def _(s, d):
    """The events as a log of statements of the Python data source, through templates and the parser."""
    register_all(s)
    ran = load_table(s, d, "events").select(((F.col("event_id") + F.coalesce(F.get_json_object("props", "$.k").cast("int"), F.lit(0))) % 100).alias("stmt_id"))
    log = ran.join(F.broadcast(s.read.format("statement_log").option("rows", 100).load()), "stmt_id")
    return extract_features(log).groupBy("kind").agg(F.count("*").cast("double").alias("weight"))


@query("udtf_greedy")
def _(s, d):
    """Greedy by signature from SQL, each with a limit of 100."""
    register_all(s)
    w = _w(s, d)
    pair_ops.pairs(w).join(w.select(F.col("stmt_id").alias("src"), "weight"), "src").createOrReplaceTempView("weighted_pairs")
    return s.sql("SELECT * FROM compress_workload(TABLE(weighted_pairs) PARTITION BY (sig_id), 100.0)")


# --- experiments ---

for _name in experiments.ALL:
    query(f"exp_{_name}", oracle.gap_sql() if _name == "gap" else None)(experiments.ALL[_name])


def flagship(s: SparkSession, d: str) -> DataFrame:
    """Events as statements, features, pairs, greedy search, weight transfer: what stays."""
    return compress(events_workload(s, d), index_task(), "greedy").weights
