"""The experiments, re-expressed on the given tables: pruning and quality by workload, the ranking of the searches and their growth, a second
advisor, the sampling task, and ablations. Sizes are parameters; times are wall clock and so differ from run to run."""

from __future__ import annotations

import time
from itertools import combinations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import advisor, aqp, constraint, distance_aqp, measures, search_greedy, search_medoid, search_sample, weights
from ..operators import pairs as pair_ops
from ..operators.search_exact import compress_exact
from ..operators.signature import signature
from ..operators.stats import with_tables
from ..sources.benchmark import BENCH, OLAP, benchmark_statements
from ..sources.parse import OWNER
from ..sources.stage import staged
from ..sources.tables import load_table
from ..sources.workloads import FIXED12, Spec
from .compress import compress, events_workload, fixed_workload, index_task, statistics, synthetic_workload

BUDGET = 2000.0
SHAPES = {
    "spj": {"joins": 1, "gb": 0, "ob": 0, "sel": 2},
    "group": {"joins": 1, "gb": 2, "ob": 0, "sel": 2},
    "group_order": {"joins": 1, "gb": 2, "ob": 1, "sel": 2},
    "updates30": {"joins": 1, "gb": 1, "ob": 1, "sel": 2, "pct_change": 30},
}


def _measured(name: str, w: DataFrame, search: str, advise=advisor.advise_greedy, share: float = 0.10) -> tuple:
    """One row of figures: statements, pruned, seconds, time saved, quality loss, use of the limit."""
    w = staged(w, "workload")
    n, t = w.count(), time.monotonic()
    full = staged(advise(w, BUDGET), "advice")
    t_full = time.monotonic() - t
    c = compress(w, index_task(share), search)
    k = c.kept.count()
    small = staged(w.drop("weight").join(c.weights.select("stmt_id", F.col("weight_adj").alias("weight")), "stmt_id"), "small")
    t = time.monotonic()
    part = staged(advise(small, BUDGET), "advice")
    t_small = time.monotonic() - t
    loss = constraint.total_loss(c.w, c.p, c.kept)
    row = (name, search, n, k, round(100.0 * (n - k) / max(1, n), 2), round(measures.pct_quality_loss(w, full, part), 3), round(loss / c.delta, 4) if c.delta else 0.0, round(c.seconds, 2), round(t_full, 2), round(t_small, 2), round(measures.pct_time_saved(c.seconds, t_small, t_full), 1), round(100 * measures.overhead_share(c.seconds, t_small), 1), measures.efficiency(c.seconds, t_small, t_full))
    for x in (c.w, c.p, c.kept):
        x.unpersist()
    return row


FIGURES = "workload string, search string, n bigint, k bigint, pct_pruned double, pct_quality_loss double, limit_used double, s_compress double, s_task_full double, s_task_small double, pct_time_saved double, pct_overhead double, efficient boolean"


def benchmark_workload(spark: SparkSession, sf_dir: str, queries: dict, draws: int = 10) -> DataFrame:
    known = statistics(spark.sparkContext.applicationId, sf_dir)
    return with_tables(benchmark_statements(spark, queries, draws), known["tables"], known["widths"])


def pruning(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pruning and quality of four workloads at a limit of 10 % of the cost, medoid search: the benchmark, the OLAP queries, all events as
    changes for the most part, and all events as decision support."""
    sets = {"benchmark": benchmark_workload(spark, sf_dir, BENCH), "olap": benchmark_workload(spark, sf_dir, OLAP), "updates": events_workload(spark, sf_dir, "updates"), "dss": events_workload(spark, sf_dir, "dss")}
    return spark.createDataFrame([_measured(k, w, "medoid") for k, w in sets.items()], FIGURES)


def synthetic(spark: SparkSession, sf_dir: str, n: int = 300) -> DataFrame:
    """Four synthetic kinds of 300 statements, one with 30 % changes, greedy search."""
    return spark.createDataFrame([_measured(k, synthetic_workload(spark, sf_dir, n, **shape), "greedy") for k, shape in SHAPES.items()], FIGURES)


def ranking(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...] = (100, 400, 1600), share: float = 0.10) -> DataFrame:
    """The searches on a growing synthetic workload with joins, groups and orders: what they keep, their seconds, and their distance
    computations as the published analysis counts them (medoid: of all rounds that it ran)."""
    out, searches = [], {"greedy": search_greedy.compress_greedy, "medoid": search_medoid.compress_medoid, "stratified": search_sample.compress_stratified, "uniform": search_sample.compress_uniform}
    for n in sizes:
        w = staged(signature(synthetic_workload(spark, sf_dir, n, **SHAPES["group_order"]), mixed_step=0.04), "statements").persist()
        p = staged(pair_ops.near(w), "near").persist()
        delta = constraint.delta_index(w, share)
        for name, search in searches.items():
            t, info = time.monotonic(), {}
            kept = staged(search(w, p, delta, **({"info": info} if name == "medoid" else {})), "kept")
            seconds, k = time.monotonic() - t, kept.count()
            calls = {r["search"]: r["calls"] for r in measures.distance_calls(w, k=max(1, k), rounds=info.get("rounds", 1), kept=k).collect()}
            out.append((n, name, k, round(100.0 * (n - k) / n, 2), round(constraint.total_loss(w, p, kept) / delta, 4), round(seconds, 2), calls[name if name in calls else "sample"]))
        w.unpersist(), p.unpersist()
    return spark.createDataFrame(out, "n bigint, search string, k bigint, pct_pruned double, limit_used double, seconds double, calls double")


def calls(spark: SparkSession, sf_dir: str, eighths: tuple[int, ...] = (1, 2, 4, 8)) -> DataFrame:
    """Distance computations of greedy and of one medoid probe against the size: so many eighths of the events, and all."""
    every = staged(signature(events_workload(spark, sf_dir)).select("stmt_id", "sig_id"), "statements")
    out = None
    for e in eighths:
        w = every.where(F.col("stmt_id") % 8 < e)
        n = w.count()
        x = measures.distance_calls(w, k=max(1, n // 5), rounds=4).select(F.lit(n).cast("long").alias("n"), "search", "calls")
        out = x if out is None else out.unionByName(x)
    return out


def second_advisor(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All events as decision support, under an advisor of other logic."""
    return spark.createDataFrame([_measured("dss", events_workload(spark, sf_dir, "dss"), "medoid", lambda w, b: advisor.advise_density(w, b, swap=True))], FIGURES)


def gap(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the searches keep beyond the exact optimum, on the statements over lineitem."""
    w = staged(signature(fixed_workload(spark, sf_dir, FIXED12)), "statements")
    p = staged(pair_ops.pairs(w), "pairs")
    delta = constraint.delta_index(w)
    least = compress_exact(w, p, delta).first()["k"]
    greedy = search_greedy.compress_greedy(w, p, delta)
    found = {"greedy": greedy, "medoid": search_medoid.compress_medoid(w, p, delta), "hybrid": search_medoid.compress_hybrid(w, p, delta, greedy), "stratified": search_sample.compress_stratified(w, p, delta), "uniform": search_sample.compress_uniform(w, p, delta)}
    return spark.createDataFrame([(name, kept.count(), least) for name, kept in found.items()], "search string, k bigint, optimum bigint").withColumn("gap", F.col("k") - F.col("optimum"))


def limits(spark: SparkSession, sf_dir: str, shares: tuple[float, ...] = (0.01, 0.05, 0.10, 0.25, 0.50)) -> DataFrame:
    """How far pruning follows the limit."""
    w = fixed_workload(spark, sf_dir).persist()
    rows = []
    for s in shares:
        c = compress(w, index_task(s), "greedy")
        rows.append((s, c.kept.count(), round(constraint.total_loss(c.w, c.p, c.kept) / c.delta, 4)))
    return spark.createDataFrame(rows, "share double, k bigint, limit_used double")


def ablations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Greedy on the fixed workload with one choice changed at a time."""
    w = fixed_workload(spark, sf_dir).persist()
    ways = {"default": index_task(), "no_split": index_task(split=False), "s0_0.3": index_task(s0=0.3), "width": index_task(reqd="width"), "prefix_strict": index_task(strict=True), "one_column": index_task(p_max=1)}
    rows = []
    for name, task in ways.items():
        c = compress(w, task, "greedy")
        rows.append((name, c.kept.count(), c.w.select("sig_id").distinct().count()))
    return spark.createDataFrame(rows, "choice string, k bigint, signatures bigint")


def aggregate_specs() -> tuple[Spec, ...]:
    """A hundred aggregate statements over the joined fact table: fifty selections, fifty by groups."""
    columns = {"l_quantity": 50, "l_discount": 0.1, "l_tax": 0.08, "l_extendedprice": 100_000, "o_totalprice": 500_000}
    tables, sums = ("lineitem", "orders"), ("SUM(l_extendedprice)", "SUM(l_quantity)")
    conditions = [(OWNER[c], c, f"{c} < {round(most * (k + 1) / 11, 6)}") for k in range(10) for c, most in columns.items()]
    pure = [Spec(n, tables, (x,), aggs=("COUNT", sums[n % 2])) for n, x in enumerate(conditions, 1)]
    by = ("l_linenumber", "l_linestatus", "l_returnflag", "o_orderpriority", "o_orderstatus")
    sets = [x for size in (1, 2, 3) for x in combinations(by, size)]
    return (*pure, *(Spec(51 + n, tables, gb=sets[n % len(sets)], aggs=("COUNT", sums[n // len(sets)])) for n in range(50)))


def sampling_task(spark: SparkSession, sf_dir: str, rows: float = 3000, average: float = 0.1) -> DataFrame:
    """Error and preprocessing time of a sample made for the compressed workload, beside one made for all of it: a hundred aggregate
    statements over the join of lineitem and orders."""
    specs = aggregate_specs()
    base = staged(load_table(spark, sf_dir, "lineitem").join(load_table(spark, sf_dir, "orders"), F.col("l_orderkey") == F.col("o_orderkey")), "sales")
    key = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_extendedprice"]
    w = staged(signature(spark.createDataFrame([(x.stmt_id, 1.0, list(x.tables)) for x in specs], "stmt_id bigint, weight double, tables array<string>"), "aqp"), "statements")
    t = time.monotonic()
    p = staged(distance_aqp.aqp_pairs(spark, {"lineitem,orders": base}, specs), "pairs")
    kept = staged(search_greedy.compress_greedy(w, p, constraint.delta_aqp(w, average)), "kept")
    small = {r["stmt_id"]: r["weight_adj"] for r in weights.transfer_weights(w, kept, constraint.assign(w, p, kept), "add").collect()}
    t_compress = time.monotonic() - t
    exact = staged(aqp.exact_answer(base, specs), "answers")
    out = []
    for name, held in (("all", {x.stmt_id: 1.0 for x in specs}), ("compressed", small)):
        conditions = [c for c in distance_aqp.conditions_of(specs) if c[0] in held]
        t = time.monotonic()
        sample = staged(aqp.sample_stratified(base, conditions, {i: held[i] for i, _ in conditions}, rows, key), "sample")
        seconds = time.monotonic() - t
        err = measures.workload_error(measures.statement_errors(exact, aqp.approx_answer(sample, specs))).first()["err"]
        out.append((name, len(held), sample.count(), err, round(seconds, 2), round(t_compress, 2) if name == "compressed" else 0.0))
    full = out[0][3]
    return spark.createDataFrame([(*x, round(x[3] - full, 6)) for x in out], "workload string, statements bigint, sample_rows bigint, average_error double, s_sample double, s_compress double, more_error double")


ALL = {"pruning": pruning, "synthetic": synthetic, "ranking": ranking, "calls": calls, "second_advisor": second_advisor, "gap": gap, "limits": limits, "ablations": ablations, "sampling_task": sampling_task}
