"""Stand-ins for index advisors: what-if costs, two advisors of different logic, and sorted projections as physical indexes.

A statement's tables become option rows: what a scan costs, and in one array what each candidate index of that table would
cost. Candidates follow the templates (at most three a template and table) and are rows on the driver, of checked number; statements
are only projected and added up.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.arrays import lookup

INDEX = "index_id bigint, tbl string, cols array<string>, incl array<string>, pages double"
#: Candidate indexes that the driver and a broadcast take.
MOST_INDEXES = 20_000


def _bare(cols: Column, tbl: Column) -> Column:
    """Names of those of the columns ("table.column", perhaps " DESC") that belong to the table."""
    mine = F.filter(cols, lambda c: F.substring_index(c, ".", 1) == tbl)
    return F.transform(mine, lambda c: F.substring_index(F.regexp_replace(c, " DESC$", ""), ".", -1))


def candidates(w: DataFrame, p_max: int = 2) -> DataFrame:
    """INDEX rows: for every statement and table its best columns (up to ``p_max``, most selective first) covering what it
    needs, and its order-by and group-by columns; equal ones once. Ids follow the text order of the definitions."""
    tabs = w.where("kind = 'SELECT'").select(F.explode("tabs").alias("t"), "ob", "gb", "reqd")
    t = F.col("t.tbl")
    filtered = F.transform(F.col("t.cols"), lambda c: c["col"])
    needs = F.array_sort(F.array_distinct(F.concat(_bare(F.col("reqd"), t), _bare(F.col("gb"), t), _bare(F.col("ob"), t), filtered)))
    keys = F.array(F.slice(filtered, 1, p_max), F.array_distinct(_bare(F.col("ob"), t)), _bare(F.col("gb"), t))
    one = tabs.select(t.alias("tbl"), F.explode(keys).alias("cols"), needs.alias("needs"), F.col("t.pages").alias("tp"), F.col("t.row_bytes").alias("rb")).where(F.size("cols") > 0)
    one = one.withColumn("incl", F.array_except("needs", "cols"))
    share = F.least(F.lit(1.0), 8.0 * (F.size("cols") + F.size("incl")) / F.col("rb"))
    made = one.select("tbl", "cols", "incl", F.ceil(F.greatest(F.lit(1.0), F.col("tp") * share)).cast("double").alias("pages")).groupBy("tbl", "cols", "incl").agg(F.max("pages").alias("pages"))
    rows = made.limit(MOST_INDEXES + 1).collect()
    if len(rows) > MOST_INDEXES:
        raise ValueError(f"more than {MOST_INDEXES} candidate indexes: compress the workload first, or lower p_max")
    rows.sort(key=lambda r: (r["tbl"], ",".join(r["cols"]), ",".join(r["incl"])))
    return w.sparkSession.createDataFrame([(n, *r) for n, r in enumerate(rows, 1)], INDEX)


def options(w: DataFrame, indexes: DataFrame, fetch: float = 4.0) -> DataFrame:
    """``stmt_id``, ``weight``, ``tbl``, ``scan`` (pages read without indexes, sorts included) and ``costs`` (``index_id`` and pages read through each
    index of the table) of the queries of a workload.

    The product of its selectivities over the index's leading filtered columns gives the share read; without covering, each
    share of the table is fetched at ``fetch`` times its pages. Order and groups cost one more pass over the rows selected, at the
    table of their first column, unless all their columns lead the index."""
    state = indexes.groupBy("tbl").agg(F.sort_array(F.collect_list(F.struct("index_id", "cols", "incl", "pages"))).alias("xs"))
    sorting = F.aggregate("tabs", F.lit(0.0), lambda acc, x: acc + x["pages"] * x["joint"])
    tabs = w.select("stmt_id", "weight", "kind", F.explode("tabs").alias("t"), "gb", "ob", "reqd", sorting.alias("sorting")).withColumn("tbl", F.col("t.tbl"))
    both = tabs.join(F.broadcast(state), "tbl", "left")  # at most MOST_INDEXES candidates
    tbl, filtered = F.col("tbl"), F.transform(F.col("t.cols"), lambda c: c["col"])
    both = both.withColumns({"filtered": filtered, "ob_t": _bare(F.col("ob"), tbl), "gb_t": _bare(F.col("gb"), tbl)})
    both = both.withColumn("needs", F.array_distinct(F.concat(_bare(F.col("reqd"), tbl), "gb_t", "ob_t", "filtered")))
    here = lambda cols: F.when((F.size(cols) > 0) & (F.substring_index(F.get(cols, 0), ".", 1) == tbl) & (F.col("kind") == "SELECT"), F.col("sorting")).otherwise(0.0)
    both = both.withColumns({"sort_ob": here(F.col("ob")), "sort_gb": here(F.col("gb"))})

    def cost(x):
        start = F.struct(F.lit(1.0).alias("s"), F.lit(True).alias("on"))
        lead = F.aggregate(x["cols"], start, lambda acc, c: F.struct(F.when(acc["on"], acc["s"] * lookup(F.col("t.cols"), c)).otherwise(acc["s"]).alias("s"), (acc["on"] & F.array_contains("filtered", c)).alias("on")), lambda acc: acc["s"])
        covering = F.size(F.array_except("needs", F.concat(x["cols"], x["incl"]))) == 0
        read = F.when(covering, lead * x["pages"]).otherwise(lead * x["pages"] + F.least(F.lit(1.0), F.lit(fetch) * lead) * F.col("t.pages"))
        first = lambda n: F.slice(x["cols"], 1, F.greatest(n, F.lit(1)))
        ordered = (F.size("ob_t") == F.size("ob")) & (first(F.size("ob_t")) == F.col("ob_t"))
        grouped = (F.size("gb_t") == F.size("gb")) & (F.array_sort(first(F.size("gb_t"))) == F.array_sort("gb_t"))
        sorts = F.when(ordered, 0.0).otherwise(F.col("sort_ob")) + F.when(grouped, 0.0).otherwise(F.col("sort_gb"))
        return F.struct(x["index_id"].alias("index_id"), F.round(F.greatest(F.lit(1.0), read) + sorts, 6).alias("cost"))

    none = F.array().cast("array<struct<index_id:bigint,cost:double>>")
    costs = F.when((F.col("kind") == "SELECT") & F.col("xs").isNotNull(), F.transform("xs", cost)).otherwise(none)
    return both.select("stmt_id", "weight", "tbl", F.round(F.col("t.pages") + F.col("sort_ob") + F.col("sort_gb"), 6).alias("scan"), costs.alias("costs"))


def index_costs(w: DataFrame, indexes: DataFrame, fetch: float = 4.0) -> DataFrame:
    """``stmt_id``, ``tbl``, ``index_id``, ``cost``: one row for each index that a query could use."""
    return options(w, indexes, fetch).select("stmt_id", "tbl", F.explode("costs").alias("x")).select("stmt_id", "tbl", "x.index_id", "x.cost")


def upkeep(w: DataFrame, indexes: DataFrame) -> DataFrame:
    """``stmt_id``, ``weight``, ``index_id``, ``paid``: what a change pays for an index on its target, a page a touched row, at most the index."""
    mine = indexes.select(F.col("tbl").alias("target"), "index_id", "pages")
    return w.where("target <> ''").select("stmt_id", "weight", "target", "touched").join(F.broadcast(mine), "target").select("stmt_id", "weight", "index_id", F.least("touched", "pages").alias("paid"))


def what_if_cost(w: DataFrame, indexes: DataFrame) -> DataFrame:
    """``stmt_id``, ``cost_none``, ``cost_with``: full scans, and the best of scan and index for each table; changes pay upkeep."""
    best = F.least("scan", F.coalesce(F.array_min(F.transform("costs", lambda x: x["cost"])), "scan"))
    read = options(w, indexes).groupBy("stmt_id").agg(F.sum("scan").alias("none"), F.sum(best).alias("some"))
    paid = upkeep(w, indexes).groupBy("stmt_id").agg(F.sum("paid").alias("upkeep"))
    return w.select("stmt_id").join(read, "stmt_id", "left").join(paid, "stmt_id", "left").select("stmt_id", F.round(F.greatest(F.lit(1.0), F.coalesce("none", F.lit(1.0))), 6).alias("cost_none"), F.round(F.greatest(F.lit(1.0), F.coalesce("some", F.lit(1.0))) + F.coalesce("upkeep", F.lit(0.0)), 6).alias("cost_with"))


def workload_cost(w: DataFrame, indexes: DataFrame) -> float:
    """Weighted estimated cost of a workload under an index set."""
    best = F.least("scan", F.coalesce(F.array_min(F.transform("costs", lambda x: x["cost"])), "scan"))
    read = options(w, indexes).agg(F.coalesce(F.sum(F.col("weight") * best), F.lit(0.0))).first()[0]
    return float(read + upkeep(w, indexes).agg(F.coalesce(F.sum(F.col("weight") * F.col("paid")), F.lit(0.0))).first()[0])


def single_benefits(w: DataFrame, indexes: DataFrame) -> DataFrame:
    """``index_id``, ``tbl``, ``pages`` and weighted ``benefit`` of each index alone, upkeep taken off."""
    gain = options(w, indexes).select("weight", "scan", F.explode("costs").alias("x")).groupBy("x.index_id").agg(F.sum(F.col("weight") * F.greatest(F.lit(0.0), F.col("scan") - F.col("x.cost"))).alias("gain"))
    paid = upkeep(w, indexes).groupBy("index_id").agg(F.sum(F.col("weight") * F.col("paid")).alias("paid"))
    return indexes.join(gain, "index_id", "left").join(paid, "index_id", "left").select("index_id", "tbl", "pages", F.round(F.coalesce("gain", F.lit(0.0)) - F.coalesce("paid", F.lit(0.0)), 6).alias("benefit"))


class _Gains:
    """Net benefits of indexes beside others that are chosen: one aggregate over the option rows a question."""

    def __init__(self, w: DataFrame, indexes: DataFrame):
        self.rows = {r["index_id"]: r for r in indexes.collect()}
        self.options = options(w, indexes).persist()
        self.paid = {r["index_id"]: r["paid"] for r in upkeep(w, indexes).groupBy("index_id").agg(F.sum(F.col("weight") * F.col("paid")).alias("paid")).collect()}

    def beside(self, chosen: list[int]) -> dict[int, float]:
        held = F.filter("costs", lambda x: x["index_id"].isin(chosen)) if chosen else F.filter("costs", lambda x: F.lit(False))
        now = F.least("scan", F.coalesce(F.array_min(F.transform(held, lambda x: x["cost"])), "scan"))
        better = F.filter("costs", lambda x: x["cost"] < F.col("now"))
        found = self.options.withColumn("now", now).select("weight", "now", F.explode(better).alias("x")).groupBy("x.index_id").agg(F.sum(F.col("weight") * (F.col("now") - F.col("x.cost"))).alias("gain")).collect()
        gain = {r["index_id"]: r["gain"] for r in found}
        return {i: round(gain.get(i, 0.0) - self.paid.get(i, 0.0), 6) for i in self.rows if i not in chosen}

    def pages(self, chosen: list[int]) -> float:
        return sum(self.rows[i]["pages"] for i in chosen)


def advise_greedy(w: DataFrame, budget: float, indexes: DataFrame | None = None) -> DataFrame:
    """INDEX rows of the first advisor: adds the index with the greatest further benefit that fits, until none has any."""
    indexes = candidates(w) if indexes is None else indexes
    gains, chosen = _Gains(w, indexes), []
    while True:
        net = {i: g for i, g in gains.beside(chosen).items() if g > 0 and gains.pages([*chosen, i]) <= budget}
        if not net:
            break
        chosen.append(min(net, key=lambda i: (-net[i], i)))
    gains.options.unpersist()
    return indexes.where(F.col("index_id").isin(chosen or [-1]))


def advise_density(w: DataFrame, budget: float, indexes: DataFrame | None = None, swap: bool = False) -> DataFrame:
    """INDEX rows of the second advisor: one pass by benefit per page (all alone), up to the first that the budget of pages doesn't hold.
    With ``swap`` a chosen index then gives way to another where the rest gains by it, in rounds until none does."""
    indexes = candidates(w) if indexes is None else indexes
    gains, chosen, used = _Gains(w, indexes), [], 0.0
    alone = {i: g for i, g in gains.beside([]).items() if g > 0}
    for i in sorted(alone, key=lambda i: (-round(alone[i] / gains.rows[i]["pages"], 6), i)):
        used += gains.rows[i]["pages"]
        if used > budget:
            break
        chosen.append(i)
    better = swap
    while better:
        better = False
        for out in list(chosen):
            rest = [i for i in chosen if i != out]
            net = {i: g for i, g in gains.beside(rest).items() if gains.pages([*rest, i]) <= budget}
            best = min(net, key=lambda i: (-net[i], i))
            if net[best] > net[out] + 1e-6:
                chosen, better = [*rest, best], True
    gains.options.unpersist()
    return indexes.where(F.col("index_id").isin(chosen or [-1]))


def materialise(spark, sf_dir: str, indexes: DataFrame, path: str) -> dict[int, str]:
    """Writes each index as a pruned copy sorted by its columns, so that row-group statistics skip what a range doesn't need. The
    folder of each index."""
    from ..sources.tables import load_table

    out = {}
    for r in indexes.orderBy("index_id").collect():  # the recommendation, a handful of rows
        out[r["index_id"]] = f"{path}/index_{r['index_id']}"
        load_table(spark, sf_dir, r["tbl"]).select(*r["cols"], *[c for c in r["incl"] if c not in r["cols"]]).repartitionByRange(*r["cols"]).sortWithinPartitions(*r["cols"]).write.mode("overwrite").parquet(out[r["index_id"]])
    return out
