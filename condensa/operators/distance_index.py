"""Index-loss distance: what a statement loses if only another one's indexes exist.

Every term is a column expression over two structs (i: the dropped statement, j: the kept one), in units of i's cost.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..functions.arrays import contains_all, lookup, starts_with


def _by_pages(i: Column, shares: Column) -> Column:
    """Mean of per-table (pages, share) pairs, weighted by pages, times i's cost."""
    both = F.aggregate(shares, F.struct(F.lit(0.0).alias("x"), F.lit(0.0).alias("w")), lambda acc, s: F.struct((acc["x"] + s["pages"] * s["share"]).alias("x"), (acc["w"] + s["pages"]).alias("w")), lambda acc: acc["x"] / F.greatest(acc["w"], F.lit(1.0)))
    return i["cost0"] * both


def prefix_share(own: Column, other: Column, p: Column, strict: bool = False) -> Column:
    """Share of rows that ``own`` keeps under the ``p`` most selective columns of ``other``. Strict: the product ends at the
    first of those that ``own`` doesn't filter."""
    first = F.slice(other, 1, p)
    if not strict:
        return F.aggregate(first, F.lit(1.0), lambda acc, c: acc * lookup(own, c["col"]))
    start = F.struct(F.lit(1.0).alias("s"), F.lit(True).alias("on"))

    def step(acc, c):
        on = acc["on"] & F.exists(own, lambda y: y["col"] == c["col"])
        return F.struct(F.when(on, acc["s"] * lookup(own, c["col"])).otherwise(acc["s"]).alias("s"), on.alias("on"))

    return F.aggregate(first, start, step, lambda acc: acc["s"])


def d_sel(i: Column, j: Column, p_max: int = 8, strict: bool = False) -> Column:
    def share(a, b):
        most = F.least(F.lit(p_max), F.greatest(F.size(a["cols"]), F.size(b["cols"]), F.lit(1)))
        gaps = F.transform(F.sequence(F.lit(1), most), lambda p: prefix_share(a["cols"], b["cols"], p, strict) - F.aggregate(F.slice(a["cols"], 1, p), F.lit(1.0), lambda acc, c: acc * c["sel"]))
        return F.struct(a["pages"].alias("pages"), F.greatest(F.lit(0.0), F.array_max(gaps)).alias("share"))

    return _by_pages(i, F.zip_with(i["tabs"], j["tabs"], share))


def d_reqd(i: Column, j: Column, mode: str = "binary") -> Column:
    def share(a, b):
        inside = contains_all(a["reqd"], b["reqd"])
        if mode == "binary":
            s = F.when(inside, 0.0).otherwise(1.0)
        else:
            s = F.when(inside, (b["reqd_width"] - a["reqd_width"]) / a["row_bytes"]).otherwise(1 - a["reqd_width"] / a["row_bytes"])
        return F.struct(a["pages"].alias("pages"), F.greatest(F.lit(0.0), s).alias("share"))

    return _by_pages(i, F.zip_with(i["tabs"], j["tabs"], share))


def d_gb(i: Column, j: Column) -> Column:
    return F.when(contains_all(i["gb"], j["gb"]), 0.0).otherwise(i["cost0"])


def d_ob(i: Column, j: Column) -> Column:
    return F.when(starts_with(j["ob"], i["ob"]), 0.0).otherwise(i["cost0"])


def benefit(i: Column, j: Column) -> Column:
    """Pages that i saves under j's best indexes: rows not read, and sorts that j's order or groups make needless."""
    tabs = F.zip_with(i["tabs"], j["tabs"], lambda a, b: a["pages"] * (1 - prefix_share(a["cols"], b["cols"], F.greatest(F.size(b["cols"]), F.lit(1)))))
    sort = F.aggregate(i["tabs"], F.lit(0.0), lambda acc, t: acc + t["pages"] * t["joint"])
    ordered = F.when((F.size(i["ob"]) > 0) & starts_with(j["ob"], i["ob"]), sort).otherwise(0.0)
    grouped = F.when((F.size(i["gb"]) > 0) & contains_all(i["gb"], j["gb"]), sort).otherwise(0.0)
    return F.aggregate(tabs, F.lit(0.0), lambda acc, x: acc + x) + ordered + grouped


def transfer_ratio(i: Column, j: Column) -> Column:
    """i's benefit from j's indexes in units of j's own (1 where j has none)."""
    own = benefit(j, j)
    return F.when(own > 0, benefit(i, j) / own).otherwise(1.0)


def index_distance(i: Column, j: Column, *, reqd: str = "binary", p_max: int = 8, strict: bool = False, tol: float = 0.1, span: Column | None = None) -> Column:
    """Struct of the four terms and ``d``; d is null where it is infinite (a changing query whose query part and
    change part would need different weights).

    ``span``: the least and greatest rows touched and own benefit (t_lo, t_hi, b_lo, b_hi) of a profile that ``j`` stands for; d is then
    finite only where it is for all of them, so that it errs upwards."""
    terms = {"d_sel": d_sel(i, j, p_max, strict), "d_reqd": d_reqd(i, j, reqd), "d_gb": d_gb(i, j), "d_ob": d_ob(i, j)}
    most = F.greatest(*terms.values())
    mixed = (i["kind"] != "SELECT") & i["has_query"]
    rows = lambda t: i["touched"] / F.greatest(t, F.lit(1e-9))
    if span is None:
        query, change = transfer_ratio(i, j), rows(j["touched"])
        unlike = F.abs(query - change) > tol * change
    else:
        least, most_change = rows(span["t_hi"]), rows(span["t_lo"])
        # Benefits of 0 (a ratio of 1) make a profile of their own. An array holds i's benefit, so that it is computed once.
        held = F.array(F.when(span["b_lo"] > 0, benefit(i, j)).otherwise(1.0))
        unit = lambda b: F.when(b > 0, b).otherwise(1.0)
        unlike = F.exists(held, lambda q: (q / unit(span["b_lo"]) > (1 + tol) * least) | (q / unit(span["b_hi"]) < (1 - tol) * most_change))
    d = F.when(~i["has_query"] & ~j["has_query"], 0.0).when(mixed & unlike, F.lit(None)).otherwise(most)
    return F.struct(*[F.round(v, 6).alias(k) for k, v in terms.items()], F.round(d, 6).alias("d"))
