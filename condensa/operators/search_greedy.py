"""Greedy pairwise search.

The loop drops, again and again, the statement whose weighted distance to what is left is least, while the total
stays below the limit. Three facts make it a search over profiles instead of pairs of statements:

* Statements of one profile are at distance zero, so all but the profile's last one go first, at no cost.
  What is left to decide on is one statement a profile, its head.
* The order in which a signature's heads go depends on their own distances alone. It is a trace of
  the signature's profiles, made from a table of profiles times profiles.
* A statement's cost after each step is its distance to the nearest profile that is left. Statements that have their profiles
  in the same order turn to the same one, whatever is left, so one aggregate adds them up to classes.

Distances across signatures are infinite, so signatures influence each other through the shared budget only: traces
are merged by a heap. A drop that reaches the limit is rolled back and its head kept for good. The driver takes heads and classes,
whose numbers follow the templates, up to a checked size; beyond it the totals are aggregated in Spark, one job for all signatures
and one after a rollback, which gives the totals behind the new trace and what each single drop would cost.
"""

from __future__ import annotations

import heapq
from collections import defaultdict
from dataclasses import dataclass, field
from functools import cache

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .pairs import as_near, beside, expanded, heads, laid

TRACE = "sig_id bigint, step int, stmt_id bigint, d_min double, total_after double"
ORDER = "sig_id bigint, step int, k int, stmt_id bigint, d_min double"


def trace_of(ids, weights, arcs, keep=(), delta=float("inf"), inline=False):
    """The optimistic trace of one signature's statements: (statement, its least weighted distance, total after dropping it), in order.

    ``arcs``: (src, dst, d). Neighbour lists are sorted once and pointers move over dropped neighbours, so the whole
    trace costs one sort and a heap. ``inline``: a dropped statement's weight moves to its nearest survivor at once."""
    near = defaultdict(list)
    for s, t, d in arcs:
        near[s].append((d, t))
    for x in near.values():
        x.sort()
    at, gone, w, keep = dict.fromkeys(ids, 0), set(), dict(weights), set(keep)

    def nearest(i):
        x, k = near[i], at[i]
        while k < len(x) and x[k][1] in gone:
            k += 1
        at[i] = k
        return x[k] if k < len(x) else None

    heap = [(round(w[i] * n[0], 6), i) for i in ids if i not in keep and (n := nearest(i))]
    heapq.heapify(heap)
    out, follows, total, cost = [], defaultdict(set), 0.0, {}
    while heap:
        d, i = heapq.heappop(heap)
        if i in gone or not (n := nearest(i)):
            continue
        if (now := round(w[i] * n[0], 6)) != d:
            heapq.heappush(heap, (now, i))
            continue
        gone.add(i)
        moved = [i, *follows.pop(i, ())]
        stuck = False
        for m in moved:  # those that had i as nearest survivor look for the next one
            total -= cost.get(m, 0.0)
            n = nearest(m)
            if n is None:
                stuck = True
                continue
            cost[m] = round(w[m] * n[0], 6)
            total += cost[m]
            follows[n[1]].add(m)
        if inline and not stuck:
            t = nearest(i)[1]
            w[t] += w[i]
            if t not in keep and (n := nearest(t)):
                heapq.heappush(heap, (round(w[t] * n[0], 6), t))
        after = float("inf") if stuck else round(total, 6)
        out.append((i, d, after))
        if stuck or after >= delta:
            break  # behind the limit; needed only if a repair comes back to it
    return out


def order_of(tops: list[tuple], keep=(), gone=()) -> list[tuple[int, int, float]]:
    """The order in which heads go: (profile, statement, least weighted distance). ``tops``: (profile, statement, weight, [(d, profile)]);
    those in ``keep`` stay, those in ``gone`` have gone before."""
    gone = set(gone)
    near = {k: sorted((d, x) for d, x in arcs if x != k) for k, _, _, arcs in tops}
    weight, name = {t[0]: t[2] for t in tops}, {t[0]: t[1] for t in tops}
    at, out = dict.fromkeys(near, 0), []

    def least(k):
        x, n = near[k], at[k]
        while n < len(x) and x[n][1] in gone:
            n += 1
        at[k] = n
        return round(weight[k] * x[n][0], 6) if n < len(x) else None

    heap = [(d, name[k], k) for k in near if k not in keep and k not in gone and (d := least(k)) is not None]
    heapq.heapify(heap)
    while heap:
        d, i, k = heapq.heappop(heap)
        now = least(k)
        if now is None:
            continue
        if now != d:
            heapq.heappush(heap, (now, i, k))
            continue
        gone.add(k)
        out.append((k, i, d))
    return out


def _orders(tops: DataFrame) -> DataFrame:
    """ORDER rows of every signature: one task takes a signature's profiles times profiles."""

    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        rows = [(k, i, x, [(a["d"], a["k"]) for a in near]) for k, i, x, near in zip(pdf["k"].tolist(), pdf["last"].tolist(), pdf["weight"].tolist(), pdf["near"])]
        return pd.DataFrame([(key[0], n, *r) for n, r in enumerate(order_of(rows))], columns=["sig_id", "step", "k", "stmt_id", "d_min"])

    return tops.select("sig_id", "k", "last", "weight", "near").groupBy("sig_id").applyInPandas(run, ORDER)


#: The step of a profile that never goes, and of one that has gone.
NEVER, GONE = 2**31 - 1, -1


def classes(near: DataFrame) -> DataFrame:
    """``sig_id`` and ``near`` (profiles, and the sums ``c`` of weighted distances to each) of all statements that have their profiles in the
    same order: whatever is left, these turn to the same profile, so their costs only ever count together."""
    each = near.select("sig_id", F.transform("near", lambda x: x["k"]).alias("ks"), "weight", F.posexplode("near").alias("at", "x"))
    sums = each.groupBy("sig_id", "ks", "at").agg(F.sum(F.round(F.col("weight") * F.col("x.d"), 6)).alias("c"))
    whole = sums.groupBy("sig_id", "ks").agg(F.array_sort(F.collect_list(F.struct("at", "c"))).alias("cs"))
    return whole.select("sig_id", F.transform("ks", lambda k, n: F.struct(F.get("cs", n)["c"].alias("c"), k.alias("k"))).alias("near"))


#: Numbers in classes and in heads up to which the driver takes them; beyond it the totals are aggregated in Spark.
MOST_NUMBERS = 4_000_000


def _local_totals(rows: list[list[tuple[float, int]]], ends: dict[int, int]) -> tuple[dict, dict]:
    """Of one signature's classes: {step: (growth, lost)} if all go in order, and {profile: (growth, lost)} of dropping it next."""
    ups, single = defaultdict(lambda: [0.0, 0]), defaultdict(lambda: [0.0, 0])

    def add(to, at, now, then):
        to[at][0] += then[0] - now[0] if then else 0.0
        to[at][1] += then is None

    for near in rows:
        left = [x for x in near if ends.get(x[1], NEVER) > GONE]
        if left:
            add(single, left[0][1], left[0], left[1] if len(left) > 1 else None)
        now = None
        for x in left:
            if now is None or ends.get(now[1], NEVER) < ends.get(x[1], NEVER):
                if now is not None:
                    add(ups, ends[now[1]], now, x)
                now = x
        if now is not None and ends.get(now[1], NEVER) < NEVER:
            add(ups, ends[now[1]], now, None)
    return ups, single


def _totals(rows: DataFrame, ends: Column) -> DataFrame:
    """The same over many classes (with ``ends``, the step in which each profile goes): rows (``sig_id``, ``kind``, ``at``, ``up``, ``lost``). Kind 0:
    the growth of the signature's total in step ``at``, if all go in order. Kind 1: that of dropping profile ``at`` next. ``lost`` counts classes
    that have none left then."""
    end = lambda x: F.coalesce(F.get(ends, x["k"]), F.lit(NEVER))
    left = F.transform(F.filter("near", lambda x: end(x) > GONE), lambda x: F.struct(end(x).alias("t"), x["c"].alias("c"), x["k"].alias("k")))
    # Near profiles come least first. One matters to a statement later on only if it lasts longer than all nearer ones.
    lasting = F.aggregate("left", F.array().cast("array<struct<t:int,c:double,k:int>>"), lambda acc, x: F.when((F.size(acc) == 0) | (F.try_element_at(acc, F.lit(-1))["t"] < x["t"]), F.concat(acc, F.array(x))).otherwise(acc))
    rows = rows.select("sig_id", left.alias("left")).select("sig_id", "left", lasting.alias("x"))

    def up(kind, at, now, then):
        return F.struct(F.lit(kind).alias("kind"), at.alias("at"), F.coalesce(then["c"] - now["c"], F.lit(0.0)).alias("up"), then.isNull().alias("lost"))

    ups = F.transform(F.filter("x", lambda x: x["t"] < NEVER), lambda x, k: up(0, x["t"], x, F.get("x", k + 1)))
    first = F.get("left", F.lit(0))
    both = F.filter(F.concat(ups, F.array(up(1, first["k"], first, F.get("left", F.lit(1))))), lambda u: u["lost"] | (u["up"] != 0))
    return rows.where(F.size("left") > 0).select("sig_id", F.explode(both).alias("u")).groupBy("sig_id", "u.kind", "u.at").agg(F.sum("u.up").alias("up"), F.sum(F.col("u.lost").cast("long")).alias("lost"))


@dataclass
class Walk:
    """What the merged traces decided, in order: (statement, action, total after it); and what is dropped, as (signature, profile)."""

    steps: list[tuple[int, str, float]] = field(default_factory=list)
    dropped: list[tuple[int, int]] = field(default_factory=list)
    rollbacks: int = 0


class _Signature:
    """The trace of one signature: what is next, and its total behind that. ``heads``: () -> its heads; ``measure``: (end of each profile) ->
    growth in each step, and of each single drop."""

    def __init__(self, sig: int, order: list[tuple[int, int, float]], ups: dict[int, tuple[float, int]], heads, measure):
        self.sig, self.order, self.at, self.total = sig, order, 0, 0.0
        self.heads, self.measure, self.keep, self.gone = heads, measure, set(), []
        self.behind, self.single = self._behind(ups), None

    def _behind(self, ups) -> list[float]:
        out, total = [], self.total
        for n in range(len(self.order)):
            up, lost = ups.get(n, (0.0, 0))
            total = float("inf") if lost else total + up
            out.append(round(total, 6))
        return out

    def next(self) -> tuple[float, int, int] | None:
        return (self.order[self.at][2], self.order[self.at][1], self.sig) if self.at < len(self.order) else None

    def after(self) -> float:
        """The signature's total if the next head goes."""
        if self.behind is None and self.single is None:
            ups, self.single = self.measure(dict.fromkeys(self.gone, GONE) | {k: n for n, (k, _, _) in enumerate(self.order)})
            self.behind = self._behind(ups)
        if self.behind is not None:
            return self.behind[self.at]
        up, lost = self.single.get(self.order[self.at][0], (0.0, 0))
        return float("inf") if lost else round(self.total + up, 6)

    def accept(self) -> None:
        self.total = self.after()
        self.gone.append(self.order[self.at][0])
        self.at += 1
        self.single = None  # what single drops cost has changed; the order behind has not
        if self.behind is None:
            self.order, self.at = self.order[self.at :], 0

    def reject(self) -> None:
        """The next head stays: nothing is dropped, so what single drops cost is as before, but the order behind may change."""
        self.keep.add(self.order[self.at][0])
        self.order, self.at, self.behind = order_of(self.heads(), self.keep, self.gone), 0, None


def _tops(rows) -> dict[int, list[tuple]]:
    out = defaultdict(list)
    for r in rows:
        out[r["sig_id"]].append((r["k"], r["last"], r["weight"], [(x["d"], x["k"]) for x in r["near"]]))
    return out


def _local(tops: DataFrame, sums: DataFrame) -> list[_Signature]:
    known, rows = _tops(tops.collect()), defaultdict(list)
    for r in sums.collect():
        rows[r["sig_id"]].append([(x["c"], x["k"]) for x in r["near"]])
    out = []
    for sig, own in known.items():
        order = order_of(own)
        ups, _ = _local_totals(rows[sig], {k: n for n, (k, _, _) in enumerate(order)})
        out.append(_Signature(sig, order, ups, lambda own=own: own, lambda ends, sig=sig: _local_totals(rows[sig], ends)))
    return out


def _spread(tops: DataFrame, sums: DataFrame) -> list[_Signature]:
    """For profiles and classes too many for the driver: it takes a row a profile, and of a signature with rollbacks its heads."""
    found = defaultdict(list)
    for r in _orders(tops).collect():
        found[r["sig_id"]].append((r["step"], r["k"], r["stmt_id"], r["d_min"]))
    steps = tops.sparkSession.createDataFrame([(s, k, step) for s, x in found.items() for step, k, _, _ in x], "sig_id bigint, k int, step int")
    ups: dict[int, dict] = defaultdict(dict)
    for r in _totals(beside(sums, laid(tops, steps, F.col("step"), "ends"), tops.count()), F.col("ends")).where("kind = 0").collect():
        ups[r["sig_id"]][r["at"]] = (r["up"], r["lost"])

    def of(sig, x):
        @cache
        def own():
            return _tops(tops.where(F.col("sig_id") == sig).collect())[sig]

        def measure(ends):
            size = max(k for k, *_ in own()) + 1
            got = _totals(sums.where(F.col("sig_id") == sig), F.lit([ends.get(k, NEVER) for k in range(size)])).collect()
            return tuple({r["at"]: (r["up"], r["lost"]) for r in got if r["kind"] == kind} for kind in (0, 1))

        return _Signature(sig, [r[1:] for r in sorted(x)], ups[sig], own, measure)

    return [of(sig, x) for sig, x in found.items()]


def walk(near: DataFrame, tops: DataFrame, delta: float) -> Walk:
    """The search over heads (``tops``, see pairs.heads). A head whose least distance no longer fits ends it; one that fits but whose
    drop would reach the limit is kept for good. Both tests are strict."""
    done, sums = Walk(), classes(near).persist()
    numbers = sum(x.agg(F.coalesce(F.sum(F.size("near")), F.lit(0))).first()[0] for x in (sums, tops))
    signatures = {s.sig: s for s in (_local if numbers <= MOST_NUMBERS else _spread)(tops, sums)}
    total, heap = 0.0, [n for s in signatures.values() if (n := s.next()) is not None]
    heapq.heapify(heap)
    while heap:
        d, i, sig = heapq.heappop(heap)
        if d + total >= delta:
            break
        s = signatures[sig]
        after = round(total - s.total + s.after(), 6)
        if after < delta:
            done.steps.append((i, "drop", after))
            done.dropped.append((sig, s.order[s.at][0]))
            s.accept()
            total = after
        else:
            done.steps.append((i, "keep", total))
            done.rollbacks += 1
            s.reject()
        if (n := s.next()) is not None:
            heapq.heappush(heap, n)
    return done


def compress_greedy(w: DataFrame, p: DataFrame, delta: float, *, inline_weights: bool = False, dedupe_exact: bool = False) -> DataFrame:
    """``stmt_id`` of what stays; ``p``: NEAR or PAIR rows. With ``dedupe_exact``, statements at distance zero both ways of a smaller id
    go first, whatever the limit. With ``inline_weights`` a dropped statement's weight moves during the search; that order depends on single
    statements, so a signature's pairs are one task's then."""
    if inline_weights:
        return _inline(w, p, delta)
    near = as_near(w, p)
    if dedupe_exact:
        near = _deduplicated(near)
    near = near.persist()
    if delta <= 0:
        return near.select("stmt_id")
    tops = heads(near).persist()
    gone = w.sparkSession.createDataFrame(walk(near, tops, delta).dropped, "sig_id bigint, k int")
    return tops.join(gone, ["sig_id", "k"], "left_anti").select(F.col("last").alias("stmt_id"))


def _deduplicated(near: DataFrame) -> DataFrame:
    """NEAR rows without statements at distance zero both ways of one with a smaller id."""
    near = near.persist()
    firsts = near.groupBy("sig_id", "k").agg(F.min("stmt_id").alias("stmt_id"))
    near = near.join(firsts.select("stmt_id"), "stmt_id", "left_semi").persist()
    zero = near.select("sig_id", "stmt_id", "k", F.explode(F.filter("near", lambda x: x["d"] == 0)).alias("x")).select("sig_id", "stmt_id", "k", F.col("x.k").alias("to")).where("k <> to")
    back = zero.select("sig_id", F.col("stmt_id").alias("other"), F.col("k").alias("to"), F.col("to").alias("k"))
    twins = zero.join(back, ["sig_id", "k", "to"]).where("other < stmt_id").select("stmt_id").distinct()
    near = near.join(twins, "stmt_id", "left_anti").persist()
    state = near.groupBy("sig_id").agg(F.collect_set("k").alias("ks"))
    left = F.filter("near", lambda x: F.array_contains("ks", x["k"]))
    return near.join(state, "sig_id").select("sig_id", "stmt_id", "weight", "k", left.alias("near"))


#: Trace rows of the search with weights that move, one a statement, that the driver takes.
MOST_INLINE = 100_000


def _inline(w: DataFrame, p: DataFrame, delta: float) -> DataFrame:
    arcs = (expanded(p) if "near" in p.columns else p).join(w.select(F.col("stmt_id").alias("src"), "weight"), "src").persist()
    if (n := w.count()) > MOST_INLINE:
        raise ValueError(f"weights that move during the search are for {MOST_INLINE} statements at most, not {n}")

    def traces(keep, only=None):
        def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
            weights = dict(zip(pdf["src"].tolist(), pdf["weight"].tolist()))
            rows = trace_of(sorted(weights), weights, zip(pdf["src"].tolist(), pdf["dst"].tolist(), pdf["d"].tolist()), keep, delta, True)
            return pd.DataFrame([(key[0], k, *r) for k, r in enumerate(rows)], columns=["sig_id", "step", "stmt_id", "d_min", "total_after"])

        out = defaultdict(list)
        for r in sorted((arcs if only is None else arcs.where(F.col("sig_id") == only)).groupBy("sig_id").applyInPandas(run, TRACE).collect(), key=lambda r: r["step"]):
            out[r["sig_id"]].append((r["d_min"], r["stmt_id"], r["total_after"]))
        return out

    trace, keep, dropped, total = traces(()), defaultdict(set), [], 0.0
    at, own = dict.fromkeys(trace, 0), dict.fromkeys(trace, 0.0)
    heap = [(*x[0][:2], s) for s, x in trace.items()]
    heapq.heapify(heap)
    while heap:
        d, i, s = heapq.heappop(heap)
        if d + total >= delta:
            break
        after = round(total - own[s] + trace[s][at[s]][2], 6)
        if after < delta:
            dropped.append((i,))
            total, own[s] = after, trace[s][at[s]][2]
            at[s] += 1
        else:
            keep[s].add(i)
            trace[s] = traces(keep[s], s).get(s, [])
        if at[s] < len(trace[s]):
            heapq.heappush(heap, (*trace[s][at[s]][:2], s))
    return w.join(w.sparkSession.createDataFrame(dropped, "stmt_id bigint"), "stmt_id", "left_anti").select("stmt_id")


def greedy_trace(w: DataFrame, p: DataFrame, delta: float) -> DataFrame:
    """``step``, ``stmt_id``, ``action`` (drop or keep) and ``total`` after it, over all signatures: one row a decision on a head. The other
    statements of a profile, dropped before at distance zero, have no row (PAIR rows make every statement a head)."""
    near = as_near(w, p).persist()
    steps = walk(near, heads(near).persist(), delta).steps if delta > 0 else []
    return w.sparkSession.createDataFrame([(n, i, action, total) for n, (i, action, total) in enumerate(steps, 1)], "step bigint, stmt_id bigint, action string, total double")
