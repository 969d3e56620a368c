"""Pairwise distances inside signatures.

A distance reads of its kept side no more than a profile (the order of its columns, its required, group-by and order-by
columns), so a statement has one distance for each profile of its signature, not for each statement. The searches
work on NEAR rows: a statement with its own profile and its distances to the others, n times profiles numbers in n rows. They are
made by one join of the statements with a row of profiles a signature, which moves no statement. PAIR rows, with
a row for each two statements, are for looking at and for distances of other tasks (``as_near`` takes them in).
"""

from __future__ import annotations

from math import log

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..schema import BROADCAST_PROFILES
from .distance_index import benefit, index_distance

SIDE = ("stmt_id", "weight", "kind", "has_query", "tabs", "gb", "ob", "cost0", "touched", "target")


def profiles(w: DataFrame, mixed_width: float | None = None) -> DataFrame:
    """Adds ``profile_id``: what a distance reads of its kept side, the signature included. For changes with a query that is also how
    many rows they touch and what they save: exactly, or with ``mixed_width`` in steps of that relative width."""
    order = F.to_json(F.transform("tabs", lambda t: F.struct(F.transform(t["cols"], lambda c: c["col"]).alias("c"), t["reqd"].alias("r"))))
    if mixed_width is None:
        own = F.to_json(F.struct("touched", F.transform("tabs", lambda t: t["cols"]).alias("c")))
    else:
        me = F.struct(*SIDE)
        step = lambda x: F.when(x > 0, F.floor(F.log(x) / log(1 + mixed_width)))
        own = F.to_json(F.struct(step(F.col("touched")).alias("t"), step(benefit(me, me)).alias("b")))
    mixed = F.when((F.col("kind") != "SELECT") & F.col("has_query"), own)
    return w.withColumn("profile_id", F.xxhash64("sig_id", order, F.to_json("gb"), F.to_json("ob"), F.coalesce(mixed, F.lit(""))))


def beside(df: DataFrame, state: DataFrame, profiles_in_it: int) -> DataFrame:
    """``df`` with its signature's row of state: broadcast while the profiles in it are few enough, else joined on the signature."""
    return df.join(F.broadcast(state) if profiles_in_it <= BROADCAST_PROFILES else state, "sig_id")


def near(w: DataFrame, *, mixed_width: float | None = 0.04, **options) -> DataFrame:
    """NEAR rows of a workload under the index-loss distance (``options``: see index_distance)."""
    w = profiles(w, mixed_width)
    me = F.struct(*SIDE)
    own = benefit(me, me)
    one = w.groupBy("sig_id", "profile_id").agg(F.min_by(me, "stmt_id").alias("j"), F.min("touched").alias("t_lo"), F.max("touched").alias("t_hi"), F.min(own).alias("b_lo"), F.max(own).alias("b_hi")).persist()
    rows = one.groupBy("sig_id").agg(F.sort_array(F.collect_list(F.struct("profile_id", "j", F.struct("t_lo", "t_hi", "b_lo", "b_hi").alias("span")))).alias("js"))
    state = rows.select("sig_id", F.transform("js", lambda x: x["profile_id"]).alias("ids"), F.transform("js", lambda x, k: F.struct(k.alias("k"), x["j"], x["span"])).alias("js"))
    both = beside(w.select("sig_id", "stmt_id", "weight", "profile_id", me.alias("i")), state, one.count())
    d = lambda x: F.struct(index_distance(F.col("i"), x["j"], span=x["span"], **options)["d"].alias("d"), x["k"].alias("k"))
    finite = F.filter(F.transform("js", d), lambda x: x["d"].isNotNull())
    return both.select("sig_id", "stmt_id", "weight", (F.array_position("ids", F.col("profile_id")) - 1).cast("int").alias("k"), F.array_sort(finite).alias("near"))


def as_near(w: DataFrame, p: DataFrame) -> DataFrame:
    """NEAR rows of PAIR rows of any distance, every statement a profile of its own; NEAR rows as they are."""
    if "near" in p.columns:
        return p
    place = (F.row_number().over(Window.partitionBy("sig_id").orderBy("stmt_id")) - 1).cast("int")
    rows = w.select("sig_id", "stmt_id", "weight", place.alias("k"))
    arcs = p.select("src", "dst", "d").join(rows.select(F.col("stmt_id").alias("dst"), F.col("k").alias("to")), "dst").groupBy(F.col("src").alias("stmt_id")).agg(F.collect_list(F.struct("d", F.col("to").alias("k"))).alias("arcs"))
    own = F.array(F.struct(F.lit(0.0).alias("d"), "k"))
    return rows.join(arcs, "stmt_id", "left").select("sig_id", "stmt_id", "weight", "k", F.when(F.col("arcs").isNull(), own).otherwise(F.array_sort(F.concat(own, "arcs"))).alias("near"))


def heads(near: DataFrame) -> DataFrame:
    """One row a profile: ``sig_id``, ``k``, its ``first`` and ``last`` statement, how many it has (``n``), and the last one's weight and near."""
    last = F.max_by(F.struct("weight", "near"), "stmt_id")
    return near.groupBy("sig_id", "k").agg(F.min("stmt_id").alias("first"), F.max("stmt_id").alias("last"), F.count("*").alias("n"), last.alias("x")).select("sig_id", "k", "first", "last", "n", "x.weight", "x.near")


def laid(places: DataFrame, values: DataFrame, value: Column, out: str) -> DataFrame:
    """``sig_id`` and the array ``out`` over the signature's profiles (``places``: sig_id, k), with ``value`` of ``values`` (sig_id, k, ...) or null."""
    both = places.select("sig_id", "k").join(values.select("sig_id", "k", value.alias("v")), ["sig_id", "k"], "left")
    return both.groupBy("sig_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("k", "v"))), lambda x: x["v"]).alias(out))


def expanded(near: DataFrame) -> DataFrame:
    """PAIR rows of NEAR rows: every two different statements of a signature at a finite distance."""
    arcs = near.select("sig_id", F.col("stmt_id").alias("src"), F.explode("near").alias("x")).select("sig_id", "src", "x.k", "x.d")
    return arcs.join(near.select("sig_id", "k", F.col("stmt_id").alias("dst")), ["sig_id", "k"]).where("src <> dst").select("sig_id", "src", "dst", "d")


def pair_terms(w: DataFrame, *, collapse: bool = True, **options) -> DataFrame:
    """``sig_id``, ``src``, ``dst``, the terms and ``d`` of every finite pair of different statements of a signature.

    With ``collapse`` each statement meets the distinct profiles of its signature, not its statements; the result is
    then expanded by an equi-join on the profile."""
    if not collapse:
        j = w.select("sig_id", F.struct(*SIDE).alias("j"))
        both = w.select("sig_id", F.struct(*SIDE).alias("i")).join(j, "sig_id").where(F.col("i.stmt_id") != F.col("j.stmt_id"))
        return both.select("sig_id", F.col("i.stmt_id").alias("src"), F.col("j.stmt_id").alias("dst"), index_distance(F.col("i"), F.col("j"), **options).alias("t")).where("t.d is not null").select("sig_id", "src", "dst", "t.*")
    w = profiles(w)
    one = w.groupBy("sig_id", "profile_id").agg(F.min_by(F.struct(*SIDE), "stmt_id").alias("j"))
    both = w.select("sig_id", F.struct(*SIDE).alias("i")).join(one, "sig_id")
    to_profile = both.select("sig_id", F.col("i.stmt_id").alias("src"), "profile_id", index_distance(F.col("i"), F.col("j"), **options).alias("t")).where("t.d is not null").select("sig_id", "src", "profile_id", "t.*")
    members = w.select("profile_id", F.col("stmt_id").alias("dst"))
    return to_profile.join(members, "profile_id").where("src <> dst").select("sig_id", "src", "dst", "d_sel", "d_reqd", "d_gb", "d_ob", "d")


def pairs(w: DataFrame, *, collapse: bool = True, **options) -> DataFrame:
    """PAIR rows; an infinite distance is an absent row. For workloads small enough to look at all pairs of."""
    return pair_terms(w, collapse=collapse, **options).select("sig_id", "src", "dst", "d")


def column_sets(w: DataFrame) -> DataFrame:
    """``sig_id``, ``stmt_id``, ``weight`` and ``cols``, all columns that a statement names."""
    cols = F.array_union(F.array_union(F.transform("preds", lambda p: F.concat_ws(".", p["tbl"], p["col"])), "reqd"), F.array_union("gb", "ob"))
    return w.select("sig_id", "stmt_id", "weight", F.array_sort(F.array_distinct(cols)).alias("cols"))


def jaccard_near(w: DataFrame) -> DataFrame:
    """A third task's distance, to show that any will do: the Jaccard gap of two statements' sets of columns. Its profiles are the sets."""
    cols = column_sets(w)
    one = cols.select("sig_id", "cols").distinct().persist()
    state = one.groupBy("sig_id").agg(F.sort_array(F.collect_list("cols")).alias("js"))

    def gap(x, k):
        union = F.size(F.array_union("cols", x))
        return F.struct(F.round(F.when(union == 0, 0.0).otherwise(1 - F.size(F.array_intersect("cols", x)) / union), 6).alias("d"), k.alias("k"))

    both = beside(cols, state, one.count())
    return both.select("sig_id", "stmt_id", "weight", (F.array_position("js", F.col("cols")) - 1).cast("int").alias("k"), F.array_sort(F.transform("js", gap)).alias("near"))


def asymmetric(p: DataFrame) -> DataFrame:
    """Pairs whose two directions differ."""
    back = p.select(F.col("src").alias("dst"), F.col("dst").alias("src"), F.col("d").alias("d_back"))
    return p.join(back, ["src", "dst"]).where((F.col("src") < F.col("dst")) & (F.col("d") != F.col("d_back"))).select("src", "dst", "d", "d_back")


def triangle_violations(p: DataFrame) -> DataFrame:
    """Triples with d(a, c) above d(a, b) + d(b, c)."""
    ab = p.select("sig_id", F.col("src").alias("a"), F.col("dst").alias("b"), F.col("d").alias("d_ab"))
    bc = p.select("sig_id", F.col("src").alias("b"), F.col("dst").alias("c"), F.col("d").alias("d_bc"))
    ac = p.select("sig_id", F.col("src").alias("a"), F.col("dst").alias("c"), F.col("d").alias("d_ac"))
    return ab.join(bc, ["sig_id", "b"]).join(ac, ["sig_id", "a", "c"]).where(F.col("d_ac") > F.col("d_ab") + F.col("d_bc") + 1e-5).select("a", "b", "c")


def interchangeable(p: DataFrame) -> DataFrame:
    """``a`` < ``b`` at distance zero both ways."""
    back = p.select(F.col("src").alias("b"), F.col("dst").alias("a"), F.col("d").alias("d_back"))
    return p.select("sig_id", F.col("src").alias("a"), F.col("dst").alias("b"), "d").join(back, ["a", "b"]).where("d = 0 and d_back = 0 and a < b").select("sig_id", "a", "b")


def interchange_violations(p: DataFrame) -> DataFrame:
    """Triples (a, b, c) with d(a, b) = d(b, a) = 0 whose distances d(c, a) and d(c, b) differ; there must be none."""
    ca = p.select("sig_id", F.col("src").alias("c"), F.col("dst").alias("a"), F.col("d").alias("d_ca"))
    cb = p.select("sig_id", F.col("src").alias("c"), F.col("dst").alias("b"), F.col("d").alias("d_cb"))
    return interchangeable(p).join(ca, ["sig_id", "a"]).join(cb, ["sig_id", "b", "c"]).where(F.abs(F.col("d_ca") - F.col("d_cb")) > 1e-6).select("a", "b", "c")
