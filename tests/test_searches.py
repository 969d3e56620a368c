"""The searches against literal loops written here, on random sparse distances."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from condensa.operators import constraint, search_greedy, search_medoid, search_sample
from condensa.operators.search_exact import compress_exact
from condensa.operators.search_greedy import trace_of


def literal_greedy(ids, w, d, delta):
    """Undecided, kept for good, dropped; all distances looked up anew at each step."""
    und, kept, dropped, total = set(ids), set(), [], 0.0
    nearest = lambda i, gone: min((w[i] * d[i, j] for j in ids if j != i and j not in gone and (i, j) in d), default=float("inf"))
    while und:
        best, i = min((nearest(i, set(dropped)), i) for i in und)
        if best + total >= delta or best == float("inf"):
            break
        after = sum(nearest(x, {*dropped, i}) for x in [*dropped, i])
        und.discard(i)
        if after >= delta:
            kept.add(i)
        else:
            dropped.append(i)
            total = after
    return und | kept


def instance(seed, n=9):
    r = random.Random(seed)
    ids = list(range(1, n + 1))
    sig = {i: r.randint(0, 2) for i in ids}
    d = {(i, j): float(r.randint(0, 9)) for i in ids for j in ids if i != j and sig[i] == sig[j] and r.random() < 0.9}
    w = {i: float(r.randint(1, 3)) for i in ids}
    return ids, sig, d, w, float(r.randint(1, 25))


def frames(spark, ids, sig, d, w):
    W = spark.createDataFrame([(i, sig[i], w[i]) for i in ids], "stmt_id bigint, sig_id bigint, weight double").coalesce(1).cache()
    P = spark.createDataFrame([(sig[i], i, j, x) for (i, j), x in d.items()], "sig_id bigint, src bigint, dst bigint, d double").coalesce(1).cache()
    return W, P


def test_one_signature_traces_follow_the_literal_loop():
    for seed in range(300):
        ids, _, _, w, delta = instance(seed)
        r = random.Random(seed + 1000)
        d = {(i, j): float(r.randint(0, 9)) for i in ids for j in ids if i != j}
        keep, dropped, total = [], [], 0.0
        while True:  # a rollback recomputes with a longer keep list
            again = False
            dropped, total = [], 0.0
            for i, least, after in trace_of(ids, w, [(a, b, x) for (a, b), x in d.items()], keep, delta):
                if least + total >= delta:
                    break
                if after >= delta:
                    keep.append(i)
                    again = True
                    break
                dropped.append(i)
                total = after
            if not again:
                break
        assert set(ids) - set(dropped) == literal_greedy(ids, w, d, delta), seed


@pytest.mark.parametrize("seed", [1, 4, 9, 16])
def test_merged_traces_follow_the_literal_loop(spark, seed):
    ids, sig, d, w, delta = instance(seed)
    W, P = frames(spark, ids, sig, d, w)
    assert {r[0] for r in search_greedy.compress_greedy(W, P, delta).collect()} == literal_greedy(ids, w, d, delta)


def test_searches_are_feasible_subsets_and_the_optimum_is_least(spark):
    ids, sig, d, w, _ = instance(21)
    W, P = frames(spark, ids, sig, d, w)
    delta = 9.0

    def loss(kept):
        return sum(min((w[i] * d[i, j] for j in kept if (i, j) in d), default=float("inf")) for i in ids if i not in kept)

    best = min((k for k in range(1, len(ids) + 1) for s in itertools.combinations(ids, k) if loss(set(s)) < delta), default=None)
    exact = compress_exact(W, P, delta).first()
    assert exact["k"] == best and loss({int(x) for x in exact["kept"].split(",")}) == pytest.approx(exact["loss"])
    for kept in (search_greedy.compress_greedy(W, P, delta), search_medoid.compress_medoid(W, P, delta), search_sample.compress_stratified(W, P, delta), search_sample.compress_uniform(W, P, delta)):
        got = {r[0] for r in kept.collect()}
        assert got <= set(ids) and loss(got) < delta and len(got) >= best
        assert constraint.total_loss(W, P, kept) == pytest.approx(loss(got))


def test_limits_at_the_ends(spark):
    ids, sig, d, w, _ = instance(3)
    W, P = frames(spark, ids, sig, d, w)
    assert search_greedy.compress_greedy(W, P, 0.0).count() == len(ids)
    one_each = len({sig[i] for i in ids})
    assert search_greedy.compress_greedy(W, P, 1e12).count() >= one_each
    assert search_greedy.compress_greedy(W.limit(0), P.limit(0), 5.0).count() == 0


def test_samples_are_nested_and_leave_no_stratum_empty(spark):
    W = spark.range(200).select(F.col("id").alias("stmt_id"), (F.col("id") % 7).alias("sig_id"), F.lit(1.0).alias("weight"))
    for stratified in (True, False):
        ranks = search_sample.ranked(W, 3, stratified)
        small, large = ({r[0] for r in search_sample.sample_at(ranks, f).collect()} for f in (0.1, 0.4))
        assert small < large
    assert {i % 7 for i in {r[0] for r in search_sample.sample_at(search_sample.ranked(W, 3, True), 0.01).collect()}} == set(range(7))


@pytest.mark.parametrize("most", [4_000_000, 0])
def test_greedy_over_profiles_follows_the_literal_loop(spark, monkeypatch, most):
    """Statements of one profile share their distances; the search over heads and classes drops what the loop over statements drops."""
    monkeypatch.setattr(search_greedy, "MOST_NUMBERS", most)  # 0: the way of profiles too many for the driver
    for seed in range(4 if most else 1):
        r = random.Random(seed + 50)
        ids, size = list(range(1, 25)), {0: 4, 1: 3}
        sig = {i: i % 2 for i in ids}
        k = {i: r.randrange(size[sig[i]]) for i in ids}
        k |= {2 * n + g: n for g, m in size.items() for n in range(m) if 2 * n + g in k}
        to = {(i, x): 0.0 if x == k[i] else float(r.randint(1, 9)) for i in ids for x in range(size[sig[i]])}
        used = {(sig[i], k[i]) for i in ids}
        w = {i: float(r.randint(1, 3)) for i in ids}
        d = {(i, j): to[i, k[j]] for i in ids for j in ids if i != j and sig[i] == sig[j]}
        delta = float(r.randint(5, 60))
        rows = [(sig[i], i, w[i], k[i], sorted((to[i, x], x) for x in range(size[sig[i]]) if (sig[i], x) in used)) for i in ids]
        near = spark.createDataFrame(rows, "sig_id bigint, stmt_id bigint, weight double, k int, near array<struct<d:double,k:int>>").coalesce(1)
        W = near.select("stmt_id", "sig_id", "weight")
        assert {x[0] for x in search_greedy.compress_greedy(W, near, delta).collect()} == literal_greedy(ids, w, d, delta), seed
        kept = [i for i in ids if r.random() < 0.4]
        for linkage, f in (("min", min), ("max", max), ("avg", lambda x: sum(x) / len(x))):
            each = [[d[i, j] for j in kept if j != i and sig[j] == sig[i]] for i in ids if i not in kept]
            want = sum(w[i] * f(x) if x else float("inf") for i, x in zip([i for i in ids if i not in kept], each))
            assert constraint.total_loss(W, near, constraint.kept_frame(spark, kept), linkage) == pytest.approx(want)


def test_rows_of_distances_grow_with_the_statements_not_their_square(spark):
    """Three sizes of the same templates: one NEAR row a statement, about as many profiles."""
    from condensa.operators.pairs import near
    from condensa.operators.signature import signature
    from condensa.plans.compress import synthetic_workload

    found = []
    for n in (200, 800, 3200):
        w = signature(synthetic_workload(spark, "/root/testdata/sf0.001", n, joins=1, gb=2, ob=1, sel=2, pct_change=10), mixed_step=0.04)
        x = near(w).agg(F.count("*").alias("rows"), F.max(F.size("near")).alias("most"), F.countDistinct("sig_id", "k").alias("profiles")).first()
        found.append((x["rows"], x["most"], x["profiles"]))
    assert [x[0] for x in found] == [200, 800, 3200] and found[2][1] <= 40 and found[2][2] <= 600
