"""Bisected medoid search: clusters around k medoids, the least k that meets the limit.

Rounds of several k run side by side: the sizes that the next three bisection levels could ask for share every scan, and
the levels are then walked with the answers. A round is one job: the seeds of all sizes are laid out as arrays over the
profiles of each signature, every statement finds its nearest seed in its NEAR row, and one aggregate by cluster and
profile gives the sums for the new centres, the loss and a fingerprint of the clustering. The driver holds seeds, at
most as many as profiles for each size.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass
from functools import partial

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .constraint import kept_frame
from .pairs import as_near, beside

#: A seed: signature, profile, statement.
Seed = tuple[int, int, int]


def pick_seeds(tops: list[Seed], ks: list[int], seed: int = 1, mode: str = "per_signature") -> dict[int, list[Seed]]:
    """k seeds for each k, by a hash of seed and id; per signature, each one's first comes before all others."""
    ranked = sorted((hashlib.md5(f"{seed}:{x[2]}".encode()).hexdigest(), x[2], x) for x in tops)
    if mode == "per_signature":
        met: set[int] = set()
        ranked = sorted((x[2][0] in met or met.add(x[2][0]) is not None, *x) for x in ranked)
    return {k: [x[-1] for x in ranked[:k]] for k in ks}


def _at(name: str, x):
    return F.get(name, x["k"])


def assigned(near: DataFrame, places: set[int], seeds: dict[int, list[Seed]], n_profiles: int) -> DataFrame:
    """NEAR rows with ``probe``, ``seed`` and ``ds`` (its distance), one a statement and size: the nearest seed of every statement, ties to
    the smallest id (a seed's own is itself; null: none in reach)."""
    probes, size = sorted(seeds), dict.fromkeys(places, 0)
    for sig, k in ((s, k) for x in seeds.values() for s, k, _ in x):
        size[sig] = max(size[sig], k + 1)
    rows = {sig: [[None] * n for _ in probes] for sig, n in size.items()}
    for n, probe in enumerate(probes):
        for sig, k, i in seeds[probe]:
            held = rows[sig][n][k]
            rows[sig][n][k] = (min(held[0], i), [*held[1], i]) if held else (i, [i])
    state = near.sparkSession.createDataFrame([(sig, *x) for sig, x in rows.items()], "sig_id bigint, " + ", ".join(f"s{n} array<struct<first:bigint,all:array<bigint>>>" for n in range(len(probes))))
    each = []
    for n, probe in enumerate(probes):
        there = partial(_at, f"s{n}")
        own = F.array_contains(F.coalesce(F.get(f"s{n}", F.col("k"))["all"], F.array().cast("array<bigint>")), F.col("stmt_id"))
        best = F.array_min(F.transform(F.filter("near", lambda x: there(x).isNotNull()), lambda x: F.struct(x["d"].alias("ds"), there(x)["first"].alias("seed"))))
        each.append(F.struct(F.lit(probe).cast("long").alias("probe"), F.when(own, F.struct(F.lit(0.0).alias("ds"), F.col("stmt_id").alias("seed"))).otherwise(best).alias("b")))
    out = beside(near, state, n_profiles * len(probes)).select("sig_id", "stmt_id", "weight", "k", "near", F.explode(F.array(*each)).alias("e"))
    return out.select("sig_id", "stmt_id", "weight", "k", "near", "e.probe", "e.b.seed", "e.b.ds")


@dataclass
class Clustering:
    seeds: list[Seed]
    loss: float
    mark: tuple
    centres: list[Seed]


def one_round(near: DataFrame, places: set[int], seeds: dict[int, list[Seed]], n_profiles: int, weighted: bool = False) -> dict[int, Clustering]:
    """For each size: the loss of its seeds, a fingerprint of the clusters, and the centres: of each cluster the member with
    the least sum of its members' distances to it. One job; a row for each cluster and profile in it comes to the driver."""
    a = assigned(near, places, seeds, n_profiles)
    rows = a.withColumn("x", F.explode("near"))
    own = F.col("x.k") == F.col("k")
    mine = lambda x: F.when(own, x)
    sums = rows.groupBy("probe", "sig_id", "seed", F.col("x.k").alias("k")).agg(
        F.round(F.sum((F.col("weight") if weighted else F.lit(1.0)) * F.col("x.d")), 6).alias("s"), F.count("*").alias("n"), F.min(mine(F.col("stmt_id"))).alias("member"), F.count(mine(F.lit(1))).alias("members"),
        F.bit_xor(mine(F.xxhash64("stmt_id", "seed"))).alias("mark"), F.sum(mine(F.col("weight") * F.col("ds"))).alias("loss"), F.count(mine(F.when(F.col("ds").isNull(), 1))).alias("lost")).where("member is not null")
    clusters: dict[int, dict[tuple, list]] = {probe: {} for probe in seeds}
    for r in sums.collect():
        clusters[r["probe"]].setdefault((r["sig_id"], r["seed"]), []).append(r)
    out = {}
    for probe, found in clusters.items():
        loss, mark, centres = 0.0, 0, []
        for (sig, seed), x in found.items():
            size = sum(r["members"] for r in x)
            loss += sum(r["loss"] or 0.0 for r in x)
            for r in x:
                mark ^= r["mark"]
            if seed is None:
                loss = float("inf")
                continue
            # A member that some other can't reach is no centre unless no member is better.
            _, _, member, k = min((r["n"] < size, r["s"], r["member"], r["k"]) for r in x)
            centres.append((sig, k, member))
        out[probe] = Clustering(seeds[probe], round(loss, 6), (mark, len(found)), sorted(centres))
    return out


def medoid_rounds(near: DataFrame, places: set[int], seeds: dict[int, list[Seed]], n_profiles: int, *, weighted_recentre: bool = False, max_rounds: int = 50) -> tuple[dict[int, Clustering], int]:
    """The last clustering of each size, and the number of rounds: assign and re-centre until a clustering recurs."""
    seen: dict[int, set] = {k: set() for k in seeds}
    done: dict[int, Clustering] = {}
    for rounds in range(1, max_rounds + 1):
        for probe, c in one_round(near, places, seeds, n_profiles, weighted_recentre).items():
            if c.mark in seen[probe] or rounds == max_rounds:
                done[probe] = c
            seen[probe].add(c.mark)
            seeds[probe] = c.centres
        seeds = {k: x for k, x in seeds.items() if k not in done}
        if not seeds:
            break
    return done, rounds


@dataclass
class Search:
    """What a medoid search looks at: NEAR rows, their signatures, and the first statement of each profile as possible seed."""

    near: DataFrame
    places: set[int]
    tops: list[Seed]

    @classmethod
    def of(cls, w: DataFrame, p: DataFrame) -> Search:
        near = as_near(w, p).persist()
        tops = [tuple(r) for r in near.groupBy("sig_id", "k").agg(F.min("stmt_id")).collect()]
        return cls(near, {s for s, _, _ in tops}, tops)


def compress_medoid(w: DataFrame, p: DataFrame, delta: float, *, seed: int = 1, seed_mode: str = "per_signature", weighted_recentre: bool = False, levels: int = 3, restarts: int = 1, start: list[Seed] | None = None, info: dict | None = None) -> DataFrame:
    """``stmt_id`` of the smallest feasible set of medoids that bisection on the size meets; the whole workload if none is.

    Sizes go from the number of signatures up to that of profiles (or of ``start``, ranked seeds): one statement a profile loses nothing.
    ``info`` takes the rounds and the sizes probed."""
    spark, x = w.sparkSession, Search.of(w, p)
    if delta <= 0 or not x.tops:
        return x.near.select("stmt_id")
    lo, hi = len({s for s, _, _ in x.tops}), len(start if start is not None else x.tops)
    best: list[Seed] | None = None
    info = {} if info is None else info
    info |= {"rounds": 0, "sizes": []}
    while lo <= hi:
        sizes, spans = [], [(lo, hi)]
        for _ in range(levels):  # every size that the next levels could ask for
            nxt = []
            for a, b in spans:
                if a <= b:
                    m = (a + b) // 2
                    sizes.append(m)
                    nxt += [(a, m - 1), (m + 1, b)]
            spans = nxt
        found: dict[int, Clustering] = {}
        for r in range(restarts):
            seeds = pick_seeds(x.tops, sizes, seed + r, seed_mode) if start is None else {k: start[:k] for k in sizes}
            clusterings, rounds = medoid_rounds(x.near, x.places, seeds, len(x.tops), weighted_recentre=weighted_recentre)
            info["rounds"] += rounds
            for k, c in clusterings.items():
                if k not in found or c.loss < found[k].loss:
                    found[k] = c
        info["sizes"] += sizes
        for _ in range(levels):
            if lo > hi:
                break
            m = (lo + hi) // 2
            if m not in found:
                break
            if found[m].loss < delta:
                best, hi = found[m].seeds, m - 1
            else:
                lo = m + 1
    return spark.createDataFrame([(i,) for _, _, i in best], "stmt_id bigint") if best is not None else x.near.select("stmt_id")


def compress_hybrid(w: DataFrame, p: DataFrame, delta: float, greedy_kept: DataFrame, **options) -> DataFrame:
    """Medoid search seeded with the greedy result, over sizes up to its number; the greedy result where no smaller set is feasible."""
    near = as_near(w, p).persist()
    ids = greedy_kept.select("stmt_id")
    own = F.row_number().over(Window.partitionBy("sig_id").orderBy("stmt_id"))
    rows = near.select("sig_id", "k", "stmt_id").join(ids, "stmt_id", "left_semi").withColumn("own", own).collect()  # one a profile at the most
    start = [(r["sig_id"], r["k"], r["stmt_id"]) for r in sorted(rows, key=lambda r: (r["own"], r["stmt_id"]))]
    found = compress_medoid(w, near, delta, start=start, **options)
    return found if found.count() <= len(start) else ids


def medoid_one_round(w: DataFrame, p: DataFrame, k: int, seed: int = 1) -> DataFrame:
    """``stmt_id`` and ``seed`` after seeding, one assignment, one re-centring and the assignment to the new centres."""
    x = Search.of(w, p)
    c = one_round(x.near, x.places, pick_seeds(x.tops, [k], seed), len(x.tops))[k]
    return assigned(x.near, x.places, {k: c.centres}, len(x.tops)).where("seed is not null").select("stmt_id", "seed")


def medoid_clusters(w: DataFrame, p: DataFrame, k: int, *, seed: int = 1, seed_mode: str = "per_signature", weighted: bool = False) -> DataFrame:
    """``stmt_id``, ``seed`` and ``d`` of the last round at size k."""
    x = Search.of(w, p)
    c, _ = medoid_rounds(x.near, x.places, pick_seeds(x.tops, [k], seed, seed_mode), len(x.tops), weighted_recentre=weighted)
    return assigned(x.near, x.places, {k: c[k].seeds}, len(x.tops)).where("seed is not null").select("stmt_id", "seed", F.col("ds").alias("d"))


__all__ = ["assigned", "compress_hybrid", "compress_medoid", "kept_frame", "medoid_clusters", "medoid_one_round", "medoid_rounds", "one_round", "pick_seeds"]
