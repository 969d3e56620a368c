import itertools
import random
import re

import numpy as np
import pytest
import xxhash

from condensa.llm import simhash
from condensa.llm.components import connected_components
from condensa.llm.substring_dedup import LEAST, remove_repeated_passages


def vocabulary(r, n=4000):
    return ["".join(r.choice("abcdefghij") for _ in range(r.randint(3, 8))) for _ in range(n)]


def prose(r, words, n):
    return " ".join(r.choice(words) for _ in range(n))


def test_gray_index_equals_brute_force():
    r = np.random.default_rng(3)
    base = r.integers(0, 1 << 64, 40, np.uint64)
    words = np.unique(np.concatenate([base, *(base ^ (np.uint64(1) << r.integers(0, 64, 40, np.uint64)) for _ in range(6)), r.integers(0, 1 << 64, 100, np.uint64)]))
    for limit in (0, 1, 3, 8):
        for group in (np.zeros(len(words), np.int64), r.integers(0, 5, len(words)), r.integers(0, 200, len(words))):
            for fan in (4, 16):
                found = [(int(a), int(b)) for q, j in simhash.GrayIndex(words, group, fan).pairs(limit, 50) for a, b in zip(q, j)]
                assert len(found) == len(set(found))
                want = {(a, b) for a, b in itertools.combinations(range(len(words)), 2) if group[a] == group[b] and int(words[a] ^ words[b]).bit_count() <= limit}
                assert {(min(x), max(x)) for x in found} == want


def test_gray_rank_orders_neighbours_one_bit_apart():
    n = np.arange(256, dtype=np.uint64)
    by_rank = np.empty(256, np.uint64)
    by_rank[simhash.gray_rank(n).astype(int)] = n
    assert all(int(a ^ b).bit_count() == 1 for a, b in itertools.pairwise(by_rank.tolist()))


def test_components(spark):
    r = random.Random(2)
    edges = [(r.randint(0, 60), r.randint(0, 60)) for _ in range(45)] + [(k, k + 1) for k in range(100, 160)] + [(200, k) for k in range(201, 240)]
    parent = {x: x for e in edges for x in e}

    def top(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        x, y = top(a), top(b)
        parent[max(x, y)] = min(x, y)
    got = {row["node"]: row["root"] for row in connected_components(spark.createDataFrame([*edges, (7, None), (9, 9)], "a bigint, b bigint")).collect()}
    assert all(got.get(x, x) == top(x) for x in parent)
    assert connected_components(spark.createDataFrame([], "a bigint, b bigint")).count() == 0


def simhash_rows():
    r = random.Random(8)
    words = vocabulary(r)
    rows = [prose(r, words, r.randint(30, 200)) for _ in range(60)]
    rows += [t + " " + r.choice(words) for t in rows[:15]] + rows[:5] + ["", " \n", "one", "one two", "ONE TWO", "one two three"]
    return list(enumerate(rows, 10))


def plain_fingerprint(text):
    """Of the words' rule alone, bit by bit."""
    words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    shingles = [" ".join(words[k : k + 3]) for k in range(len(words) - 2)] or ([" ".join(words)] if words else [])
    hashes = [xxhash.xxh64(x.encode(), seed=42).intdigest() for x in shingles]
    return sum(1 << b for b in range(64) if sum(h >> b & 1 for h in hashes) * 2 > len(hashes))


@pytest.mark.parametrize("chunk", [1024, 2])
def test_simhash_classes_equal_brute_force(spark, monkeypatch, chunk):
    monkeypatch.setattr(simhash, "CHUNK", chunk)  # the way of very full keys
    rows = [*simhash_rows(), (5, None), (300, None)]
    fp = {d: plain_fingerprint(t) for d, t in rows}
    assert fp[5] == 0
    root = {d: d for d in fp}

    def top(d):
        while root[d] != d:
            d = root[d]
        return d

    for a, b in itertools.combinations(sorted(fp), 2):
        if (fp[a] ^ fp[b]).bit_count() <= simhash.BITS_APART:
            x, y = top(a), top(b)
            root[max(x, y)] = min(x, y)
    got = {x["doc_id"]: (x["fp"] % (1 << 64), x["component_id"]) for x in simhash.near_duplicate_classes(spark.createDataFrame([(d, t, 1) for d, t in rows], "doc_id bigint, text string, fp int")).collect()}
    assert got == {d: (fp[d], top(d)) for d in fp}


def test_verified_classes_find_near_copies_only(spark):
    r = random.Random(5)
    words = vocabulary(r)
    rows = [prose(r, words, 150) for _ in range(40)]
    near = []
    for t in rows[:20]:
        w = t.split()
        w[r.randrange(5, 140)] = "changed"
        near.append(" ".join(w))
    other = [" ".join(x if r.random() < 0.5 else "other" + x for x in t.split()) for t in rows[20:]]
    all_rows = list(enumerate([*rows, *near, *other, rows[0]]))
    got = {x["doc_id"]: x["component_id"] for x in simhash.verified_classes(spark.createDataFrame(all_rows, "doc_id bigint, text string")).collect()}
    assert sum(got[40 + k] == k for k in range(20)) >= 18 and got[len(all_rows) - 1] == 0
    assert all(got[k] == k for k in range(40)) and all(got[60 + k] == 60 + k for k in range(20))


def test_verified_classes_recall_between_different_texts(spark):
    """Of the pairs of different texts of similarity 0.8, short ones too, 0.9 at the least share a class; no exact copies take part."""
    r = random.Random(15)
    words = vocabulary(r)
    rows = [prose(r, words, n) for n in (12, 25, 40, 40, 60, 60, 90, 90, 150, 300) for _ in range(6)]
    rows += [" ".join(w[: len(w) - len(w) // 14] + [r.choice(words) for _ in range(len(w) // 14)]) for w in map(str.split, rows)] + [t + " " + r.choice(words) for t in rows[:12]]
    rows = list(enumerate(dict.fromkeys(rows)))
    sets = [set(simhash.shingle_set(t, 5).tolist()) for _, t in rows]
    near = [(a, b) for a, b in itertools.combinations(range(len(rows)), 2) if len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])]
    got = {x["doc_id"]: x["component_id"] for x in simhash.verified_classes(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert len(near) > 50 and sum(got[a] == got[b] for a, b in near) >= 0.9 * len(near)


def test_links_of_a_group_equal_brute_force():
    r = random.Random(31)
    pool = [r.getrandbits(64) for _ in range(6000)]
    for n, cut in ((60, 2048), (40, 32)):
        sets = []
        for _ in range(n):
            base = sets[r.randrange(len(sets))] if sets and r.random() < 0.7 else set(r.sample(pool, r.randint(20, 120)))
            sets.append(set(r.sample(sorted(base), max(1, len(base) - r.randint(0, 20)))) | set(r.sample(pool, r.randint(0, 6))))
        known = np.array([r.randrange(n) for _ in range(n)])
        old, simhash.WHOLE_SET = simhash.WHOLE_SET, cut
        try:
            links, unsure = simhash.links_of_group(known, np.array(list(map(len, sets))), [np.sort(np.array(list(x), np.uint64)) for x in sets], 0.8)
        finally:
            simhash.WHOLE_SET = old
        near = {(a, b) for a, b in itertools.combinations(range(n), 2) if known[a] != known[b] and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])}
        top = {int(k): int(k) for k in known}

        def at(x):
            while top[x] != x:
                x = top[x]
            return x

        for a, b in links:
            top[at(a)] = at(b)
        joined = {(a, b) for a, b in near if at(int(known[a])) == at(int(known[b]))}
        assert near and joined | set(unsure) >= near  # each link is made here or looked at again
        if cut == 2048:
            assert not unsure and joined == near
            sizes = [len({at(int(k)) for k in known})]
            for a, b in near:
                top[at(int(known[a]))] = at(int(known[b]))
            assert sizes == [len({at(int(k)) for k in known})]  # and none that is not one


def test_a_large_family_is_resolved_without_a_row_for_each_pair(spark, monkeypatch):
    """700 copies of one text with a tenth of the words changed, so that most pairs are a little less alike than 0.8."""
    r = random.Random(77)
    words = vocabulary(r)
    base = prose(r, words, 150).split()
    rows = []
    for k in range(700):
        w = list(base)
        for at in r.sample(range(150), r.choice((0, 1, 2, 3, 4, 5, 6))):
            w[at] = r.choice(words)
        rows.append((k, " ".join(w)))
    made = []
    plain = simhash.written
    monkeypatch.setattr(simhash, "written", lambda df, label: made.append((label, plain(df, label))) or made[-1][1])
    got = {x["doc_id"]: x["component_id"] for x in simhash.verified_classes(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    sets = [set(simhash.shingle_set(t, 5).tolist()) for _, t in rows]
    near = [(a, b) for a, b in itertools.combinations(range(700), 2) if len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])]
    assert len(near) > 5000 and sum(got[a] == got[b] for a, b in near) >= 0.99 * len(near)
    assert max(df.count() for label, df in made if label in ("candidates", "half-pairs", "links", "class-links")) <= 1400


def test_empty_tables_and_odd_ids(spark):
    kind = "doc_id bigint, text string, node string, fp int"
    assert simhash.near_duplicate_classes(spark.createDataFrame([], kind)).count() == 0
    assert simhash.verified_classes(spark.createDataFrame([], kind)).count() == 0
    rows = [(None, "a b c d e f", "x", 1), (3, "a b c d e f", "x", 1), (3, "g h i j k l", "x", 1), (3, "g h i j k l", "x", 1), (None, None, None, None)]
    got = simhash.near_duplicate_classes(spark.createDataFrame(rows, kind)).collect()
    assert len(got) == 5 and {x["component_id"] for x in got if x["doc_id"] == 3} == {3}


def test_passages(spark):
    r = random.Random(4)
    words = vocabulary(r)
    shared = [prose(r, words, n) for n in (60, 80, 120, 400)]
    rows = [(k, f"{prose(r, words, r.randint(0, 80))} {r.choice(shared)} {prose(r, words, r.randint(0, 80))}") for k in range(30)]
    rows += [(k, prose(r, words, r.randint(0, 200))) for k in range(30, 50)] + [(60, None), (61, ""), (62, "short text")]
    swapped = shared[3].split()
    swapped[100] = swapped[300] = "changed"
    rows.append((70, f"{prose(r, words, 30)} {' '.join(swapped)} {prose(r, words, 30)}"))
    got = {x["doc_id"]: x for x in remove_repeated_passages(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    seen = set()
    for d, t in rows:
        w = (t or "").split()
        marks = np.zeros(len(w), bool)
        windows = [tuple(w[k : k + LEAST]) for k in range(len(w) - LEAST + 1)]
        for k, x in enumerate(windows):
            if x in seen:
                marks[k : k + LEAST] = True
        seen |= set(windows)
        mine = np.zeros(len(w), bool)
        for s in got[d]["spans"]:
            mine[s["start"] : s["stop"]] = True
        assert got[d]["n_words"] == len(w) and got[d]["n_repeated"] == mine.sum()
        assert not (marks & ~mine).any(), d
        if d < 60:
            assert (mine & ~marks).sum() <= 10, d  # a chance word or two at the ends
    assert got[70]["n_repeated"] >= 380 and got[70]["kept"].split()[:30] == rows[-1][1].split()[:30]
    assert remove_repeated_passages(spark.createDataFrame([], "doc_id bigint, text string")).count() == 0


def test_keys_with_the_same_nodes_are_one(spark, monkeypatch):
    """Of keys with the same nodes, sets are brought together by one."""
    keys, plain = [], simhash.written
    monkeypatch.setattr(simhash, "written", lambda df, label: keys.append(plain(df, label)) or keys[-1] if label == "keys" else plain(df, label))
    words = [f"word{k}" for k in range(120)]
    texts = {1: " ".join(words), 2: " ".join(words[:-1] + ["other"]), 3: " ".join(words[60:] + words[:60])}
    docs = spark.createDataFrame([(k, k, t) for k, t in texts.items()], "id bigint, node bigint, text string")
    nodes = plain(simhash._prints_and_sketches(docs, 5).drop("id").selectExpr("*", "node known"), "nodes")
    assert {(1, 2)} <= {tuple(x) for x in simhash.likely_pairs(nodes, 6, 0).collect()}
    grams = [(k, bytearray(simhash.shingle_set(t, 5).tobytes())) for k, t in texts.items()]
    sets = plain(spark.createDataFrame([(k, len(x) // 8, x) for k, x in grams], "node bigint, n bigint, grams binary"), "sets")
    sure, unsure = simhash.links_by_sets(nodes, sets, 6, 0.8)
    assert {frozenset(x) for x in sure.collect()} >= {frozenset((1, 2))} and unsure.count() == 0
    assert keys[-1].count() <= 4  # the groups of two or three nodes that there can be


def test_texts_that_stay_are_shuffled_once(spark):
    import corpus_pipeline

    rows = [(1, "a b c d e f"), (1, "a b c d e f"), (None, "g h i j k l"), (None, "g h i j k l"), (0, "m n o p q r"), (2, "a b c d e f")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        kept = corpus_pipeline.near_duplicates_stage(spark, docs, "")
        plan = kept._jdf.queryExecution().executedPlan().toString()
        assert plan.count("Exchange hashpartitioning") == 2
        assert sorted(map(str, kept.collect())) == sorted(str(x) for x in spark.createDataFrame([rows[0], rows[2], rows[4]], docs.schema).collect())
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
