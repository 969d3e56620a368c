import random
import tracemalloc

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from condensa.llm import simhash
from condensa.llm.common import sieve, written


def test_sieve_passes_every_value_and_few_others(spark):
    r = random.Random(4)
    values = r.sample(range(-(1 << 60), 1 << 60), 3000)
    rows = [(x, True) for x in values] + [(x, False) for x in r.sample(range(-(1 << 60), 1 << 60), 5000)] + [(None, False)]
    may = sieve(written(spark.createDataFrame([(x,) for x in [*values, *values[:50]]], "v bigint"), "values"))
    got = spark.createDataFrame(rows, "w bigint, asked boolean").where(may("w")).collect()
    assert {x["w"] for x in got if x["asked"]} == set(values)
    assert sum(not x["asked"] for x in got) < 800
    nothing = sieve(written(spark.createDataFrame([], "v bigint"), "values"))
    assert spark.createDataFrame(rows, "w bigint, asked boolean").where(nothing("w")).count() == 0
    of_null = sieve(written(spark.createDataFrame([(None,)], "v bigint"), "values"))
    assert spark.createDataFrame([(None,), (5,)], "w bigint").where(of_null("w")).where("w IS NULL").count() == 1


def test_sieve_takes_no_python_worker(spark):
    may = sieve(written(spark.createDataFrame([(x,) for x in range(20)], "v bigint"), "values"))
    rows = spark.range(40).where(may("id") | ~may("id"))
    assert "Python" not in rows._jdf.queryExecution().executedPlan().toString() and rows.count() == 40


def test_sieve_of_several_bitmaps(spark):
    values = written(spark.range(0, 60000, 3).select("id"), "values")
    may = sieve(values)
    left, gone = spark.range(60000).where(may("id")), spark.range(60000).where(~may("id"))
    assert left.where("id % 3 = 0").count() == 20000 and left.count() < 24000 and left.count() + gone.count() == 60000


@pytest.mark.parametrize("stage", [name for name, _ in corpus_pipeline.STAGES])
def test_stages_take_texts_in_small_batches(spark, stage):
    def sizes(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([b.nbytes])], ["n"])

    rows = [(k, w * 4000, "en", "web", 4000) for k, w in enumerate("abcd")]
    sf_dir = "/root/testdata/sf0.001"
    docs = written(spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint"), "docs")
    spark.conf.unset(corpus_pipeline.BATCH)
    try:
        dict(corpus_pipeline.STAGES)[stage](spark, docs, sf_dir)
        large = spark.range(0, 6000, 1, 1).select(F.repeat(F.lit("x"), 3000).alias("t"))
        assert max(x["n"] for x in large.mapInArrow(sizes, "n bigint").collect()) < 5 << 20
        spark.conf.set(corpus_pipeline.BATCH, "1m")
        dict(corpus_pipeline.STAGES)[stage](spark, docs, sf_dir)
        assert spark.conf.get(corpus_pipeline.BATCH) == "1m"
    finally:
        spark.conf.unset(corpus_pipeline.BATCH)


@pytest.mark.parametrize("limit", [0, 3, 6])
def test_near_rows_equal_brute_force(limit):
    r = np.random.default_rng(limit)
    base = r.integers(0, 1 << 64, 12, np.uint64)
    words = np.concatenate([base[r.integers(0, 12, 150)] ^ (np.uint64(1) << r.integers(0, 64, 150, np.uint64)), base, base, np.zeros(6, np.uint64)])
    group, known = r.integers(0, 8, len(words)), r.integers(0, 9, len(words))
    want = [any(k != j and group[k] == group[j] and known[k] != known[j] and int(words[k] ^ words[j]).bit_count() <= limit for j in range(len(words))) for k in range(len(words))]
    assert simhash.near_in_groups(group, words, known, limit).tolist() == want


@pytest.mark.parametrize("turn", [0, 2])
def test_pairs_of_a_large_near_family_are_held_a_part_at_a_time(turn):
    r = np.random.default_rng(3)
    n = 2000
    words = np.uint64(77) ^ (np.uint64(1) << r.integers(0, 64, n, np.uint64))
    sketches, known, node = r.integers(1, 3, (n, simhash.BINS)).astype(np.uint8), np.arange(n), r.permutation(n) * 7919
    sketches[: n // 2] = sketches[0]  # half agree in all bins
    a, b = map(np.concatenate, zip(*simhash.GrayIndex(words).pairs(6)))
    assert len(a) == n * (n - 1) // 2 == len(set(zip(np.minimum(a, b).tolist(), np.maximum(a, b).tolist())))
    tracemalloc.start()
    x, y, rank = simhash.likely_in_groups(np.zeros(n, np.int64), words, sketches, known, node, 6, turn)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 40e6
    agree = (sketches[:, None, :] == sketches[None, :, :]).mean(2)
    least = simhash.SIMILAR - simhash.DEVIATIONS * np.sqrt(simhash.SIMILAR * (1 - simhash.SIMILAR) / simhash.BINS)
    likely = (agree >= least) & ~np.eye(n, dtype=bool)
    assert y.tolist() == np.flatnonzero(likely.any(1)).tolist() and likely[x, y].all()
    if not turn:
        assert np.array_equal(rank, np.where(likely, agree, 0).max(1)[y])
        assert x.tolist() == [int(np.flatnonzero(likely[k] & (agree[k] == agree[k][likely[k]].max()))[0]) for k in y.tolist()]


def exchanged(spark, rows):
    """Bytes of shuffle files that the last plan of ``rows`` writes, by its metrics."""
    plan = rows._jdf.queryExecution().executedPlan()
    rows.foreach(lambda x: None)
    left, total = [plan], 0
    while left:
        p = left.pop()
        if p.getClass().getSimpleName() == "AdaptiveSparkPlanExec":
            left.append(p.executedPlan())
            continue
        if p.getClass().getSimpleName() == "ShuffleQueryStageExec":
            left.append(p.plan())
            continue
        m = p.metrics().get("shuffleBytesWritten")
        total += m.get().value() if m.isDefined() else 0
        left += [p.children().apply(k) for k in range(p.children().size())]
    return total


def texts(n):
    r = random.Random(12)
    rows = [(k, " ".join("%08x" % r.getrandbits(32) for _ in range(400)), 7) for k in range(n)]
    return rows + [(n + k, rows[k][1], 7) for k in range(4)]


@pytest.mark.parametrize("stage", ["near_duplicates", "repeated_passages"])
def test_texts_without_partners_are_not_exchanged(spark, stage):
    rows, before = texts(200), spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    docs = written(spark.createDataFrame(rows, "doc_id bigint, text string, n_chars bigint").repartition(3), "docs")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        out = dict(corpus_pipeline.STAGES)[stage](spark, docs, "")
        moved = exchanged(spark, out)
        got = {x["doc_id"]: x["text"] for x in out.collect()}
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    assert moved < 0.5 * sum(len(t) for _, t, _ in rows)
    assert {k: got[k] for k in range(200)} == {k: t for k, t, _ in rows[:200]}
    assert sorted(k for k in got if k >= 200) == ([] if stage == "near_duplicates" else [200, 201, 202, 203]) and not any(got[k] for k in got if k >= 200)
