"""Joins by time against plain loops, with nulls, ties, hot keys, wide gaps and empty sides."""

import random

import pytest

from condensa.operators.time_joins import as_of, in_range, overlapping

MOMENT, SPAN = "key bigint, id bigint, at bigint", "key bigint, id bigint, lo bigint, hi bigint"


def moments(rng, n, first):
    key = lambda: rng.choice([None, 0, 0, 0, 1, 2, 3])
    return [(key(), first + i, rng.choice([None, *range(-40, 200, 3)])) for i in range(n)]


def spans(rng, n, first):
    return [(k, i, at, None if at is None else at + rng.choice([-1, 0, 5, 60])) for k, i, at in moments(rng, n, first)]


@pytest.mark.parametrize("n", (0, 80))
@pytest.mark.parametrize("width", (1, 7, 1000))
def test_equal_loops(spark, width, n):
    rng = random.Random(width)
    left, right, a, b = moments(rng, 60, 0), moments(rng, n, 1000), spans(rng, 50, 0), spans(rng, n, 1000)
    got = as_of(spark.createDataFrame(left, MOMENT), spark.createDataFrame(right, MOMENT), width).collect()
    last = lambda k, at: max([(t, i) for q, i, t in right if None not in (k, at, t) and q == k and t <= at], default=(None, None))[1]
    assert sorted((r["id"], r["found"]) for r in got) == sorted((i, last(k, at)) for k, i, at in left)
    of = spark.createDataFrame(b, SPAN)
    got = in_range(spark.createDataFrame(left, MOMENT), of, width).collect()
    assert sorted(map(tuple, got)) == sorted((j, i) for k, i, at in left for q, j, lo, hi in b if None not in (k, at, lo) and k == q and lo <= at <= hi)
    got = overlapping(spark.createDataFrame(a, SPAN), of, width).collect()
    whole = [(x, y) for x in a for y in b if None not in (x[0], x[2], y[2]) and x[0] == y[0] and x[2] <= x[3] and y[2] <= y[3]]
    assert sorted(map(tuple, got)) == sorted((x[1], y[1]) for x, y in whole if x[2] <= y[3] and y[2] <= x[3])
