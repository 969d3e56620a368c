import hashlib
import random

import pytest
from pyspark.sql import functions as F

from condensa.llm.suffix_dedup import LENGTH, remove_repeats


def brute(rows):
    """rows: (doc_id, bytes), in order of id, ids distinct."""
    seen, out = set(), {}
    for doc, raw in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0)):
        gone = bytearray(len(raw))
        for s in range(len(raw) - LENGTH + 1):
            w = raw[s : s + LENGTH]
            if w in seen:
                gone[s : s + LENGTH] = b"\1" * LENGTH
            seen.add(w)
        kept = bytes(c for c, g in zip(raw, gone) if not g)
        spans = sum(g and not (k and gone[k - 1]) for k, g in enumerate(gone))
        out[doc] = (len(raw), sum(gone), spans, hashlib.sha256(kept).hexdigest())
    return out


def texts():
    r = random.Random(5)
    word = lambda: "".join(r.choice("abcdeé") for _ in range(r.randint(2, 7)))
    prose = lambda n: " ".join(word() for _ in range(n))
    shared = [prose(n) for n in (12, 20, 22, 25, 60, 300)]
    rows = []
    for k in range(80):
        parts = [prose(r.randint(0, 60)) for _ in range(3)]
        for _ in range(r.randint(0, 3)):
            parts.insert(r.randint(0, 3), r.choice(shared))
        rows.append("".join(parts))
    rows += [rows[0], rows[0], rows[3][:500], "x" * 1000, "ab" * 400, "x" * 150, ("abc " * 60), "", " ", prose(900), "y" * 99, "y" * 100, "y" * 101]
    rows.append(rows[70] + rows[70])
    return rows


@pytest.mark.parametrize("batch", [10_000, 7])
def test_against_brute_force(spark, batch):
    rows = [(k * 3, t) for k, t in enumerate(texts())]
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", batch)
    try:
        got = remove_repeats(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)).withColumn("h", F.sha2("kept", 256)).collect()
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    expected = brute([(d, t.encode()) for d, t in rows])
    assert {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["h"]) for r in got} == expected
    assert sum(v[1] for v in expected.values()) > 1000


def test_nulls_repeats_and_other_columns(spark):
    long = "the same long line " * 20
    rows = [(None, long, 1), (5, None, 2), (7, long, 3), (7, long, 3), (9, "", 4)]
    got = remove_repeats(spark.createDataFrame(rows, "doc_id long, text string, raw int")).collect()
    by = {}
    for r in got:
        by.setdefault(r["doc_id"], []).append(r)
    assert len(got) == 5 and len(by[7]) == 2 and by[7][0]["n_removed"] == by[7][1]["n_removed"] == len(long)
    assert by[None][0]["n_removed"] < len(long) and by[5][0]["n_bytes"] == 0 and by[9][0]["n_spans"] == 0
    assert remove_repeats(spark.createDataFrame([], "doc_id long, text string")).count() == 0
