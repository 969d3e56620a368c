"""Worked numbers, and a part of the queries against their SQL at the smallest size."""

import math

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from condensa.operators.distance_index import prefix_share
from condensa.operators.weights import transfer_weights
from condensa.sources.tables import TABLES

SF = "/root/testdata/sf0.001"
SOME = ("dist_sel_ex5", "weights_ex3", "selectivity_ex4", "dist_index_collapsed", "greedy_kept", "greedy_deduplicated", "medoid_bisect", "hybrid_kept", "sample_strat_progressive", "aqp_kept", "exact_optimum", "loss_max", "weights_benefit", "aqp_dist_all", "aqp_rel_error", "kmedian_as_loss", "stream_tumbling", "wl_o3_cube", "parsed_fixed")


@pytest.fixture(scope="module")
def db():
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return con


def normal(rows):
    flat = [tuple(None if v is None or (isinstance(v, float) and math.isnan(v)) else round(float(v), 5) if isinstance(v, (int, float)) and not isinstance(v, bool) else str(v) for v in r) for r in rows]
    return sorted(flat, key=lambda r: tuple((v is None, str(v)) for v in r))


@pytest.mark.parametrize("name", SOME)
def test_equals_sql(spark, db, name):
    df = entry.queries()[name](spark, SF)
    cols = sorted(df.columns)
    want = db.sql(entry.oracle_sql()[name])
    assert sorted(want.columns) == cols
    at = [want.columns.index(c) for c in cols]
    assert normal([[r[c] for c in cols] for r in df.collect()]) == normal([[r[k] for k in at] for r in want.fetchall()])


def test_worked_numbers(spark):
    a, b = (F.array(*[F.struct(F.lit(v).alias("sel"), F.lit(c).alias("col")) for v, c in x]) for x in (((0.1, "c1"), (0.2, "c3"), (0.3, "c2")), ((0.2, "c2"), (0.4, "c3"), (0.5, "c1"))))
    shares = spark.range(1).select(*[prefix_share(a, b, F.lit(p)).alias(str(p)) for p in (1, 2, 3)]).first()
    assert [round(x - y, 6) for x, y in zip(shares, (0.1, 0.02, 0.006))] == [0.2, 0.04, 0.0]
    w, a = spark.createDataFrame([(i, 1.0) for i in (1, 2, 3)], "stmt_id bigint, weight double"), spark.createDataFrame([(1, 2)], "src bigint, dst bigint")
    table = spark.createDataFrame([(1, 1, 50.0), (1, 2, 50.0), (2, 2, 40.0), (2, 1, 40.0), (3, 3, 45.0)], "i bigint, j bigint, a double")
    got = transfer_weights(w, w.where("stmt_id > 1"), a, "benefit", table)
    assert {r["stmt_id"]: r["weight_adj"] for r in got.collect()} == {2: 2.25, 3: 1.0}


def test_every_sql_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_entry_keeps_some(spark):
    got = entry.entry(spark).collect()
    assert 0 < len(got) < 1000 and {"stmt_id", "weight", "weight_adj", "n_absorbed"} == set(got[0].asDict())
