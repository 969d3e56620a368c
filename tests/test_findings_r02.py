"""What the second round of findings asked for."""

import duckdb
import pytest

import __spark_entry__ as entry
from condensa.sources.tables import TABLES
from tests.test_queries import SF, normal


@pytest.fixture(scope="module")
def db():
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return con


def equals_sql(spark, db, name):
    df = entry.queries()[name](spark, SF)
    cols, want = sorted(df.columns), db.sql(entry.oracle_sql()[name])
    assert sorted(want.columns) == cols
    at = [want.columns.index(c) for c in cols]
    got = normal([[r[c] for c in cols] for r in df.collect()])
    assert got and got == normal([[r[k] for k in at] for r in want.fetchall()])
    return df


def test_sessions_are_a_written_table(spark, db):
    df = equals_sql(spark, db, "stream_session")
    assert df.inputFiles() and all("capture-" in f for f in df.inputFiles())


def test_optimizer_estimates_from_counted_columns(spark):
    est = {(r["src"], r["dst"]): r["d"] for r in entry.queries()["aqp_diff_cbo"](spark, SF).collect()}
    exact = {(r["src"], r["dst"]): r["d"] for r in entry.queries()["aqp_diff_cells"](spark, SF).collect()}
    assert set(est) == set(exact) and est[1, 2] < 0.1 and abs(est[3, 1] - exact[3, 1]) < 0.1
    assert sum(abs(est[x] - exact[x]) for x in exact) / len(exact) < 0.1


def test_average_error_limit_of_captured_templates(spark, db):
    df = equals_sql(spark, db, "delta_aqp")
    n = db.sql("select count(*) from events").fetchall()[0][0]
    assert abs(df.first()["delta"] - 0.1 * n) < 1e-6


def reads(df, *tables) -> bool:
    """Whether the plan scans these tables."""
    plan = df._jdf.queryExecution().optimizedPlan().treeString() + str(df.inputFiles())
    return all(f"/{t}.parquet" in plan for t in tables)


def test_prefix_shares_of_measured_selectivities(spark, db):
    assert reads(equals_sql(spark, db, "dist_sel_ex5"), "lineitem")


def test_calls_of_growing_parts_of_the_events(spark, db):
    rows = entry.queries()["exp_calls"](spark, SF).collect()
    want = [db.sql(f"select count(*) from events where event_id % 8 < {e}").fetchall()[0][0] for e in (1, 2, 4, 8)]
    assert sorted({r["n"] for r in rows}) == want and len(rows) == 8
    for r in rows:
        n, k = r["n"], r["n"] // 5
        assert 0 < r["calls"] <= n * (n - 1) if r["search"] == "greedy" else abs(r["calls"] - 4 * ((n - k) * k + k * (n / k) ** 2)) < 1e-3


def test_medians_of_a_graph_over_lines(spark, db):
    cost = equals_sql(spark, db, "kmedian_cost")
    assert reads(cost, "lineitem") and cost.first()["cost"] > 0
    assert equals_sql(spark, db, "kmedian_as_loss").first()["cost"] == cost.first()["cost"]


def test_source_log_is_run_by_events(spark, db):
    assert reads(equals_sql(spark, db, "log_source_weights"), "events")


def test_features_of_event_texts(spark, db):
    assert reads(equals_sql(spark, db, "parsed_fixed"), "events")


def test_sample_signatures_of_events(spark, db):
    assert reads(equals_sql(spark, db, "sig_aqp"), "events")


def test_weights_of_measured_benefits(spark, db):
    rows = {r["stmt_id"]: r for r in equals_sql(spark, db, "weights_ex3").collect()}
    # Benefits are of the table: the pages that a scan saves, not a share of 1.25.
    assert set(rows) == {2, 3} and rows[2]["n_absorbed"] == 1 and rows[2]["weight_adj"] not in (1.0, 2.25)


def test_written_stages_leave_no_shuffle_files(spark):
    from condensa.llm import common

    held = spark.conf.get(common.SHUFFLES_GO, None)
    statuses = spark.sparkContext._jsc.sc().env().mapOutputTracker().shuffleStatuses
    before = statuses().size()
    df = common.written(spark.range(1000).repartition(3, "id"), "groups")
    assert statuses().size() <= before and spark.conf.get(common.SHUFFLES_GO, None) == held
    assert df.count() == 1000
