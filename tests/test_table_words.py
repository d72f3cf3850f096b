"""The queries on rewritings read their words from the events table."""

from collections import Counter

import duckdb
import pytest

from pathviews import workloads

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", ["rw_section2_lower", "rw_section2_possibility", "rw_hundred_labels"])
def test_equals_sql(spark, name):
    db = duckdb.connect()
    db.execute(f"CREATE VIEW events AS SELECT * FROM '{SF}/events.parquet'")
    want = db.execute(workloads.oracles()[name])
    names = [d[0] for d in want.description]
    got = workloads.queries()[name](spark, SF)
    assert got.columns == names
    assert Counter(tuple(r) for r in got.collect()) == Counter(want.fetchall())


def test_counts_come_from_the_table(spark, tmp_path):
    spark.read.parquet(f"{SF}/events.parquet").where("event_id < 250").write.parquet(f"{tmp_path}/events.parquet")
    run = lambda name: workloads.queries()[name](spark, str(tmp_path)).collect()
    assert [(r.word, r.n) for r in run("rw_hundred_labels")] == [("v1.r50.v2", 2)] * 2
    report = {r.case: (r.exact, r.found, r.missed) for r in run("exactness_report")}
    assert report["hundred"] == (True, 2, 0) and report["surplus"][1] == report["surplus"][2] > 0 and report["covered"][2] == 0 < report["alternating"][2]
    growth = {r.n: r.found for r in run("rewrite_growth")}
    assert set(growth) == set(range(2, 9)) and growth[2] >= growth[8]
    assert [r.n > 0 for r in run("hardness_cases")] == [True, True, False]


def test_growth_has_no_cap(spark):
    """A query whose n-th label before its end is R needs 2 to the n + 1 states, for each n named."""
    states = {r.n: r.states for r in workloads.queries()["rewrite_growth"](spark, SF).where("step = 'query, deterministic'").collect()}
    assert states == {n: 2 ** (n + 1) for n in range(2, 9)}
