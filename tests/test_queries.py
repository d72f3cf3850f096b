"""Registered queries against their SQL on the smallest tables."""

from collections import Counter

import duckdb
import pytest

from pathviews import workloads

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
NAMES = ("rpq_starfree_joins", "rpq_two_words", "verified_pp", "view_graph", "provenance_pairs", "er_multi_view", "er_single_k", "op_asof_join", "op_range_join", "rw_section2_partial", "exactness_report", "st_tumbling", "st_sliding", "st_session", "st_dedup", "st_watermark_late", "st_stream_static", "st_interval_join", "st_stateful_dfa", "st_foreach_delta", "lazy_pl_exact", "supply_direct", "lazy_accesses", "hardness_cases", "complete_or_direct", "lower_plus_residue")


def plain(v):
    return round(v, 6) if isinstance(v, float) else v


@pytest.mark.parametrize("name", NAMES)
def test_equals_sql(spark, name):
    db = duckdb.connect()
    for t in TABLES:
        db.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    got = workloads.queries()[name](spark, SF)
    want = db.execute(workloads.oracles()[name])
    names = [d[0] for d in want.description]
    assert sorted(names) == sorted(got.columns)
    assert Counter(tuple(plain(r[n]) for n in names) for r in got.collect()) == Counter(tuple(map(plain, r)) for r in want.fetchall())
