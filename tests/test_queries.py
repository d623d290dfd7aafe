"""Every registered query of the join against its DuckDB twin on the smallest tables."""

import pytest

from tests.conftest import duck, rows
from thetaweave.workloads import ORACLES, QUERIES

TABLES = "customer supplier part orders lineitem events embeddings".split()


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_query(spark, small_dir, name):
    got = QUERIES[name](spark, small_dir).toPandas()
    if name in ORACLES:
        want = duck(small_dir, TABLES).execute(ORACLES[name]).df()
        assert sorted(got.columns) == sorted(want.columns)
        assert rows(got) == rows(want)


def test_entry_points(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 1000
    assert set(e.oracle_sql()) <= set(e.queries())


def test_models_move_as_reported(spark, small_dir):
    q = lambda n: QUERIES[n](spark, small_dir).toPandas()
    unsafe = q("and_stage_unsafe_correctness").set_index(["lanes", "per_second"])
    share = unsafe.n_correct / unsafe.n
    assert share[10, 500] > share[10, 5000] and share[40, 5000] > share[10, 5000] and share[10, 5000] < 0.05
    keyed = q("and_stage_keyed_correctness")
    assert (keyed.n == keyed.n_correct).all()
    robin, cache = q("state_lag_round_robin"), q("state_lag_cache")
    assert robin[robin.lane > 0].lag_sum.min() > 3 * cache[cache.lane > 0].lag_sum.max() and q("state_lag_stamped").lag_sum.sum() == 0
    rate = q("synthetic_match_rate").set_index("overlap_pct").n_matches
    assert rate[100] > rate[75] > rate[50] > rate[25]
    tree, perm = q("memory_model_merge_tree"), q("memory_model_immutable")
    assert tree.bytes.sum() > 1.5 * perm.bytes.sum()
