"""The driver's contract: names, columns and a sample of queries against their SQL."""

import pytest

import __spark_entry__ as entry

SAMPLE = ["edge_card_g2", "toy_world_probability", "exact_ie_f4", "heaviest_first_leaders_g7", "shared_leaders_bits_g2", "union_leaders_g6", "candidates_g6", "op_asof", "op_range_join", "win_session", "trial_bounds"]


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_flagship(spark):
    out = entry.entry(spark)
    assert out.columns == ["l1", "l2", "r1", "r2", "w", "hits", "n_trials", "p_hat"] and 0 < out.count() <= 10


@pytest.mark.parametrize("name", SAMPLE)
def test_query_equals_sql(spark, duck, name):
    got = entry.queries()[name](spark, "/root/testdata/sf0.001")
    ex = duck("sf0.001").execute(entry.oracle_sql()[name])
    cols = [c[0] for c in ex.description]
    assert sorted(cols) == sorted(got.columns)
    tidy = lambda r: tuple(round(v, 9) if isinstance(v, float) else v for v in r)
    assert sorted((tidy(r[c] for c in cols) for r in got.collect()), key=repr) == sorted(map(tidy, ex.fetchall()), key=repr)
