"""The worked example: results, states after the first rows, numbers of updates, and what goes wrong without each safeguard."""

import pytest

from rangefold import measures as M
from rangefold.baselines import range_join_baseline
from rangefold.model import ConditionError
from rangefold.strategies import Options, base_keyed, condition_aggregate, explain, shared_intermediate
from rangefold.workloads import STAYS_BASE, STAYS_DETAIL, STAYS_PROJECTED, STAYS_SPECS, spark_sql, spec

WANT = [(24, 6, 16, 5), (24, 6, 24, 6), (44, 10, 21, 7), (44, 10, 44, 10)]


@pytest.fixture(scope="module")
def stays(spark):
    return spark_sql(spark, "", STAYS_BASE).localCheckpoint(), spark_sql(spark, "", STAYS_DETAIL).localCheckpoint()


def values(df):
    return [tuple(r)[2:] for r in df.orderBy("bd", "bu").collect()]


@pytest.mark.parametrize("strategy", ["direct", "shared", "separate", "merged", "auto"])
def test_result(stays, strategy):
    assert values(condition_aggregate(*stays, list(STAYS_SPECS), strategy)) == WANT


@pytest.mark.parametrize("how", ["grouping_sets", "rollup_from_finest"])
def test_shared_scans(stays, how):
    assert values(condition_aggregate(*stays, list(STAYS_SPECS), "merged", Options(share_scan=how))) == WANT


def test_projected_base_has_three_rows(spark, stays):
    out = values(condition_aggregate(spark_sql(spark, "", STAYS_PROJECTED), stays[1], list(STAYS_SPECS)))
    assert out == WANT[:2] + WANT[3:]


def test_range_join_baseline(stays):
    assert values(range_join_baseline(*stays, list(STAYS_SPECS))) == WANT


def test_without_projection_partials_count_repeatedly(stays):
    assert values(shared_intermediate(*stays, list(STAYS_SPECS), project=False))[0] == (72, 18, 16, 5)


def test_base_keyed_loses_groups_and_is_refused(stays):
    b, r = stays
    b, r = b.withColumnsRenamed({"bd": "d", "bu": "u"}), r
    specs = [spec("sum", "c2", "s", "r.d <= b.d AND r.u <= b.u"), spec("count_star", "n2", None, "r.d <= b.d AND r.u <= b.u")]
    lost = [tuple(x)[2:] for x in base_keyed(b, r, specs, guarded=False).orderBy("d", "u").collect()]
    assert lost == [(7, 2), (15, 3), (7, 2), (30, 5)]
    with pytest.raises(ConditionError):
        condition_aggregate(b, r, specs, "base_keyed")


def test_update_counts(stays):
    b, r = stays
    two = [STAYS_SPECS[1], STAYS_SPECS[3]]
    count = lambda df: {x.alias: x.updates for x in df.collect()}
    assert sum(count(M.direct_updates(b, r, two)).values()) == 60
    assert count(M.shared_updates(r, two)) == {"n1": 26, "n2": 10}
    assert count(M.separate_updates(r, two)) == {"n1": 10, "n2": 10}
    assert count(M.fold_updates(b, r, two)) == {"n1": 6, "n2": 13}
    assert M.sizes(b, r, two) == {"n": 10, "g": 4, "p": 5, "k": 2, "m": 2}
    first6 = r.where("d = date'2013-01-31'")
    assert count(M.shared_updates(first6, two))["n1"] == 18 and count(M.separate_updates(first6, two))["n1"] == 6


@pytest.mark.parametrize("j, want", [(1, [(2, 1, 2, 1)] * 4), (2, [(6, 2, 6, 2)] * 4), (3, [(14, 3, 6, 2), (14, 3, 14, 3)] * 2)])
def test_states_after_first_rows(stays, j, want):
    b, r = stays
    assert values(M.trace(b, r, list(STAYS_SPECS), "cast(substring(p, 2) as int)", j)) == want


def test_explain(stays):
    e = explain(*stays, list(STAYS_SPECS))
    assert e["partitions"] == {("d",): ["sum1", "n1"], ("d", "u"): ["sum2", "n2"]} and e["strategy"] == "merged"
