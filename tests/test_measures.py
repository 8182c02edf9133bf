import pytest
from graphs import A, B, LATE, example
from hypothesis import HealthCheck, given, settings
from hypothesis import strategies as st

from eventrules.functions.udf import min_occ_count
from eventrules.operators import measures, occurrence
from eventrules.plans.baselines import minimal_by_theta
from eventrules.plans.matching import focus_occurrences
from eventrules.streaming.monitor import _settle


def rules(spark, *rows):
    return spark.createDataFrame(list(rows), "lhs_id string, rhs_id string, delta int")


def test_worked_example_measures(spark):
    occ = focus_occurrences(example(spark), {"A": A, "B": B, "L": LATE})
    windows = {(r.node, r.t1, r.t2) for r in occurrence.minimal_occurrences(occ, rules(spark, ("A", "B", 2))).collect()}
    assert windows == {(1, 4, 4), (2, 3, 3), (2, 4, 4), (3, 3, 4)}
    row = measures.rule_measures(occ, rules(spark, ("A", "B", 2)), 3, 5).first()
    assert (row.n_min, row.n_lhs) == (4, 5) and row.supp == pytest.approx(4 / 15) and row.conf == pytest.approx(0.8)
    supp = {r.pattern_id: r.supp for r in measures.event_support(occ, 3, 5).collect()}
    assert supp["A"] == pytest.approx(5 / 15) and supp["L"] == pytest.approx(1 / 15)
    assert {(r.node, r.n_windows) for r in occurrence.witnesses(occ, rules(spark, ("A", "B", 2))).collect()} == {(1, 1), (2, 2), (3, 1)}


def test_zero_antecedent_and_extreme_deltas(spark):
    occ = spark.createDataFrame([("b", 1, 3), ("a", 1, 1), ("a", 2, 9)], "pattern_id string, node long, t int")
    got = {(r.lhs_id, r.delta): r for r in measures.rule_measures(occ, rules(spark, ("none", "b", 2)), 2, 9).collect()}
    assert got["none", 2].n_min == 0 and got["none", 2].conf is None
    for delta, n in ((0, 0), (1, 0), (2, 1), (100, 1)):
        assert measures.rule_measures(occ, rules(spark, ("a", "b", delta)), 2, 9).first().n_min == n


@settings(max_examples=12, deadline=None, suppress_health_check=list(HealthCheck))
@given(st.lists(st.tuples(st.sampled_from("ab"), st.integers(1, 3), st.integers(1, 12)), max_size=40), st.integers(0, 13))
def test_minimal_windows_by_definition(spark, rows, delta):
    occ = spark.createDataFrame(sorted(set(rows)), "pattern_id string, node long, t int")
    r = rules(spark, ("a", "b", delta))
    got = {(x.node, x.t1, x.t2) for x in occurrence.minimal_occurrences(occ, r).collect()}
    assert got == {(x.node, x.t1, x.t2) for x in minimal_by_theta(occ, r).collect()}
    a, b = ({(n, t) for e, n, t in rows if e == side} for side in "ab")
    assert len(got) <= min(len(a), len(b))
    most = {x.most for x in measures.upper_bound(occ, r).collect()} or {0}
    assert len(got) <= max(most)
    for n in (1, 2, 3):
        mine = [(t, 0) for m, t in a if m == n] + [(t, 1) for m, t in b if m == n]
        assert _settle(None, mine, delta)[1] == sum(1 for x in got if x[0] == n)
        import pandas as pd

        one = min_occ_count.func(pd.Series([[t for t, s in mine if s == 0]]), pd.Series([[t for t, s in mine if s == 1]]), pd.Series([delta]))
        assert one[0] == sum(1 for x in got if x[0] == n)


def test_anti_monotone(spark):
    rows = [("a", n, t) for n in range(5) for t in range(1, 13) if (n + t) % 2] + [("b", n, t) for n in range(5) for t in range(1, 13) if (n * t) % 3 == 0]
    less = [r for r in rows if r[0] == "a" or r[2] % 2]
    occ, small = (spark.createDataFrame(x, "pattern_id string, node long, t int") for x in (rows, less))
    r = rules(spark, ("a", "b", 3))
    big, fewer = measures.rule_measures(occ, r, 5, 12).first(), measures.rule_measures(small, r, 5, 12).first()
    assert fewer.n_min <= big.n_min and fewer.conf <= big.conf


def test_words_of_occurrences(spark):
    occ = spark.createDataFrame([("a", 1, 1), ("a", 1, 64), ("a", 1, 65)], "pattern_id string, node long, t int")
    words = occurrence.to_words(occ).first().words
    assert bin(words[0] & (1 << 64) - 1).count("1") == 2 and words[1] == 1
