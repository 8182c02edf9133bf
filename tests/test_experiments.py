import pytest
from graphs import example

from eventrules import experiments
from eventrules.plans import miner


@pytest.fixture(scope="module")
def small(spark):
    return miner.Problem(example(spark), "member", 2, 2, 0.1, 0.7, n_candidates=3)


def test_efficiency_rows(spark, small):
    rows = experiments.compare("example", small, ("interleaved", "unpruned", "mine-then-pair", "isolated, parallel"), runs=2)
    assert [r["miner"] for r in rows] == ["interleaved", "unpruned", "mine-then-pair", "isolated, parallel"]
    assert {r["rules"] for r in rows} == {60} and rows[0]["speedup_of_interleaved"] == 1
    assert rows[0]["verifications"] <= rows[1]["verifications"] == rows[2]["verifications"]
    assert rows[0]["validations"] < rows[1]["validations"] and 0 <= rows[1]["verifications_saved"] < 1


def test_sweeps_move_as_reported(spark, small):
    by = lambda rows, name, key: [r[key] for r in rows if r["miner"] == name]
    rows = experiments.vary(small, "sigma", (0.1, 0.3, 0.5), ("interleaved", "unpruned"))
    assert by(rows, "interleaved", "validations") == sorted(by(rows, "interleaved", "validations"), reverse=True)
    assert len(set(by(rows, "unpruned", "validations"))) == 1
    rows = experiments.vary(small, "theta", (0.5, 0.9), ("interleaved",))
    assert by(rows, "interleaved", "validations")[0] >= by(rows, "interleaved", "validations")[1]
    rows = experiments.vary(small, "b", (1, 2), ("interleaved",))
    assert by(rows, "interleaved", "verifications")[0] < by(rows, "interleaved", "verifications")[1]
    rows = experiments.vary_ticks(small, (3, 5), ("interleaved",))
    assert [r["value"] for r in rows] == [3, 5]


def test_anytime_and_prediction_rows(spark, small):
    rows = experiments.anytime_curves(spark, small)
    assert [r["miner"] for r in rows] == ["interleaved", "mine-then-pair"]
    assert all(r["first_rule_ms"] <= r["reached_ms"] <= r["total_ms"] for r in rows)
    rows = experiments.anytime_curves(spark, small, widths=(2,))
    assert [(r["miner"], r["width"]) for r in rows] == [("interleaved", small.width), ("mine-then-pair", small.width), ("interleaved", 2)]
    assert all(r["first_rule_ms"] <= r["reached_ms"] <= r["total_ms"] for r in rows)
    row = experiments.prediction(spark, small, share=0.6, top=0.5)
    assert row["rules"] > 0
