import pytest
from graphs import A, B, ROWS, SCHEMA, example

from eventrules.graph import Horizon, TemporalGraph
from eventrules.plans import anytime, baselines, miner, predict
from eventrules.plans.maximal import b_maximal
from eventrules.plans.pattern import Pattern


def problem(spark, **options):
    base = {"label": "member", "delta": 2, "b": 2, "sigma": 0.1, "theta": 0.7, "n_candidates": 3}
    return miner.Problem(example(spark), **(base | options))


def answer(out):
    return {(r.lhs.code, r.rhs.code, r.n_min, r.n_lhs) for r in out}


@pytest.fixture(scope="module")
def reference():
    return answer(baselines.brute_force(ROWS, {1, 2, 3}, "member", 5, delta=2, b=2, sigma=0.1, theta=0.7))


def test_all_miners_agree(spark, reference):
    assert len(reference) == 60
    outs = {
        "pruned": miner.mine(problem(spark)),
        "unpruned": baselines.mine_unpruned(problem(spark)),
        "paired": baselines.mine_then_pair(problem(spark)),
        "isolated": baselines.mine_isolated(problem(spark)),
        "one by one": baselines.mine_one_by_one(problem(spark)),
        "only a": miner.mine(problem(spark, prune=frozenset("a"))),
        "only b": miner.mine(problem(spark, prune=frozenset("b"))),
        "only c": miner.mine(problem(spark, prune=frozenset("c"))),
        "wide": miner.mine(problem(spark, width=64)),
        "narrow": miner.mine(problem(spark, width=1)),
        "words": miner.mine(problem(spark, encoding="words")),
    }
    for name, out in outs.items():
        assert answer(out.rules) == reference, name
    pruned, whole, paired = outs["pruned"].stats, outs["unpruned"].stats, outs["paired"].stats
    assert pruned.events_verified <= whole.events_verified == paired.events_verified
    assert pruned.rules_validated < whole.rules_validated
    for r in outs["unpruned"].qualified:
        assert r.n_min <= min(r.n_lhs, r.n_rhs)


def test_example_rule_is_maximal_under_the_default_reading(spark):
    out = miner.mine(problem(spark, b=3, width=64))
    assert (A.canonical, B.canonical) in {r.sides for r in out.rules}
    assert len(out.rules) == 1008
    assert out.lattice.is_core(A.code)


def test_counts_of_the_small_lattice(spark):
    out = baselines.mine_then_pair(problem(spark, theta=0.0, sigma=0.1))
    known = [c for c, e in out.lattice.entries.items() if e.pattern.size]
    alive = [c for c in known if out.lattice.support_count(c)]
    often = [c for c in known if out.lattice.support_count(c) / 15 >= 0.1]
    core = [c for c in often if out.lattice.is_core(c)]
    assert (len(known), len(alive), len(often), len(core)) == (26, 23, 19, 13)
    assert len(out.qualified) == 139
    confident = {r.sides for r in out.qualified if r.conf >= 0.7}
    assert len(confident) == 84 and len(b_maximal(confident, 2)) == 60


def test_supported_mode(spark):
    a = answer(miner.mine(problem(spark, among="supported")).rules)
    b = answer(baselines.mine_then_pair(problem(spark, among="supported")).rules)
    c = answer(baselines.brute_force(ROWS, {1, 2, 3}, "member", 5, delta=2, b=2, sigma=0.1, theta=0.7, among="supported"))
    assert a == b == c


def test_anytime_log_ends_at_the_answer(spark):
    *found, out = miner.mine_iter(problem(spark))
    final = out.to_frame(spark)
    curve = anytime.quality_curve(anytime.log_frame(spark, out), final).orderBy("elapsed_ms").collect()
    assert curve[-1].quality == pytest.approx(1.0) and len(found) >= len(out.rules)
    assert anytime.time_to_quality(anytime.quality_curve(anytime.log_frame(spark, out), final), 2.0).first()[0] is None
    stopped = miner.mine(problem(spark), max_rules=3)
    assert not stopped.complete and len(stopped.rules) <= 3


def test_rule_classes(spark):
    graph_rules = miner.mine(problem(spark, rule_class="graph", delta=0, theta=0.0))
    assert all(r.rhs.size == 1 for r in graph_rules.rules)
    stars = miner.mine(problem(spark, rule_class="itemset", theta=0.0))
    assert all(0 in e[:2] for r in stars.rules for p in r.sides for e in p.edges)
    evolution = miner.mine(problem(spark, rule_class="evolution", theta=0.0))
    assert all(r.rhs.size == 1 and set(r.rhs.labels) <= set(r.lhs.labels) for r in evolution.rules)


def test_stars_give_every_edge_a_leaf_of_its_own(spark):
    # one item a tick, viewed and bought: two edges to it occur as often as two to items of their own
    rows = [(u, "user", e, 100 + t, "item", t) for u in (1, 2) for t in range(1, 6) for e in ("buy", "view")]
    g = TemporalGraph(spark.createDataFrame(rows, SCHEMA), Horizon(5, "day"))
    options = {"label": "user", "delta": 2, "b": 2, "sigma": 0.1, "theta": 0.1, "rule_class": "itemset"}
    for found in (miner.mine(miner.Problem(g, **options)), baselines.mine_unpruned(miner.Problem(g, **options)), baselines.mine_then_pair(miner.Problem(g, **options))):
        assert found.qualified and all(len(p.edges) == len(p.labels) - 1 for r in found.qualified for p in r.sides)
    general = miner.mine(miner.Problem(g, **(options | {"rule_class": "general"})))
    assert any(len(p.edges) == len(p.labels) for r in general.qualified for p in r.sides)


def test_bad_parameters(spark):
    for options in ({"b": 0}, {"delta": -1}, {"theta": 2.0}, {"rule_class": "graph"}, {"among": "x"}):
        with pytest.raises(ValueError):
            problem(spark, **options)


def test_prediction_split(spark):
    train, test = predict.split(example(spark), 0.6)
    assert train.horizon.T == 3 and test.horizon.T == 2
    assert {r.t for r in train.edges.collect()} == {1, 2, 3} and {r.t for r in test.edges.collect()} == {1, 2}
    got = predict.predict(example(spark), [(A, B, 2)]).collect()
    assert len(got) == 5 and sum(r.t2 is not None for r in got) == 4


def test_fp_growth_agrees_with_pair_counts(spark):
    one = {e: Pattern.parse(f"(*f:member)-[{e}]->(x:{label})") for e, label in (("retweet", "friend"), ("checkin", "poi"))}
    from eventrules.plans.matching import focus_occurrences

    occ = focus_occurrences(example(spark), one)
    both = baselines.itemset_rules(occ, 3, 5).first().n_both
    sets = {tuple(sorted(r["items"])): r.freq for r in baselines.frequent_itemsets(occ, 0.01).freqItemsets.collect()}
    assert sets["checkin", "retweet"] == both


def test_warm_start_changes_no_answer(spark, reference):
    for options in ({"warm": False}, {"warm": True, "encoding": "words"}, {"warm": True, "width": 2}):
        assert answer(miner.mine(problem(spark, **options)).rules) == reference


def test_budget_stops_a_run_without_rules(spark):
    out = miner.mine(problem(spark, sigma=0.05, theta=1.0, b=3, prune=frozenset(), width=1), budget_s=0.0)
    assert not out.complete and not out.rules and out.stats.events_verified == 0
    out = miner.mine(problem(spark, theta=1.0, sigma=0.3, b=3, prune=frozenset(), width=1), budget_s=3.0)
    whole = baselines.mine_then_pair(problem(spark, b=3)).stats
    assert not out.complete and out.stats.rules_validated < whole.rules_validated and out.elapsed_ms >= 3000


def test_rules_reach_the_sink_as_they_are_found(spark, tmp_path):
    path = str(tmp_path / "rules")
    *found, out = miner.mine_iter(problem(spark), sink=path)
    stored = spark.read.parquet(path)
    assert {(r.lhs_id, r.rhs_id) for r in stored.collect()} == {(r.lhs.code, r.rhs.code) for r in found}
    assert answer(out.rules) <= answer(found)


def test_consequents_come_best_first():
    from eventrules.plans.queues import RhsQueue

    queue = RhsQueue()
    for code, n in (("a", 3), ("b", 9), ("c", 5), ("b", 9)):
        queue.push(code, 1, n)
    assert queue.pop_many(2) == ["b", "c"] and len(queue) == 1 and queue.pop_many(5) == ["a"]
