import random

import pytest
from graphs import A, B, LATE, OCC, SCHEMA, example, found

from eventrules.graph import Horizon, TemporalGraph
from eventrules.plans import packing
from eventrules.plans.lattice import spawn
from eventrules.plans.matching import focus_occurrences, match, match_isolated, match_isomorphic, present, var_matches
from eventrules.plans.pattern import Pattern

NAMED = {"A": A, "B": B, "L": LATE}


@pytest.mark.parametrize("encoding", ["rows", "words"])
@pytest.mark.parametrize("trees", [True, False])
def test_worked_example(spark, encoding, trees):
    assert found(focus_occurrences(example(spark), NAMED, encoding=encoding, trees=trees)) == OCC


def test_worked_example_other_forms(spark):
    tree = {"B": B, "L": LATE}
    assert found(focus_occurrences(example(spark), tree, encoding="runs")) == {k: OCC[k] for k in tree}
    assert found(match_isolated(example(spark), NAMED)) == OCC
    assert found(match_isolated(example(spark), NAMED, parallel=False)) == OCC
    assert found(match_isomorphic(example(spark), NAMED)) == OCC
    for encoding in ("rows", "words", "runs"):
        assert found(focus_occurrences(example(spark, static=True), tree, encoding=encoding)) == {k: OCC[k] for k in tree}


def test_edge_and_variable_matches(spark):
    relation = match(example(spark), {"A": A})
    assert {(1, 3), (1, 4), (2, 3), (2, 4), (3, 3)} == {(r.node, r.t) for r in var_matches(relation, {"A": A}, 0).collect()}
    out = {(r.src, r.dst, r.t) for r in relation.where("edge_ix = 0 and t = 3").collect()}
    assert {(1, 11, 3), (2, 12, 3), (3, 12, 3)} <= out


def test_random_patterns_agree_across_plans(spark):
    rng = random.Random(5)
    nodes = [(i, "ab"[i % 2]) for i in range(8)]
    rows = set()
    for _ in range(60):
        (s, sl), (d, dl) = rng.choice(nodes), rng.choice(nodes)
        rows.add((s, sl, rng.choice("ef"), d, dl, rng.randint(1, 3)))
    g = TemporalGraph(spark.createDataFrame(sorted(rows), SCHEMA), Horizon(3))
    triples = sorted({(r[1], r[2], r[4]) for r in rows})
    level = [Pattern(("a",))]
    for _ in range(3):
        level = rng.sample(list({q.code: q for p in level for q in spawn(p, triples)}.values()), 8)
    patterns = {p.code: p for p in level}
    dual = found(focus_occurrences(g, patterns))
    assert dual == found(focus_occurrences(g, patterns, trees=False)) == found(focus_occurrences(g, patterns, encoding="words")) == found(match_isolated(g, patterns))
    strict, chain, literal = found(match_isomorphic(g, patterns)), found(focus_occurrences(g, patterns, semantics="chain")), found(focus_occurrences(g, patterns, semantics="definition"))
    for k in patterns:
        assert strict.get(k, set()) <= dual.get(k, set()) <= chain.get(k, set())
        assert dual.get(k, set()) <= literal.get(k, set())


def test_cycle_matches_longer_cycle_only_by_simulation(spark):
    p = {"c": Pattern.parse("(*a:n)-[e]->(b:n), (b)-[e]->(c:n), (c)-[e]->(a)")}
    rows = [(i, "n", "e", (i + 1) % 6, "n", 1) for i in range(6)] + [(10 + i, "n", "e", 10 + (i + 1) % 3, "n", 1) for i in range(3)]
    g = TemporalGraph(spark.createDataFrame(rows, SCHEMA), Horizon(1))
    assert len(found(focus_occurrences(g, p))["c"]) == 9
    assert found(match_isomorphic(g, p))["c"] == {(10, 1), (11, 1), (12, 1)}


def test_micro_graphs(spark):
    empty = TemporalGraph(spark.createDataFrame([], SCHEMA), Horizon(3))
    assert found(focus_occurrences(empty, NAMED)) == {}
    rows = [(1, "n", "e", 1, "n", 1), (1, "n", "e", 1, "n", 1), (2, "n", "f", 3, "n", 2)]
    g = TemporalGraph(spark.createDataFrame(rows, SCHEMA), Horizon(2))
    loop = Pattern(("n",), ((0, 0, "e"),))
    assert found(focus_occurrences(g, {"loop": loop})) == {"loop": {(1, 1)}}
    assert {tuple(r) for r in present(g, "n").collect()} == {(1, 1), (2, 2), (3, 2)}
    only = spark.createDataFrame([(2,)], "node long")
    assert found(focus_occurrences(g, {"f": Pattern.parse("(*a:n)-[f]->(b:n)")}, focus=only)) == {"f": {(2, 2)}}


def test_packing_round_trips(spark):
    rows = [(1, "a", "e", 2, "b", t) for t in (1, 2, 3, 5, 64, 65, 66, 128, 129)] + [(3, "a", "e", 2, "b", 7)]
    edges = spark.createDataFrame(rows, SCHEMA)
    key = lambda df: sorted((r.src, r.t) for r in df.collect())
    assert key(packing.from_runs(packing.to_runs(edges))) == key(edges) == key(packing.from_words(packing.to_words(edges)))
    static = packing.from_words(packing.static_words(edges.select("src").distinct(), 70))
    assert static.count() == 140


def test_snapshot_and_window(spark):
    g = example(spark)
    assert g.snapshot(3).count() == sum(1 for r in g.edges.collect() if r.t == 3)
    later = g.between(4, 5)
    assert later.horizon.T == 2 and {r.t for r in later.edges.collect()} == {1, 2}


def test_focus_is_restricted_before_anything_shrinks(spark):
    rng = random.Random(21)
    rows = {(rng.randrange(6), "u", e, 100 + rng.randrange(4), "i", t) for t in range(1, 7) for e in "xy" for _ in range(9)}
    graph = TemporalGraph(spark.createDataFrame(sorted(rows), SCHEMA), Horizon(6, "step"))
    patterns = {
        "square": Pattern.parse("(*a:u)-[x]->(k:i), (a)-[y]->(l:i), (w:u)-[y]->(k), (w)-[x]->(l)"),
        "twice": Pattern.parse("(*a:u)-[x]->(k:i), (a)-[y]->(k)"),
        "path": Pattern.parse("(*a:u)-[x]->(k:i), (w:u)-[y]->(k), (w)-[x]->(l:i)"),
    }
    focus = spark.createDataFrame([(1,), (4,)], "node long")

    def brute(p):
        out = set()
        for t in range(1, 7):
            cand = [{(s, d) for s, _, x, d, _, at in rows if at == t and x == e and (a or s in (1, 4))} for a, b, e in p.edges]
            changed = True
            while changed:
                changed = False
                for v in range(len(p.labels)):
                    ends = [(i, end) for i, e in enumerate(p.edges) for end in (0, 1) if e[end] == v]
                    alive = set.intersection(*[{x[end] for x in cand[i]} for i, end in ends])
                    for i, end in ends:
                        kept = {x for x in cand[i] if x[end] in alive}
                        changed, cand[i] = changed or len(kept) < len(cand[i]), kept
            out |= {(x[0], t) for x in cand[0]} if all(cand) else set()
        return out

    want = {k: v for k, v in ((k, brute(p)) for k, p in patterns.items()) if v}
    assert set(want) == set(patterns) and {n for v in want.values() for n, _ in v} == {1, 4}
    assert found(match_isolated(graph, patterns, focus=focus)) == want
    assert found(match_isolated(graph, patterns, parallel=False, focus=focus)) == want
    for encoding in ("rows", "words"):
        assert found(focus_occurrences(graph, patterns, focus=focus, encoding=encoding)) == want


def test_rounds_over_the_cluster_and_within_a_task_agree(spark, monkeypatch):
    from eventrules.plans import matching

    want = found(focus_occurrences(example(spark), NAMED, trees=False))
    for rows in (0, 3):  # rounds for all, rounds for what does not fit a task
        monkeypatch.setattr(matching, "LOCAL_ROWS", rows)
        for encoding in ("rows", "words"):
            assert found(focus_occurrences(example(spark), NAMED, trees=False, encoding=encoding)) == want


def test_static_edges_get_the_ticks_of_what_they_touch(spark):
    fixed = [(1, "a", "s", 11, "b"), (11, "b", "s", 21, "c"), (2, "a", "s", 12, "b"), (3, "a", "s", 11, "b")]
    moving = [(1, "a", "m", 31, "d", 5), (2, "a", "m", 31, "d", 9), (3, "a", "m", 31, "d", 900_000_000), (11, "b", "s", 21, "c", 7)]
    static = spark.createDataFrame(fixed, SCHEMA.rsplit(",", 1)[0])
    graph = TemporalGraph(spark.createDataFrame(moving, SCHEMA), Horizon(1_000_000_000, "step"), static)
    patterns = {
        "chain": Pattern.parse("(*a:a)-[m]->(d:d), (a)-[s]->(b:b), (b)-[s]->(c:c)"),
        "into": Pattern.parse("(*c:c), (b:b)-[s]->(c), (a:a)-[s]->(b), (a)-[m]->(d:d)".replace("(*c:c), (b:b)-[s]->(c)", "(b:b)-[s]->(*c:c)")),
    }
    for encoding in ("rows", "words"):  # a billion ticks: nothing may be spread over them
        got = found(focus_occurrences(graph, patterns, encoding=encoding))
        assert got == {"chain": {(1, 5), (3, 900_000_000)}, "into": {(21, 5), (21, 900_000_000)}}
    short = TemporalGraph(spark.createDataFrame(moving[:1], SCHEMA), Horizon(6, "step"), static)
    assert found(focus_occurrences(short, {"all": Pattern.parse("(*a:a)-[s]->(b:b), (b)-[s]->(c:c)")}))["all"] == {(n, t) for n in (1, 3) for t in range(1, 7)}
