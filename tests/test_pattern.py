import random

import pytest
from graphs import A, B, ROWS

from eventrules.plans.lattice import spawn
from eventrules.plans.maximal import b_maximal
from eventrules.plans.pattern import Pattern, folds_into, is_core, is_trivial, refines

TRIPLES = sorted({(r[1], r[2], r[4]) for r in ROWS})


def levels(b):
    level, out = [Pattern(("member",))], []
    for _ in range(b):
        level = list({q.code: q for p in level for q in spawn(p, TRIPLES)}.values())
        out.append(level)
    return out


def test_parse_and_print_round_trip():
    assert Pattern.parse(str(A)).canonical == A.canonical
    assert Pattern.from_json(A.to_json()) == A
    assert A.is_connected() and not A.is_tree() and B.is_tree()
    with pytest.raises(ValueError):
        Pattern.parse("(a:x)-[e]->(b:y)")


def test_lattice_level_sizes():
    assert [len(x) for x in levels(3)] == [4, 22, 143]


def test_canonical_code_ignores_names():
    rng = random.Random(3)
    for p in levels(3)[2]:
        order = list(range(1, len(p.labels)))
        rng.shuffle(order)
        at = {0: 0} | {v: i + 1 for i, v in enumerate(order)}
        labels = [None] * len(p.labels)
        for v, i in at.items():
            labels[i] = p.labels[v]
        renamed = Pattern(tuple(labels), tuple((at[a], at[b], e) for a, b, e in p.edges))
        assert renamed.code == p.code


def test_refinement_is_a_partial_order_that_spawning_follows():
    two, three = levels(3)[1], levels(3)[2]
    for p in two:
        for q in spawn(p, TRIPLES):
            assert refines(p, q) and not refines(q, p)
    assert all(refines(p, p) for p in three)


def test_twins_fold():
    twice = Pattern.parse("(*f:member)-[checkin]->(a:poi), (f)-[checkin]->(b:poi)")
    once = Pattern.parse("(*f:member)-[checkin]->(a:poi)")
    assert folds_into(twice, once) and not is_core(twice) and is_core(once)
    assert is_trivial(twice, once) and is_trivial(once, twice) and not is_trivial(once, twice, "subgraph")
    assert is_trivial(Pattern(("member",)), once)


def test_b_maximal_keeps_undominated():
    one = Pattern.parse("(*f:member)-[checkin]->(a:poi)")
    lead = Pattern.parse("(*f:member)-[retweet]->(u:friend)")
    assert b_maximal([(A, B), (A, one), (lead, B)], 3) == {(A, B)}
    assert b_maximal([(A, B), (lead, B)], 2) == {(lead, B)}
