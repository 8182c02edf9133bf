"""What the interleaved miner is measured against."""

from __future__ import annotations

import time
from dataclasses import replace
from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from eventrules.operators.occurrence import all_occurrences
from eventrules.plans.lattice import spawn
from eventrules.plans.maximal import b_maximal
from eventrules.plans.miner import Outcome, Problem, RuleFound, _Search, mine
from eventrules.plans.pattern import Pattern, is_trivial, twin_of


def mine_unpruned(problem: Problem) -> Outcome:
    """The interleaved miner with every pruning off."""
    return mine(replace(problem, prune=frozenset()))


def mine_isolated(problem: Problem, parallel: bool = True) -> Outcome:
    """All prunings, but each snapshot is matched on its own: in a task of its own, or with
    ``parallel`` off one after the other."""
    return mine(replace(problem, matcher="isolated" if parallel else "one-by-one"))


def mine_one_by_one(problem: Problem) -> Outcome:
    return mine_isolated(problem, parallel=False)


def mine_then_pair(problem: Problem, chunk: int = 2_000) -> Outcome:
    """First every event, then every pair of events; no rule before the last event is matched."""
    search = _Search(replace(problem, prune=frozenset()))
    level = [search.root.code]
    for _ in range(problem.b):
        level = list(dict.fromkeys(c for code in level for c in search.children(code)))
        search.lattice.ensure_matched(level)
    events = [c for c in search.lattice.entries if search.is_side(c)]
    pairs = []
    for a, b in product(events, events):
        lhs, rhs = search.lattice.entries[a].pattern, search.lattice.entries[b].pattern
        if not is_trivial(lhs, rhs, problem.trivial) and search.rhs_allowed(lhs, rhs):
            pairs.append((a, b))
    for at in range(0, len(pairs), chunk):
        for rule in search.measure(pairs[at : at + chunk]).values():
            if problem.among == "supported" and rule.n_min and rule.supp >= problem.sigma:
                search.qualified[rule.sides] = rule
            if search.passes(rule):
                search.qualified[rule.sides] = rule
                search.known.add(rule)
    return search.outcome()


def minimal_by_theta(occ: DataFrame, rules: DataFrame) -> DataFrame:
    """Minimal windows by definition: all windows less those that contain another; quadratic per node."""
    every = all_occurrences(occ, rules)
    inner = every.select("lhs_id", "rhs_id", "node", F.col("t1").alias("i1"), F.col("t2").alias("i2"))
    keys = ["lhs_id", "rhs_id", "node"]
    holds = [F.col(f"a.{k}") == F.col(f"i.{k}") for k in keys] + [F.col("i1") >= F.col("t1"), F.col("i2") <= F.col("t2"), (F.col("i1") != F.col("t1")) | (F.col("i2") != F.col("t2"))]
    condition = holds[0]
    for h in holds[1:]:
        condition = condition & h
    return every.alias("a").join(inner.alias("i"), condition, "left_anti")


def brute_force(edges: list[tuple[int, str, str, int, str, int]], candidates: set[int], label: str, ticks: int, *, delta: int, b: int, sigma: float, theta: float, core_only: bool = True, among: str = "qualified") -> list[RuleFound]:
    """Plain Python over (src, src_label, elabel, dst, dst_label, t): every event, every pair, then
    filters.  The reference answer for small graphs."""
    started = time.monotonic()
    by_triple: dict[tuple[str, str, str], dict[int, set[tuple[int, int]]]] = {}
    for s, sl, e, d, dl, t in edges:
        by_triple.setdefault((sl, e, dl), {}).setdefault(t, set()).add((s, d))

    def occurrences(p: Pattern) -> set[tuple[int, int]]:
        found = set()
        for t in range(1, ticks + 1):
            match = [None] * len(p.labels)
            for v in range(len(p.labels)):
                nodes = None
                for i, end in p.incident(v):
                    x, y, e = p.edges[i]
                    here = {k[end] for k in by_triple.get((p.labels[x], e, p.labels[y]), {}).get(t, ())}
                    nodes = here if nodes is None else nodes & here
                match[v] = nodes or set()
            match[0] = match[0] & candidates
            changed = True
            while changed:
                changed = False
                for x, y, e in p.edges:
                    data = {k for k in by_triple.get((p.labels[x], e, p.labels[y]), {}).get(t, ()) if k[0] in match[x] and k[1] in match[y]}
                    for v, end in ((x, 0), (y, 1)):
                        kept = match[v] & {k[end] for k in data}
                        if kept != match[v]:
                            match[v], changed = kept, True
            if all(match):
                found |= {(n, t) for n in match[0]}
        return found

    level, events = [Pattern((label,))], {}
    triples = sorted(by_triple)
    for _ in range(b):
        grown = {q.code: q for p in level for q in spawn(p, triples)}
        level = list(grown.values())
        events.update(grown)
    if core_only:
        events = {k: p for k, p in events.items() if twin_of(p) is None}
    occ = {k: occurrences(p) for k, p in events.items()}
    rules = {}
    total = len(candidates) * ticks
    for a, b_ in product(events, events):
        if is_trivial(events[a], events[b_]):
            continue
        n = 0
        for node in {x for x, _ in occ[a]} & {x for x, _ in occ[b_]}:
            starts, ends = sorted(t for x, t in occ[a] if x == node), sorted(t for x, t in occ[b_] if x == node)
            windows = {(s, e) for s in starts for e in ends if 0 <= e - s <= delta}
            n += sum(not any((s2, e2) != (s, e) and s <= s2 and e2 <= e for s2, e2 in windows) for s, e in windows)
        if n and n / total >= sigma:
            conf = n / len(occ[a])
            rules[events[a], events[b_]] = RuleFound(events[a], events[b_], delta, n, len(occ[a]), len(occ[b_]), n / total, conf, int((time.monotonic() - started) * 1000))
    passing = {k: r for k, r in rules.items() if r.conf >= theta}
    kept = b_maximal(passing if among == "qualified" else rules, b)
    return sorted((r for k, r in passing.items() if k in kept), key=lambda r: (r.lhs.code, r.rhs.code))


def itemset_rules(occ: DataFrame, n_candidates: int, ticks: int) -> DataFrame:
    """Conventional association rules between single events of one transaction, a transaction being
    what happens at one focus in one tick: (lhs_id, rhs_id, n_both, n_lhs, supp, conf)."""
    pairs = occ.select("node", "t", F.col("pattern_id").alias("lhs_id")).join(occ.select("node", "t", F.col("pattern_id").alias("rhs_id")), ["node", "t"]).where("lhs_id <> rhs_id")
    both = pairs.groupBy("lhs_id", "rhs_id").agg(F.count("*").alias("n_both"))
    one = occ.groupBy("pattern_id").agg(F.count("*").alias("n_lhs"))
    return both.join(one.withColumnRenamed("pattern_id", "lhs_id"), "lhs_id").select("lhs_id", "rhs_id", "n_both", "n_lhs", (F.col("n_both") / float(n_candidates * ticks)).alias("supp"), (F.col("n_both") / F.col("n_lhs")).alias("conf"))


def frequent_itemsets(occ: DataFrame, least_support: float):
    """The library's FP-growth over the same transactions, as a check."""
    from pyspark.ml.fpm import FPGrowth

    baskets = occ.groupBy("node", "t").agg(F.collect_set("pattern_id").alias("items"))
    return FPGrowth(itemsCol="items", minSupport=least_support, minConfidence=0.0).fit(baskets)
