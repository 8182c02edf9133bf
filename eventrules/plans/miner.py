"""Interleaved best-first mining of maximal event rules, and its unpruned form.

Antecedents grow depth first; one that cannot grow gets its rules validated against consequents that
grow best first, after which the search returns to what waits in the queue.  Each step turns a
whole batch of patterns or rules into one Spark job: ``width`` antecedents are expanded together,
and each meets its ``width`` most frequent waiting consequents in one round.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from eventrules.graph import TemporalGraph
from eventrules.plans.lattice import Lattice, MiningStats, spawn, triples_of
from eventrules.plans.maximal import b_maximal
from eventrules.plans.pattern import Pattern, is_trivial, refines
from eventrules.plans.queues import LhsQueue, RhsQueue
from eventrules.plans.validate import validate
from eventrules.sources.store import write_rules

ALL_PRUNING = frozenset("abc")
RULE_SCHEMA = "lhs_id string, rhs_id string, delta int, n_min long, n_lhs long, n_rhs long, supp double, conf double, found_at_ms long"


@dataclass(frozen=True)
class Problem:
    """What to mine.  ``focus``: allowed focus nodes (column ``node``), None for all of the label;
    ``n_candidates``: normaliser of support, counted when not given.  ``matcher``: 'batch', 'isolated' (a
    Python task per snapshot) or 'one-by-one' (a job per snapshot).  ``prune``: which of the three
    prunings are on.  ``warm``: patterns are matched
    only where the pattern they grew from occurs.  ``among``: maximal among rules that pass both thresholds ('qualified') or
    support alone ('supported')."""

    graph: TemporalGraph
    label: str
    delta: int
    b: int
    sigma: float
    theta: float
    focus: DataFrame | None = None
    n_candidates: int | None = None
    prune: frozenset[str] = ALL_PRUNING
    among: str = "qualified"
    core_only: bool = True
    rule_class: str = "general"
    trivial: str = "simulation"
    counting: str = "minimal"
    matcher: str = "batch"
    encoding: str = "rows"
    width: int = 32
    warm: bool = True

    def __post_init__(self) -> None:
        if self.b < 1 or self.delta < 0 or self.width < 1:
            raise ValueError("b and width must be at least 1, delta at least 0")
        if not 0 <= self.sigma or not 0 <= self.theta <= 1:
            raise ValueError("thresholds: sigma >= 0, theta in [0, 1]")
        if self.rule_class == "graph" and self.delta != 0:
            raise ValueError("graph association rules have delta 0")
        if self.among not in ("qualified", "supported") or not set(self.prune) <= ALL_PRUNING:
            raise ValueError("unknown option")

    def candidates(self) -> int:
        if self.n_candidates is not None:
            return self.n_candidates
        if self.focus is not None:
            return self.focus.select("node").distinct().count()
        return self.graph.candidates_of(self.label).count()


@dataclass(frozen=True)
class RuleFound:
    lhs: Pattern
    rhs: Pattern
    delta: int
    n_min: int
    n_lhs: int
    n_rhs: int
    supp: float
    conf: float
    found_at_ms: int

    @property
    def sides(self) -> tuple[Pattern, Pattern]:
        return self.lhs, self.rhs


@dataclass
class Outcome:
    """``rules``: maximal rules; ``qualified``: all that passed; ``log``: (ms, 'add' | 'drop', rule) in
    the order in which rules became or stopped being maximal among those known."""

    rules: list[RuleFound]
    qualified: list[RuleFound]
    log: list[tuple[int, str, RuleFound]]
    stats: MiningStats
    lattice: Lattice
    complete: bool = True
    elapsed_ms: int = 0

    def to_frame(self, spark: SparkSession) -> DataFrame:
        return rules_frame(spark, self.rules)


def rules_frame(spark: SparkSession, rules: list[RuleFound]) -> DataFrame:
    rows = [(r.lhs.code, r.rhs.code, r.delta, r.n_min, r.n_lhs, r.n_rhs, r.supp, r.conf, r.found_at_ms) for r in rules]
    return spark.createDataFrame(rows, RULE_SCHEMA)


@dataclass
class _Known:
    """Rules found so far and which of them are maximal."""

    started: float
    found: dict[tuple[Pattern, Pattern], RuleFound] = field(default_factory=dict)
    live: dict[tuple[Pattern, Pattern], RuleFound] = field(default_factory=dict)
    log: list[tuple[int, str, RuleFound]] = field(default_factory=list)

    def ms(self) -> int:
        return int((time.monotonic() - self.started) * 1000)

    def add(self, rule: RuleFound) -> bool:
        self.found[rule.sides] = rule
        if any(refines(rule.lhs, k[0]) and refines(rule.rhs, k[1]) for k in self.live):
            return False
        for k in [k for k in self.live if refines(k[0], rule.lhs) and refines(k[1], rule.rhs)]:
            self.log.append((self.ms(), "drop", self.live.pop(k)))
        self.live[rule.sides] = rule
        self.log.append((self.ms(), "add", rule))
        return True

    def covered(self, lhs: Pattern, rhs: Pattern) -> bool:
        return any(refines(lhs, k[0]) and refines(rhs, k[1]) for k in self.live)


class _Search:
    def __init__(self, problem: Problem, budget_s: float | None = None):
        self.p, self.budget_s, self.complete = problem, budget_s, True
        self.total = float(problem.candidates()) * problem.graph.horizon.T
        self.lattice = Lattice(problem.graph, triples_of(problem.graph), problem.focus, problem.matcher, problem.encoding, warm=problem.warm)
        self.root = self.lattice.add(Pattern((problem.label,))).pattern
        self.known = _Known(time.monotonic())
        self.qualified: dict[tuple[Pattern, Pattern], RuleFound] = {}

    def late(self) -> bool:
        """Whether the time is up, asked before every batch."""
        if self.budget_s is not None and self.known.ms() >= self.budget_s * 1000:
            self.complete = False
        return not self.complete

    # -- small facts ------------------------------------------------------------------------------
    def supp(self, code: str) -> float:
        return self.lattice.support_count(code) / self.total if self.total else 0.0

    def frequent(self, code: str) -> bool:
        if "a" in self.p.prune:
            return self.supp(code) >= self.p.sigma and self.lattice.support_count(code) > 0
        return True

    def children(self, code: str) -> list[str]:
        entry = self.lattice.entries[code]
        kind = self.p.rule_class if self.p.rule_class == "itemset" else "general"
        return [self.lattice.add(q, code).pattern.code for q in spawn(entry.pattern, self.lattice.triples, kind)]

    def is_side(self, code: str) -> bool:
        size = self.lattice.entries[code].pattern.size
        return 0 < size <= self.p.b and (not self.p.core_only or self.lattice.is_core(code))

    def rhs_grows(self, code: str) -> bool:
        size = self.lattice.entries[code].pattern.size
        return size < (1 if self.p.rule_class in ("evolution", "graph") else self.p.b)

    def rhs_allowed(self, lhs: Pattern, rhs: Pattern) -> bool:
        if self.p.rule_class == "evolution":  # one edge between variables that the antecedent has
            a, b, e = rhs.edges[0]
            return {rhs.labels[a], rhs.labels[b]} <= set(lhs.labels) and len(lhs.labels) > 1
        if self.p.rule_class == "graph":
            return rhs.size == 1
        return True

    def measure(self, pairs: list[tuple[str, str]]) -> dict[tuple[str, str], RuleFound]:
        counts = validate(self.lattice, pairs, self.p.delta, self.p.counting)
        out, at = {}, self.known.ms()
        for (a, b), n in counts.items():
            n_lhs, n_rhs = self.lattice.support_count(a), self.lattice.support_count(b)
            lhs, rhs = self.lattice.entries[a].pattern, self.lattice.entries[b].pattern
            out[a, b] = RuleFound(lhs, rhs, self.p.delta, n, n_lhs, n_rhs, n / self.total if self.total else 0.0, n / n_lhs if n_lhs else 0.0, at)
        return out

    def passes(self, rule: RuleFound) -> bool:
        return rule.n_min > 0 and rule.supp >= self.p.sigma and rule.conf >= self.p.theta

    # -- rules of a batch of antecedents ----------------------------------------------------------
    def rule_stage(self, codes: list[str]) -> Iterator[RuleFound]:
        first = self.children(self.root.code)
        self.lattice.ensure_matched(first)
        queues = {}
        for code in codes:
            queue = queues[code] = RhsQueue()
            for child in first:
                queue.push(child, 1, self.lattice.support_count(child))
        while any(len(q) for q in queues.values()) and not self.late():
            frontier = {code: q.pop_many(self.p.width) for code, q in queues.items()}
            pairs = []
            for code, part in frontier.items():
                lhs = self.lattice.entries[code].pattern
                for rhs_code in part:
                    rhs = self.lattice.entries[rhs_code].pattern
                    if is_trivial(lhs, rhs, self.p.trivial) or not self.is_side(rhs_code) or not self.frequent(rhs_code):
                        continue
                    if not self.rhs_allowed(lhs, rhs):
                        continue
                    if "c" in self.p.prune and self.p.among == "qualified" and self.known.covered(lhs, rhs):
                        continue
                    pairs.append((code, rhs_code))
            measured = self.measure(pairs)
            for rule in sorted(measured.values(), key=lambda r: (-r.conf, r.lhs.code, r.rhs.code)):
                if self.p.among == "supported" and rule.n_min and rule.supp >= self.p.sigma:
                    self.qualified[rule.sides] = rule
                if self.passes(rule):
                    self.qualified[rule.sides] = rule
                    if self.known.add(rule):
                        yield rule
            grown: dict[str, list[str]] = {}
            for code, part in frontier.items():
                for rhs_code in part:
                    if not self.rhs_grows(rhs_code) or not self.frequent(rhs_code):
                        continue
                    rule = measured.get((code, rhs_code))
                    if rule is not None and "b" in self.p.prune:
                        stop = rule.supp < self.p.sigma or not rule.n_min or (self.p.among == "qualified" and not self.passes(rule))
                        if stop:
                            continue
                    grown.setdefault(code, []).extend(self.children(rhs_code))
            if grown and not self.late():
                self.lattice.ensure_matched(c for part in grown.values() for c in part)
                for code, part in grown.items():
                    for child in part:
                        if "a" not in self.p.prune or self.frequent(child):
                            queues[code].push(child, self.lattice.entries[child].pattern.size, self.lattice.support_count(child))

    # -- the two interleaved processes ------------------------------------------------------------
    def run(self) -> Iterator[RuleFound]:
        queue = LhsQueue()
        queue.push(self.root.code, 0, 0)
        queued = {self.root.code}
        while len(queue) and not self.late():
            batch = queue.pop_many(self.p.width)
            grown, ready = [], []
            for code in batch:
                entry = self.lattice.entries[code]
                if not entry.spawned and entry.pattern.size < self.p.b and (entry.pattern.size == 0 or self.frequent(code)):
                    entry.spawned = True
                    grown.append((code, [c for c in self.children(code) if c not in queued]))
                else:
                    ready.append(code)
            fresh = list(dict.fromkeys(c for _, part in grown for c in part))
            if fresh:
                self.lattice.ensure_matched(fresh)
            for code, _ in grown:
                if any(part for c, part in grown if c == code):
                    queue.push(code, self.lattice.entries[code].pattern.size, self.lattice.support_count(code) if code != self.root.code else 0)
                else:
                    ready.append(code)
            for c in fresh:
                queued.add(c)
                if self.frequent(c):
                    queue.push(c, self.lattice.entries[c].pattern.size, self.lattice.support_count(c))
            sides = [c for c in ready if self.is_side(c) and self.frequent(c)]
            if sides:
                yield from self.rule_stage(sides)

    def outcome(self) -> Outcome:
        if self.p.among == "supported":
            pool = b_maximal(self.qualified, self.p.b)
            rules = [r for k, r in self.qualified.items() if k in pool and self.passes(r)]
        else:
            rules = list(self.known.live.values())
        rules.sort(key=lambda r: (r.lhs.code, r.rhs.code))
        return Outcome(rules, [r for r in self.qualified.values() if self.passes(r)], self.known.log, self.lattice.stats, self.lattice, self.complete, self.known.ms())


def mine_iter(problem: Problem, budget_s: float | None = None, max_rules: int | None = None, sink: str | None = None) -> Iterator[RuleFound | Outcome]:
    """Yields rules as they become known, and at last the ``Outcome``.  It can be stopped by its
    budget, looked at before every batch of patterns or rules, by a number of maximal rules, or by
    the consumer.  ``sink``: a Parquet path to which the rules of every batch are appended."""
    search = _Search(problem, budget_s)
    spark = problem.graph.edges.sparkSession
    waiting, jobs = [], 0

    def append() -> None:
        if sink and waiting:
            write_rules(rules_frame(spark, waiting), sink, "append")
        waiting.clear()

    for rule in search.run():
        if jobs != (jobs := search.lattice.stats.validate_jobs):
            append()
        waiting.append(rule)
        yield rule
        if max_rules is not None and len(search.known.live) >= max_rules:
            search.complete = False
            break
    append()
    yield search.outcome()


def mine(problem: Problem, budget_s: float | None = None, max_rules: int | None = None, sink: str | None = None) -> Outcome:
    *_, out = mine_iter(problem, budget_s, max_rules, sink)
    return out
