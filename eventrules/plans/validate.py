"""Rule validation: minimal windows of many rules in one job."""

from __future__ import annotations

from collections.abc import Sequence

from eventrules.operators.occurrence import count_windows
from eventrules.plans.lattice import Lattice


def validate(lattice: Lattice, rules: Sequence[tuple[str, str]], delta: int, counting: str = "minimal") -> dict[tuple[str, str], int]:
    """Windows per (lhs code, rhs code).  Consequents not matched so far are matched first; what
    comes back to the driver is one number per rule."""
    if not rules:
        return {}
    lattice.ensure_matched([c for rule in rules for c in rule])
    names = {rule: (lattice.resolve(rule[0]).pattern.code, lattice.resolve(rule[1]).pattern.code) for rule in rules}
    # a pair with an empty side has no window
    live = sorted({n for n in names.values() if lattice.support_count(n[0]) and lattice.support_count(n[1])})
    counts: dict[tuple[str, str], int] = {}
    if live:
        spark = lattice.graph.edges.sparkSession
        rows = spark.createDataFrame([(a, b, delta) for a, b in live], "lhs_id string, rhs_id string, delta int")
        found = count_windows(lattice.occurrences([c for r in live for c in r]), rows, counting)
        counts = {(r[0], r[1]): r[2] for r in found.collect()}
        lattice.stats.validate_jobs += 1
    lattice.stats.rules_validated += len(rules)
    return {rule: counts.get(name, 0) for rule, name in names.items()}
