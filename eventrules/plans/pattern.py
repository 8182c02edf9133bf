"""Events: small connected labelled patterns with a focus.  Everything here is driver metadata; a
pattern has a handful of edges, so exhaustive search over its variables is cheap."""

from __future__ import annotations

import json
import re
from dataclasses import dataclass
from functools import cached_property, lru_cache
from itertools import combinations, permutations, product

_NODE = re.compile(r"\(\s*(\*?)(\w+)(?::([^)\s]+))?\s*\)")
_EDGE = re.compile(r"(\([^)]*\))\s*-\[([^\]]+)\]->\s*(\([^)]*\))")


@dataclass(frozen=True)
class Pattern:
    """``labels[v]`` for every variable, variable 0 being the focus; edges (source, target, label)."""

    labels: tuple[str, ...]
    edges: tuple[tuple[int, int, str], ...] = ()

    @classmethod
    def parse(cls, text: str) -> Pattern:
        """From ``(*f:user)-[view]->(k:item), (u:user)-[buy]->(k)``; the star marks the focus."""
        labels: dict[str, str] = {}
        focus, raw = None, []

        def node(part: str) -> str:
            nonlocal focus
            m = _NODE.fullmatch(part.strip())
            if not m:
                raise ValueError(f"not a variable: {part!r}")
            star, name, label = m.groups()
            if label:
                labels[name] = label
            if star:
                focus = name
            return name

        for m in _EDGE.finditer(text):
            raw.append((node(m[1]), node(m[3]), m[2]))
        if not raw:
            node(text)
        if focus is None:
            raise ValueError("no focus: mark one variable with *")
        order = [focus] + [n for e in raw for n in e[:2] if n != focus]
        order = list(dict.fromkeys(order))
        if missing := [n for n in order if n not in labels]:
            raise ValueError(f"variables without a label: {missing}")
        at = {n: i for i, n in enumerate(order)}
        return cls(tuple(labels[n] for n in order), tuple(sorted({(at[a], at[b], e) for a, b, e in raw})))

    def __str__(self) -> str:
        name = lambda v: f"({'*' if v == 0 else ''}v{v}:{self.labels[v]})"
        return ", ".join(f"{name(a)}-[{e}]->{name(b)}" for a, b, e in self.edges) or name(0)

    def to_json(self) -> str:
        return json.dumps({"labels": self.labels, "edges": self.edges})

    @classmethod
    def from_json(cls, text: str) -> Pattern:
        spec = json.loads(text)
        return cls(tuple(spec["labels"]), tuple((a, b, e) for a, b, e in spec["edges"]))

    @property
    def size(self) -> int:
        return len(self.edges)

    def incident(self, var: int) -> list[tuple[int, int]]:
        """(edge index, end) of the edge ends at ``var``; end 0 is the source side."""
        return [(i, end) for i, e in enumerate(self.edges) for end in (0, 1) if e[end] == var]

    def is_connected(self) -> bool:
        seen, todo = {0}, [0]
        while todo:
            v = todo.pop()
            for a, b, _ in self.edges:
                for x, y in ((a, b), (b, a)):
                    if x == v and y not in seen:
                        seen.add(y)
                        todo.append(y)
        return len(seen) == len(self.labels)

    def is_tree(self) -> bool:
        """Acyclic as an undirected multigraph: antiparallel or parallel edges and loops are cycles."""
        return self.is_connected() and len(self.edges) == len(self.labels) - 1

    @cached_property
    def canonical(self) -> Pattern:
        """The least renaming of the variables that keeps the focus."""
        best = None
        free = sorted(range(1, len(self.labels)), key=lambda v: self.labels[v])
        groups: dict[str, list[int]] = {}
        for v in free:
            groups.setdefault(self.labels[v], []).append(v)
        for parts in product(*[permutations(g) for g in groups.values()]):
            order = [0, *[v for p in parts for v in p]]
            at = {v: i for i, v in enumerate(order)}
            edges = tuple(sorted((at[a], at[b], e) for a, b, e in self.edges))
            if best is None or edges < best[0]:
                best = (edges, tuple(self.labels[v] for v in order))
        return Pattern(best[1], best[0])

    @property
    def code(self) -> str:
        return str(self.canonical)

    def part(self, kept: tuple[int, ...]) -> Pattern:
        """The pattern of these edges with the focus and their variables."""
        edges = [self.edges[i] for i in kept]
        order = list(dict.fromkeys([0, *[v for e in edges for v in e[:2]]]))
        at = {v: i for i, v in enumerate(order)}
        return Pattern(tuple(self.labels[v] for v in order), tuple(sorted((at[a], at[b], e) for a, b, e in edges)))

    def parts(self) -> list[Pattern]:
        """Proper connected sub-patterns with the focus and an edge, smallest first."""
        found = (self.part(kept) for n in range(1, self.size) for kept in combinations(range(self.size), n))
        return [p for p in found if p.is_connected()]


@lru_cache(maxsize=200_000)
def refines(small: Pattern, large: Pattern) -> bool:
    """Whether ``large`` is ``small`` with nodes or edges added: an injective renaming that keeps the
    focus, labels and edges."""
    if small.labels[0] != large.labels[0] or small.size > large.size or len(small.labels) > len(large.labels):
        return False
    have = set(large.edges)

    def extend(at: dict[int, int], var: int) -> bool:
        if var == len(small.labels):
            return True
        for target in range(1, len(large.labels)):
            if target in at.values() or large.labels[target] != small.labels[var]:
                continue
            at[var] = target
            if all((at[a], at[b], e) in have for a, b, e in small.edges if a in at and b in at and var in (a, b)) and extend(at, var + 1):
                return True
            del at[var]
        return False

    at = {0: 0}
    return all((0, 0, e) in have for a, b, e in small.edges if a == b == 0) and extend(at, 1)


@lru_cache(maxsize=200_000)
def folds_into(pattern: Pattern, data: Pattern) -> bool:
    """Whether ``data``, read as a graph, dual-simulates ``pattern`` with focus on focus.  Then every
    focus occurrence of ``data`` is one of ``pattern``."""
    match = [{v for v, label in enumerate(data.labels) if label == wanted} for wanted in pattern.labels]
    edges = set(data.edges)
    changed = True
    while changed:
        changed = False
        for a, b, e in pattern.edges:
            for keep, here, there, forward in ((match[a], a, b, True), (match[b], b, a, False)):
                bad = {v for v in keep if not any(((v, w, e) if forward else (w, v, e)) in edges for w in match[there])}
                if bad:
                    match[here] -= bad
                    changed = True
    return 0 in match[0]


@lru_cache(maxsize=100_000)
def twin_of(pattern: Pattern) -> Pattern | None:
    """The smallest proper sub-pattern with the same focus occurrences, if there is one."""
    return next((q for q in pattern.parts() if folds_into(pattern, q)), None)


def is_core(pattern: Pattern) -> bool:
    return twin_of(pattern) is None


def is_trivial(lhs: Pattern, rhs: Pattern, mode: str = "simulation") -> bool:
    """No antecedent, or a consequent that the antecedent already holds: by simulation (confidence is
    then 1 by construction) or as a sub-pattern."""
    if not lhs.size:
        return True
    return folds_into(rhs, lhs) if mode == "simulation" else refines(rhs, lhs)


def rule_refines(small: tuple[Pattern, Pattern], large: tuple[Pattern, Pattern]) -> bool:
    return refines(small[0], large[0]) and refines(small[1], large[1])
