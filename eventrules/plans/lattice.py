"""The event lattice: which patterns exist, what has been matched, and how patterns grow."""

from __future__ import annotations

import uuid
from collections.abc import Iterable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from eventrules.graph import TemporalGraph
from eventrules.plans.matching import Within, focus_occurrences, match_isolated
from eventrules.plans.pattern import Pattern, twin_of
from eventrules.sources.store import scratch_dir

Triple = tuple[str, str, str]


def label_census(graph: TemporalGraph) -> DataFrame:
    """(src_label, elabel, dst_label, n_edges, n_sources): the triples that patterns can use."""
    counted = graph.edges.groupBy("src_label", "elabel", "dst_label").agg(F.count("*").alias("n_edges"), F.approx_count_distinct("src").alias("n_sources"))
    if graph.static is not None:
        counted = counted.unionByName(graph.static.groupBy("src_label", "elabel", "dst_label").agg(F.count("*").alias("n_edges"), F.approx_count_distinct("src").alias("n_sources")))
    return counted


def triples_of(graph: TemporalGraph) -> list[Triple]:
    """The distinct triples on the driver: as many as there are label combinations."""
    rows = label_census(graph).select("src_label", "elabel", "dst_label").distinct().collect()
    return sorted((r[0], r[1], r[2]) for r in rows)


def spawn(p: Pattern, triples: Iterable[Triple], rule_class: str = "general") -> list[Pattern]:
    """Every pattern with one more edge that touches ``p`` and whose triple exists, each once."""
    have, found = set(p.edges), {}
    for s, e, d in triples:
        for v, label in enumerate(p.labels):
            grown = []
            if label == s:
                grown.append(Pattern((*p.labels, d), (*p.edges, (v, len(p.labels), e))))
                grown += [Pattern(p.labels, (*p.edges, (v, w, e))) for w, other in enumerate(p.labels) if other == d and w != v and (v, w, e) not in have]
            if label == d:
                grown.append(Pattern((*p.labels, s), (*p.edges, (len(p.labels), v, e))))
            for q in grown:
                if rule_class == "itemset" and (len(q.edges) >= len(q.labels) or any(0 not in x[:2] for x in q.edges)):
                    continue  # stars around the focus: every edge has a leaf of its own
                c = q.canonical
                found[c.code] = c
    return list(found.values())


@dataclass
class Entry:
    pattern: Pattern
    n_occ: int | None = None  # None: not matched yet
    twin: str | None = None  # the pattern whose occurrences this one shares
    batch: str | None = None  # where its occurrences are stored
    spawned: bool = False
    parent: str | None = None  # a pattern it grew from: its focus occurs nowhere else


@dataclass
class MiningStats:
    events_verified: int = 0
    rules_validated: int = 0
    match_jobs: int = 0
    validate_jobs: int = 0
    occ_bits: int = 0


@dataclass
class Lattice:
    """Entries by canonical code; occurrences live in Parquet batches, the driver keeps counts."""

    graph: TemporalGraph
    triples: list[Triple]
    focus: DataFrame | None = None
    matcher: str = "batch"
    encoding: str = "rows"
    semantics: str = "dual"
    warm: bool = True
    stats: MiningStats = field(default_factory=MiningStats)
    entries: dict[str, Entry] = field(default_factory=dict)

    def __post_init__(self) -> None:
        self.base = f"{scratch_dir(self.graph.edges.sparkSession)}/occ-{uuid.uuid4().hex}"

    def add(self, p: Pattern, parent: str | None = None) -> Entry:
        code = p.code
        if code not in self.entries:
            twin = twin_of(p) if self.semantics == "dual" else None
            self.entries[code] = Entry(p, twin=twin.code if twin else None)
            if twin:
                self.add(twin)
        if parent is not None and self.entries[code].parent is None:
            self.entries[code].parent = parent
        return self.entries[code]

    def _within(self, todo: Iterable[str]) -> Within | None:
        """Which of the patterns grew from a matched one, and (pattern_id, node, t) where that occurs."""
        pairs = []
        for code in todo:
            parent = self.entries[code].parent
            if parent and self.entries[parent].pattern.size and self.resolve(parent).n_occ is not None:
                pairs.append((self.resolve(parent).pattern.code, code))
        if not pairs:
            return None
        spark = self.graph.edges.sparkSession
        grown = F.broadcast(spark.createDataFrame(pairs, "pattern_id string, child string"))
        found = self.occurrences([a for a, _ in pairs]).join(grown, "pattern_id").select(F.col("child").alias("pattern_id"), "node", "t")
        return frozenset(b for _, b in pairs), found

    def resolve(self, code: str) -> Entry:
        """The entry that holds the occurrences: the pattern's own or its twin's."""
        entry = self.entries[code]
        while entry.twin is not None:
            entry = self.entries[entry.twin]
        return entry

    def is_core(self, code: str) -> bool:
        return self.entries[code].twin is None

    def support_count(self, code: str) -> int:
        return self.resolve(code).n_occ or 0

    def ensure_matched(self, codes: Iterable[str]) -> None:
        """Matches, in one batch, what has not been matched: an event is matched once in its life,
        and a pattern that folds onto part of itself never."""
        todo = {}
        for code in codes:
            entry = self.resolve(code)
            if entry.n_occ is None:
                todo[entry.pattern.code] = entry.pattern
        if not todo:
            return
        if self.matcher == "isolated":
            occ = match_isolated(self.graph, {k: p for k, p in todo.items() if p.size}, focus=self.focus) if any(p.size for p in todo.values()) else None
            single = {k: p for k, p in todo.items() if not p.size}
            if single:
                rest = focus_occurrences(self.graph, single, focus=self.focus)
                occ = rest if occ is None else occ.unionByName(rest)
        elif self.matcher == "one-by-one":
            occ = None
            self._match_snapshots(todo, f"{self.base}/{self.stats.match_jobs}")
        else:
            within = self._within(todo) if self.warm and self.semantics == "dual" else None
            occ = focus_occurrences(self.graph, todo, semantics=self.semantics, encoding=self.encoding, focus=self.focus, within=within)
        batch = f"{self.base}/{self.stats.match_jobs}"
        if occ is not None:
            occ.sortWithinPartitions("pattern_id").write.parquet(batch)  # readers skip other patterns
        counts = dict(self._read([batch]).groupBy("pattern_id").count().collect())
        self.stats.match_jobs += 1
        self.stats.events_verified += len(todo)
        for code in todo:
            entry = self.entries[code]
            entry.n_occ, entry.batch = counts.get(code, 0), batch
            self.stats.occ_bits += entry.n_occ

    def _match_snapshots(self, todo: dict[str, Pattern], path: str) -> None:
        """A matching of its own for every snapshot, one after the other."""
        ticks = sorted(r[0] for r in self.graph.edges.select("t").distinct().collect())
        for t in ticks or [1]:
            snapshot = TemporalGraph(self.graph.snapshot(t), self.graph.horizon)
            focus_occurrences(snapshot, todo, semantics=self.semantics, focus=self.focus).write.mode("append").parquet(path)

    def _read(self, paths: list[str]) -> DataFrame:
        return self.graph.edges.sparkSession.read.schema("pattern_id string, node long, t int").parquet(*paths)

    def occurrences(self, codes: Iterable[str]) -> DataFrame:
        """(pattern_id, node, t) of matched core patterns."""
        wanted = sorted({self.resolve(c).pattern.code for c in codes})
        paths = sorted({self.entries[c].batch for c in wanted})
        return self._read(paths).where(F.col("pattern_id").isin(wanted))

    def count(self, level: int | None = None) -> int:
        """Events with at most ``level`` edges, the single-node root aside."""
        return sum(1 for e in self.entries.values() if e.pattern.size and (level is None or e.pattern.size <= level))
