"""Matching many patterns at once over all ticks.

A pattern edge's candidates are rows (pattern, edge, src, dst, w, bits): ``w`` is a tick with bits 1
(encoding 'rows') or a word of 64 ticks (encoding 'words').  A candidate survives where the node at
each of its ends has, at the same tick, a surviving candidate of every other edge the semantics asks
for.  End points are summarised per (pattern, variable, node, w) before they are joined back, so the
data never grow beyond the candidates, and hubs shrink before the shuffle.

Trees need one pass from the leaves to the focus.  Patterns with cycles are shrunk until nothing
changes: a task shrinks a pattern's candidates at a tick to the end where they are few, and jobs that
all patterns share, the pattern being a column, do it round by round where they are many.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterable, Iterator, Sequence

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from eventrules.graph import STATIC_COLUMNS, TemporalGraph
from eventrules.plans import packing
from eventrules.plans.pattern import Pattern
from eventrules.sources.store import scratch_dir

SEMANTICS = ("dual", "definition", "chain")


def _rows(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return F.broadcast(spark.createDataFrame(rows, schema))


def _needs(p: Pattern, semantics: str) -> dict[tuple[int, int], int]:
    """For every edge end, which slots of its variable must be filled.  A slot is the position of an
    edge end among those at the variable."""
    needs = {}
    for v in range(len(p.labels)):
        ends = p.incident(v)
        sources = sum(1 << i for i, (_, end) in enumerate(ends) if end == 0)
        targets = sum(1 << i for i, (_, end) in enumerate(ends) if end == 1)
        for edge, end in ends:
            if semantics == "dual":
                needs[edge, end] = sources | targets
            elif semantics == "chain":  # an edge into v needs the edges out of it, and the reverse
                needs[edge, end] = sources if end == 1 else targets
            else:  # what meets at an edge's target: siblings into it and continuations out of it
                needs[edge, end] = sources | targets if end == 1 else 0
    return needs


#: Patterns that occur only where another did, and where that is: (pattern_id, node, t).
Within = tuple[frozenset[str], DataFrame]


def edge_candidates(graph: TemporalGraph, patterns: dict[str, Pattern], encoding: str = "rows", focus: DataFrame | None = None, within: Within | None = None) -> DataFrame:
    """(pattern_id, edge_ix, src, dst, w, bits) by label triple; ``focus``: allowed focus nodes.

    Static edges get the ticks of what they touch in the pattern, never all ticks, unless the whole
    pattern is static."""
    spark = graph.edges.sparkSession
    grown = within[0] if within is not None else frozenset()
    triples = [(k, i, p.labels[a], e, p.labels[b], int(a == 0), int(b == 0), int(a == b), int(k in grown)) for k, p in patterns.items() for i, (a, b, e) in enumerate(p.edges)]
    wanted = F.broadcast(spark.createDataFrame(triples, "pattern_id string, edge_ix int, src_label string, elabel string, dst_label string, src_focus int, dst_focus int, loop int, grown int"))
    labels = sorted({x[3] for x in triples})

    def placed(data: DataFrame) -> DataFrame:
        cand = data.join(wanted, ["src_label", "elabel", "dst_label"]).where("loop = 0 or src = dst")
        if focus is not None:
            allowed = focus.select(F.col("node").alias("focus_node")).distinct()
            for end in ("src", "dst"):
                touching = cand.where(F.col(f"{end}_focus") == 1).join(allowed, F.col(end) == F.col("focus_node"), "left_semi")
                cand = cand.where(F.col(f"{end}_focus") == 0).unionByName(touching)
        return cand

    ticked = graph.edges.where(F.col("elabel").isin(labels)).select(*STATIC_COLUMNS, "t").dropDuplicates()
    data = packing.to_words(ticked) if encoding == "words" else ticked.withColumnRenamed("t", "w").withColumn("bits", F.lit(1).cast("long"))
    cand = placed(data)
    if grown:
        where = within[1].select("pattern_id", "node", "t")
        where = packing.to_words(where) if encoding == "words" else where.withColumnRenamed("t", "w").withColumn("bits", F.lit(1).cast("long"))
        for end in ("src", "dst"):
            bound = (F.col("grown") == 1) & (F.col(f"{end}_focus") == 1)
            held = cand.where(bound).join(where.select("pattern_id", F.col("node").alias(end), "w", F.col("bits").alias("may")), ["pattern_id", end, "w"])
            held = held.withColumn("bits", F.col("bits").bitwiseAND(F.col("may"))).where("bits <> 0")
            cand = cand.where(~bound).unionByName(held.select(*cand.columns))
    cand = cand.select("pattern_id", "edge_ix", "src", "dst", "w", "bits")
    if graph.static is None:
        return cand
    fixed = graph.static.where(F.col("elabel").isin(labels)).select(*STATIC_COLUMNS).dropDuplicates()
    kinds = {tuple(r) for r in fixed.select("src_label", "elabel", "dst_label").distinct().collect()}  # as many as label combinations
    return _with_static(cand, placed(fixed).select("pattern_id", "edge_ix", "src", "dst"), patterns, kinds, graph.horizon.T, encoding) if kinds else cand


def _with_static(cand: DataFrame, fixed: DataFrame, patterns: dict[str, Pattern], kinds: set[tuple], ticks: int, encoding: str) -> DataFrame:
    """``cand`` and the static candidates ``fixed``.  Where an edge of a pattern can have static
    candidates only at the ticks at which a neighbouring edge has candidates, it gets those ticks;
    edges without static candidates come first, then from edge to edge."""
    spark, rounds, everywhere = cand.sparkSession, [], []
    for k, p in patterns.items():
        known = [i for i, (a, b, e) in enumerate(p.edges) if (p.labels[a], e, p.labels[b]) not in kinds]
        if not known:
            everywhere.append((k, 0))
            known = [0]
        todo, at = [i for i in range(p.size) if i not in known], 0
        while todo:
            found = {}
            for i in todo:
                found[i] = next(((k, i, end, j, other) for end in (0, 1) for j in known for other in (0, 1) if p.edges[i][end] == p.edges[j][other]), None)
            step = [x for x in found.values() if x]
            rounds += [[] for _ in range(at + 1 - len(rounds))]
            rounds[at] += step
            known += [x[1] for x in step]
            todo, at = [i for i in todo if i not in known], at + 1
    if everywhere:
        always = fixed.join(_rows(spark, everywhere, "pattern_id string, edge_ix int"), ["pattern_id", "edge_ix"])
        always = packing.static_words(always, ticks) if encoding == "words" else always.withColumn("w", F.explode(F.sequence(F.lit(1), F.lit(ticks)))).withColumn("bits", F.lit(1).cast("long"))
        cand = cand.unionByName(always.select(*cand.columns))
    for step in rounds:
        plan = _rows(spark, [(k, j, i, end, other) for k, i, end, j, other in step], "pattern_id string, edge_ix int, next int, end int, other int")
        node = F.when(F.col("other") == 0, F.col("src")).otherwise(F.col("dst"))
        beside = cand.join(plan, ["pattern_id", "edge_ix"]).groupBy("pattern_id", F.col("next").alias("edge_ix"), "end", node.alias("node"), "w").agg(F.bit_or("bits").alias("bits"))
        for end, column in ((0, "src"), (1, "dst")):
            more = fixed.join(beside.where(F.col("end") == end).withColumnRenamed("node", column), ["pattern_id", "edge_ix", column])
            cand = cand.unionByName(more.select(*cand.columns))
    return cand.groupBy("pattern_id", "edge_ix", "src", "dst", "w").agg(F.bit_or("bits").alias("bits"))


def _ends(cand: DataFrame, slots: DataFrame) -> DataFrame:
    """Both ends of every candidate: (pattern_id, edge_ix, end, var, slot, node, w, bits)."""
    ends = cand.select("pattern_id", "edge_ix", "w", "bits", F.explode(F.array(F.struct(F.lit(0).alias("end"), F.col("src").alias("node")), F.struct(F.lit(1).alias("end"), F.col("dst").alias("node")))).alias("x"))
    return ends.select("pattern_id", "edge_ix", "w", "bits", "x.end", "x.node").join(slots, ["pattern_id", "edge_ix", "end"])


def _shrink(cand: DataFrame, patterns: dict[str, Pattern], semantics: str) -> DataFrame:
    """One round: candidates whose ends are filled as the semantics asks."""
    spark = cand.sparkSession
    slot_rows, need_rows = [], []
    for k, p in patterns.items():
        needs = _needs(p, semantics)
        for v in range(len(p.labels)):
            for slot, (edge, end) in enumerate(p.incident(v)):
                slot_rows.append((k, edge, end, v, slot))
                need_rows += [(k, edge, end, s) for s in range(16) if needs[edge, end] >> s & 1]
    slots = _rows(spark, slot_rows, "pattern_id string, edge_ix int, end int, var int, slot int")
    per_slot = _ends(cand, slots).groupBy("pattern_id", "var", "node", "w", "slot").agg(F.bit_or("bits").alias("bits"))
    most = max(len(p.incident(v)) for p in patterns.values() for v in range(len(p.labels)))
    filled = per_slot.groupBy("pattern_id", "var", "node", "w").agg(*[F.coalesce(F.bit_or(F.when(F.col("slot") == s, F.col("bits"))), F.lit(0).cast("long")).alias(f"b{s}") for s in range(most)])
    masks: dict[tuple, int] = {}
    for k, edge, end, s in need_rows:
        masks[k, edge, end] = masks.get((k, edge, end), 0) | 1 << s
    ends = [(k, edge, v, masks.get((k, edge, end), 0)) for end in (0, 1) for k, edge, e, v, _ in slot_rows if e == end]
    half = len(ends) // 2
    out = cand
    for end, (node, rows) in enumerate((("src", ends[:half]), ("dst", ends[half:]))):
        need = _rows(spark, rows, "pattern_id string, edge_ix int, var int, need int")
        all_of = F.col("bits")
        for s in range(most):
            all_of = F.when(F.col("need").bitwiseAND(F.lit(1 << s)) != 0, all_of.bitwiseAND(F.col(f"b{s}"))).otherwise(all_of)
        alive = filled.withColumnRenamed("node", node)
        out = out.join(need, ["pattern_id", "edge_ix"]).join(alive, ["pattern_id", "var", node, "w"]).withColumn("bits", all_of).where("bits <> 0").select("pattern_id", "edge_ix", "src", "dst", "w", "bits")
    return out


#: Candidates of one pattern and snapshot (or word) up to which one task shrinks them to the end.
LOCAL_ROWS = 100_000


def _settled(cand: DataFrame, patterns: dict[str, Pattern], semantics: str) -> DataFrame:
    """The fixed point of every (pattern, w) at once: snapshots do not touch each other, so those whose
    candidates fit a task need no rounds over the cluster.  A task reads them sorted and holds one."""
    specs = {}
    for k, p in patterns.items():
        needs, slots = _needs(p, semantics), {}
        for v in range(len(p.labels)):
            for slot, (edge, end) in enumerate(p.incident(v)):
                slots[edge, end] = (v, slot, tuple(s for s in range(16) if needs[edge, end] >> s & 1))
        specs[k] = [(slots[i, 0], slots[i, 1]) for i in range(p.size)], max(len(p.incident(v)) for v in range(len(p.labels)))

    def settle(key: str, edges: list[int], ends: list[tuple[int, int]], bits: list[int]) -> None:
        spec, most = specs[key]
        alive, changed = range(len(bits)), True
        while changed:
            filled: dict[tuple[int, int], list[int]] = {}
            for i in alive:
                for (var, slot, _), node in zip(spec[edges[i]], ends[i], strict=True):
                    filled.setdefault((var, node), [0] * most)[slot] |= bits[i]
            changed, left = False, []
            for i in alive:
                now = bits[i]
                for (var, _, need), node in zip(spec[edges[i]], ends[i], strict=True):
                    held = filled[var, node]
                    for s in need:
                        now &= held[s]
                changed |= now != bits[i]
                bits[i] = now
                if now:
                    left.append(i)
            alive = left

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []

        def settled() -> pa.RecordBatch:
            part = pa.Table.from_batches(held).combine_chunks()
            bits = part["bits"].to_pylist()
            settle(part["pattern_id"][0].as_py(), part["edge_ix"].to_pylist(), list(zip(part["src"].to_pylist(), part["dst"].to_pylist(), strict=True)), bits)
            now = part.set_column(part.schema.get_field_index("bits"), "bits", pa.array(bits, pa.int64()))
            return now.filter(pc.not_equal(now["bits"], 0)).combine_chunks()

        last = None
        for batch in batches:
            keys = list(zip(batch.column("pattern_id").to_pylist(), batch.column("w").to_pylist(), strict=True))
            at = 0
            for i, key in enumerate(keys):
                if key != last:
                    if i > at:
                        held.append(batch.slice(at, i - at))
                    if held:
                        yield from settled().to_batches()
                    held, at, last = [], i, key
            held.append(batch.slice(at))
        if held:
            yield from settled().to_batches()

    dealt = cand.repartition("pattern_id", "w").sortWithinPartitions("pattern_id", "w")
    return dealt.mapInArrow(run, cand.schema)


def _fixpoint(cand: DataFrame, patterns: dict[str, Pattern], semantics: str, max_rounds: int | None) -> DataFrame:
    """Shrinks until no candidate goes: within a task where a pattern's candidates at a tick are few, in
    rounds over the cluster where they are many."""
    if max_rounds is not None or not LOCAL_ROWS:
        return _in_rounds(cand, patterns, semantics, max_rounds)
    spark = cand.sparkSession
    path = f"{scratch_dir(spark)}/match-{uuid.uuid4().hex}/all"
    cand.write.parquet(path)
    cand = spark.read.schema(cand.schema).parquet(path)
    large = cand.groupBy("pattern_id", "w").count().where(F.col("count") > LOCAL_ROWS).drop("count")
    if large.isEmpty():
        return _settled(cand, patterns, semantics)
    rounds = _in_rounds(cand.join(large, ["pattern_id", "w"], "left_semi").select(*cand.columns), patterns, semantics, None)
    return rounds.unionByName(_settled(cand.join(large, ["pattern_id", "w"], "left_anti").select(*cand.columns), patterns, semantics))


def _in_rounds(cand: DataFrame, patterns: dict[str, Pattern], semantics: str, max_rounds: int | None) -> DataFrame:
    """Patterns that stand still leave the rounds; each round's survivors are written to the shared
    folder, which cuts the lineage and feeds two readers."""
    spark = cand.sparkSession
    base = f"{scratch_dir(spark)}/match-{uuid.uuid4().hex}"
    size = lambda df: {r[0]: (r[1], r[2]) for r in df.groupBy("pattern_id").agg(F.count("*"), F.sum(F.bit_count("bits"))).collect()}

    def cut(df: DataFrame, name: str) -> DataFrame:
        df.write.parquet(f"{base}/{name}")
        return spark.read.schema(df.schema).parquet(f"{base}/{name}")

    current, active, done = cut(cand, "0"), dict(patterns), []
    before, rounds = size(current), 0
    while active and (max_rounds is None or rounds < max_rounds):
        rounds += 1
        current = cut(_shrink(current, active, semantics), str(rounds))
        now = size(current)
        # a pattern with an edge that has no candidate left has no match
        stable = [k for k in active if now.get(k) == before.get(k)]
        if still := [k for k in stable if k in now]:
            done.append(current.where(F.col("pattern_id").isin(still)))
        active = {k: p for k, p in active.items() if k not in stable and k in now}
        if not active:
            break
        if stable:
            current = current.where(F.col("pattern_id").isin(list(active)))
        before = now
    if active:
        done.append(current.where(F.col("pattern_id").isin(list(active))))
    out = done[0] if done else current.limit(0)
    for part in done[1:]:
        out = out.unionByName(part)
    return out


def _whole(cand: DataFrame, patterns: dict[str, Pattern]) -> DataFrame:
    """Candidates at ticks where every edge of the pattern has one; a matching needs that, and only
    the partial semantics do not bring it about themselves."""
    spark = cand.sparkSession
    edges = max(p.size for p in patterns.values())
    per_tick = cand.groupBy("pattern_id", "w").agg(*[F.coalesce(F.bit_or(F.when(F.col("edge_ix") == i, F.col("bits"))), F.lit(0).cast("long")).alias(f"e{i}") for i in range(edges)])
    sizes = _rows(spark, [(k, p.size) for k, p in patterns.items()], "pattern_id string, size int")
    ok = F.lit(-1).cast("long")
    for i in range(edges):
        ok = F.when(F.lit(i) < F.col("size"), ok.bitwiseAND(F.col(f"e{i}"))).otherwise(ok)
    alive = per_tick.join(sizes, "pattern_id").select("pattern_id", "w", ok.alias("ok"))
    return cand.join(alive, ["pattern_id", "w"]).withColumn("bits", F.col("bits").bitwiseAND(F.col("ok"))).where("bits <> 0").drop("ok")


def _upward(cand: DataFrame, patterns: dict[str, Pattern]) -> DataFrame:
    """Trees: (pattern_id, node, w, bits) of the focus after one pass from the leaves."""
    spark = cand.sparkSession
    rows, deepest = [], 0
    for k, p in patterns.items():
        depth, order = {0: 0}, [0]
        for v in order:
            for edge, end in p.incident(v):
                other = p.edges[edge][1 - end]
                if other not in depth:
                    depth[other] = depth[v] + 1
                    order.append(other)
        children: dict[int, list[int]] = {}
        for edge, (a, b, _) in enumerate(p.edges):
            children.setdefault(a if depth[a] < depth[b] else b, []).append(edge)
        for v, edges in children.items():
            for slot, edge in enumerate(edges):
                a, b, _ = p.edges[edge]
                child = b if v == a else a
                rows.append((k, edge, depth[child], v, child, int(v == a), slot, len(edges), int(child in children)))
                deepest = max(deepest, depth[child])
    plan = _rows(spark, rows, "pattern_id string, edge_ix int, depth int, var int, child int, forward int, slot int, need int, inner int")
    most = max(r[7] for r in rows)
    placed = cand.join(plan, ["pattern_id", "edge_ix"]).select("pattern_id", "depth", "var", "child", "slot", "need", "inner", "w", "bits", F.when(F.col("forward") == 1, F.col("src")).otherwise(F.col("dst")).alias("node"), F.when(F.col("forward") == 1, F.col("dst")).otherwise(F.col("src")).alias("below"))
    alive = None
    for d in range(deepest, 0, -1):
        here = placed.where(F.col("depth") == d)
        if alive is not None:
            held = here.where("inner = 1").join(alive.select("pattern_id", F.col("var").alias("child"), F.col("node").alias("below"), "w", F.col("bits").alias("under")), ["pattern_id", "child", "below", "w"])
            held = held.withColumn("bits", F.col("bits").bitwiseAND(F.col("under"))).where("bits <> 0").select(*here.columns)
            here = here.where("inner = 0").unionByName(held)
        per_var = here.groupBy("pattern_id", "var", "node", "w", "need").agg(*[F.coalesce(F.bit_or(F.when(F.col("slot") == s, F.col("bits"))), F.lit(0).cast("long")).alias(f"b{s}") for s in range(most)])
        bits = F.lit(-1).cast("long")
        for s in range(most):
            bits = F.when(F.lit(s) < F.col("need"), bits.bitwiseAND(F.col(f"b{s}"))).otherwise(bits)
        alive = per_var.select("pattern_id", "var", "node", "w", bits.alias("bits")).where("bits <> 0")
    return alive.where("var = 0").select("pattern_id", "node", "w", "bits")


def _ticks(rows: DataFrame, encoding: str) -> DataFrame:
    """(.., t) from (.., w, bits)."""
    return rows.withColumn("t", F.col("w").cast("int")).drop("w", "bits") if encoding == "rows" else packing.from_words(rows)


def match(graph: TemporalGraph, patterns: Iterable[Pattern] | dict[str, Pattern], *, semantics: str = "dual", encoding: str = "rows", focus: DataFrame | None = None, max_rounds: int | None = None, within: Within | None = None) -> DataFrame:
    """The match relation by edges: (pattern_id, edge_ix, src, dst, t)."""
    named = patterns if isinstance(patterns, dict) else {p.code: p for p in patterns}
    cand = edge_candidates(graph, named, encoding, focus, within)
    left = _fixpoint(cand, named, semantics, max_rounds)
    if semantics != "dual":
        left = _fixpoint(_whole(left, named), named, semantics, max_rounds)
    return _ticks(left, encoding).select("pattern_id", "edge_ix", "src", "dst", "t")


def var_matches(relation: DataFrame, patterns: dict[str, Pattern], var: int) -> DataFrame:
    """(pattern_id, node, t) of one variable."""
    spark = relation.sparkSession
    rows = [(k, edge, end) for k, p in patterns.items() if var < len(p.labels) for edge, end in p.incident(var)]
    ends = _rows(spark, rows, "pattern_id string, edge_ix int, end int")
    return relation.join(ends, ["pattern_id", "edge_ix"]).select("pattern_id", F.when(F.col("end") == 0, F.col("src")).otherwise(F.col("dst")).alias("node"), "t").distinct()


def focus_occurrences(graph: TemporalGraph, patterns: Iterable[Pattern] | dict[str, Pattern], *, semantics: str = "dual", encoding: str = "rows", focus: DataFrame | None = None, trees: bool = True, within: Within | None = None) -> DataFrame:
    """(pattern_id, node, t): where each pattern's focus occurs; ``within``: where it is known to occur
    at most.  Under dual simulation, trees take
    the one-pass plan unless ``trees`` is off.  A pattern without edges occurs at focus nodes that
    are in the snapshot."""
    named = patterns if isinstance(patterns, dict) else {p.code: p for p in patterns}
    if semantics not in SEMANTICS:
        raise ValueError(f"semantics must be one of {SEMANTICS}")
    if encoding == "runs":
        return match_runs(graph, named, focus=focus)
    parts = []
    single = {k: p for k, p in named.items() if not p.size}
    simple = {k: p for k, p in named.items() if p.size and trees and semantics == "dual" and p.is_tree()}
    cyclic = {k: p for k, p in named.items() if p.size and k not in simple}
    for k, p in single.items():
        parts.append(present(graph, p.labels[0], focus).select(F.lit(k).alias("pattern_id"), "node", "t"))
    if simple:
        parts.append(_ticks(_upward(edge_candidates(graph, simple, encoding, focus, within), simple), encoding).select("pattern_id", "node", "t"))
    if cyclic:
        relation = match(graph, cyclic, semantics=semantics, encoding=encoding, focus=focus, within=within)
        parts.append(var_matches(relation, cyclic, 0))
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    return out


def present(graph: TemporalGraph, label: str, focus: DataFrame | None = None) -> DataFrame:
    """(node, t): nodes with the label that have an edge at t."""
    edges = graph.edges
    ends = edges.where(F.col("src_label") == label).select(F.col("src").alias("node"), "t").unionByName(edges.where(F.col("dst_label") == label).select(F.col("dst").alias("node"), "t"))
    if graph.static is not None:
        tick = F.explode(F.sequence(F.lit(1), F.lit(graph.horizon.T))).alias("t")
        for end in ("src", "dst"):
            ends = ends.unionByName(graph.static.where(F.col(f"{end}_label") == label).select(F.col(end).alias("node")).distinct().select("node", tick))
    ends = ends.distinct()
    return ends if focus is None else ends.join(focus.select("node").distinct(), "node", "left_semi")


def match_runs(graph: TemporalGraph, patterns: dict[str, Pattern], focus: DataFrame | None = None) -> DataFrame:
    """Trees over runs of ticks: intersections of intervals instead of equal ticks."""
    if any(not p.size or not p.is_tree() for p in patterns.values()):
        raise ValueError("runs serve trees with an edge; use rows or words")
    runs = packing.to_runs(graph.edges.select(*STATIC_COLUMNS, "t"))
    if graph.static is not None:
        runs = runs.unionByName(graph.static.select(*STATIC_COLUMNS).withColumn("t_from", F.lit(1)).withColumn("t_to", F.lit(graph.horizon.T)))
    out = None
    for k, p in patterns.items():
        def subtree(v: int, came: int | None) -> DataFrame | None:
            """(node, t_from, t_to) at which variable v has everything below it."""
            held: DataFrame | None = None
            for edge, end in p.incident(v):
                if edge == came:
                    continue
                a, b, e = p.edges[edge]
                mine, theirs = ("src", "dst") if end == 0 else ("dst", "src")
                rows = runs.where((F.col("src_label") == p.labels[a]) & (F.col("elabel") == e) & (F.col("dst_label") == p.labels[b]))
                rows = rows.select(F.col(mine).alias("node"), F.col(theirs).alias("below"), "t_from", "t_to")
                under = subtree(p.edges[edge][1 - end], edge)
                if under is not None:
                    rows = packing.overlap_runs(rows, under.withColumnRenamed("node", "below"), ["below"])
                rows = packing.merge_runs(rows, ["node"])
                held = rows if held is None else packing.overlap_runs(held, rows, ["node"])
            return held

        found = subtree(0, None)
        if focus is not None:
            found = found.join(focus.select("node").distinct(), "node", "left_semi")
        found = packing.from_runs(packing.merge_runs(found, ["node"])).select(F.lit(k).alias("pattern_id"), "node", F.col("t").cast("int").alias("t"))
        out = found if out is None else out.unionByName(found)
    return out


def match_isolated(graph: TemporalGraph, patterns: dict[str, Pattern], *, parallel: bool = True, focus: DataFrame | None = None) -> DataFrame:
    """The baseline that takes snapshots one by one: a job per tick, or (``parallel``) a Python task
    per snapshot, which is the fairest parallel form of it.  A snapshot must fit a task there."""
    if not parallel:
        out = None
        for t in [r[0] for r in graph.edges.select("t").distinct().orderBy("t").collect()]:
            part = focus_occurrences(TemporalGraph(graph.snapshot(t), graph.horizon), patterns, focus=focus, trees=False)
            out = part if out is None else out.unionByName(part)
        return out
    specs = {k: (p.labels, p.edges) for k, p in patterns.items()}

    def snapshot(key, pdf):
        import pandas as pd

        triples: dict[tuple, set] = {}
        for s, sl, e, d, dl, sf, df in zip(pdf.src, pdf.src_label, pdf.elabel, pdf.dst, pdf.dst_label, pdf.src_allowed, pdf.dst_allowed, strict=True):
            triples.setdefault((sl, e, dl), set()).add((s, d, sf, df))
        rows = []
        for k, (labels, edges) in specs.items():
            # the focus is restricted before anything shrinks: the other variables feel it
            cand = [{(s, d) for s, d, sf, df in triples.get((labels[a], e, labels[b]), ()) if (a != b or s == d) and (a or sf) and (b or df)} for a, b, e in edges]
            changed = True
            while changed and all(cand):
                changed = False
                for v in range(len(labels)):
                    ends = [(i, end) for i, x in enumerate(edges) for end in (0, 1) if x[end] == v]
                    alive = set.intersection(*[{x[end] for x in cand[i]} for i, end in ends])
                    for i, end in ends:
                        kept = {x for x in cand[i] if x[end] in alive}
                        changed |= len(kept) < len(cand[i])
                        cand[i] = kept
            if all(cand):
                i, end = next((i, end) for i, x in enumerate(edges) for end in (0, 1) if x[end] == 0)
                rows += [(k, n, int(key[0])) for n in {x[end] for x in cand[i]}]
        return pd.DataFrame(rows, columns=["pattern_id", "node", "t"])

    edges = graph.edges if graph.static is None else graph.edges.unionByName(graph.static.withColumn("t", F.explode(F.sequence(F.lit(1), F.lit(graph.horizon.T)))))
    edges = edges.select(*STATIC_COLUMNS, "t")
    for end in ("src", "dst"):
        if focus is None:
            edges = edges.withColumn(f"{end}_allowed", F.lit(True))
        else:
            allowed = focus.select(F.col("node").alias(end)).distinct().withColumn(f"{end}_allowed", F.lit(True))
            edges = edges.join(allowed, end, "left").withColumn(f"{end}_allowed", F.coalesce(f"{end}_allowed", F.lit(False)))
    return edges.groupBy("t").applyInPandas(snapshot, "pattern_id string, node long, t int")


def match_isomorphic(graph: TemporalGraph, patterns: dict[str, Pattern], focus: DataFrame | None = None) -> DataFrame:
    """Strict matching: joins edge by edge with distinct nodes for distinct variables.  The result
    of the joins can grow with the data's degree to the power of the pattern's size."""
    edges = graph.edges.select(*STATIC_COLUMNS, "t").dropDuplicates()
    if graph.static is not None:
        edges = edges.unionByName(graph.static.select(*STATIC_COLUMNS).withColumn("t", F.explode(F.sequence(F.lit(1), F.lit(graph.horizon.T))))).dropDuplicates()
    out = None
    for k, p in patterns.items():
        todo, bound, rows = list(p.edges), {0}, None
        while todo:
            a, b, e = nxt = next(x for x in todo if x[0] in bound or x[1] in bound)
            todo.remove(nxt)
            step = edges.where((F.col("src_label") == p.labels[a]) & (F.col("elabel") == e) & (F.col("dst_label") == p.labels[b]))
            step = step.where("src = dst").select("t", F.col("src").alias(f"v{a}")) if a == b else step.select("t", F.col("src").alias(f"v{a}"), F.col("dst").alias(f"v{b}"))
            if rows is None:
                rows = step
            else:
                rows = rows.join(step, ["t", *sorted({f"v{a}", f"v{b}"} & set(rows.columns))])
            bound |= {a, b}
            for v in range(len(p.labels)):
                for u in range(v):
                    if p.labels[u] == p.labels[v] and {f"v{u}", f"v{v}"} <= set(rows.columns):
                        rows = rows.where(F.col(f"v{u}") != F.col(f"v{v}"))
        part = rows.select(F.lit(k).alias("pattern_id"), F.col("v0").alias("node"), "t").distinct()
        if focus is not None:
            part = part.join(focus.select("node").distinct(), "node", "left_semi")
        out = part if out is None else out.unionByName(part)
    return out


def by_code(patterns: Sequence[Pattern]) -> dict[str, Pattern]:
    return {p.code: p for p in patterns}
