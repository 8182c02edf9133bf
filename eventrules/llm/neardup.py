"""Near-duplicate detection by a MinHash LSH forest.

1. One pass over the text makes each document's set of word shingles, of which it keeps the size,
   a 128-bit fingerprint of the whole set and a MinHash signature.  Equal sets become one
   representative, so exact copies cost nothing further.
2. The signature is cut into trees.  Each tree is a sorted order of the representatives by its part
   of the signature; the orders are range-partitioned and sorted.  Those that share their first
   ``least_depth`` values are one *region* of an order.
3. Every representative is compared with its neighbours in each order, with which it has its
   longest common prefix, and with a few central members of its regions (those whose prefixes
   agree longest with their neighbours').  That binds groups of near copies with a linear number of
   comparisons.
4. Then members of a region that are still in different components are compared; how depends on
   what the region holds.  In a sparse one they are candidates pair by pair.  In a crowded one, and
   against a large component, blocks of members meet: a pair is looked at however crowded its
   region is, first by signatures, then on full sets, and only links between components come out.
5. Candidates are confirmed on their full sets, and links are contracted to components.

Rows go by a number of their own: they may repeat a doc_id, or have none.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from eventrules.llm.common import bounded_batches, broadcast_if_small, join_hot, materialize
from eventrules.llm.components import components
from eventrules.llm.wordhash import column_words, mix, shingles


@dataclass(frozen=True)
class Forest:
    """``percent``: a link needs 100 * common >= percent * union.  ``trees`` orders of ``depth``
    values; regions share ``least_depth``; ``crowd``: pairs beyond which a region is compared in blocks;
    ``hubs``: central members of a region with which the others are compared first;
    ``small``: members up to which a component is compared pair by pair, beyond that in blocks of
    ``block_bytes`` and more (the root of both sizes' product, so that fewer copies are moved)."""

    size: int = 5
    percent: int = 85
    trees: int = 16
    depth: int = 8
    least_depth: int = 4
    crowd: int = 100
    hubs: int = 4
    small: int = 16
    block_bytes: int = 1 << 20
    seed: int = 7

    def __post_init__(self) -> None:
        if not 0 < self.least_depth < self.depth:
            raise ValueError("least_depth must be at least 1 and under depth")

    @property
    def hashes(self) -> int:
        return self.trees * self.depth

    def floor(self) -> float:
        """Share of equal signature values under which a pair is not confirmed: five standard
        deviations below the threshold, which a linked pair misses about once in a million."""
        p = self.percent / 100
        return p - 5 * (p * (1 - p) / self.hashes) ** 0.5


def _coefficients(forest: Forest) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.Generator(np.random.PCG64(forest.seed))
    top = np.iinfo(np.uint64).max
    return rng.integers(1, top, (forest.hashes, 1), dtype=np.uint64) | np.uint64(1), rng.integers(0, top, (forest.hashes, 1), dtype=np.uint64)


def _signature(values: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    least = None
    for at in range(0, len(values), 2048):
        part = (a * values[at : at + 2048] + b).min(axis=1)
        least = part if least is None else np.minimum(least, part)
    return (least >> np.uint64(32)).astype(np.uint32)


def _sets(batch: pa.RecordBatch, size: int) -> list[np.ndarray]:
    """The shingle sets of the texts in a batch's last column."""
    sets: list[np.ndarray] = [np.empty(0, np.uint64)] * len(batch)
    for first, words, bounds in column_words(batch.column(batch.num_columns - 1)):
        for i in range(len(bounds) - 1):
            sets[first + i] = shingles(words[bounds[i] : bounds[i + 1]], size)
    return sets


def profiles(docs: DataFrame, forest: Forest, *carry: str) -> DataFrame:
    """The ``carry`` columns and row (a number), text, n_shingles, set_a, set_b (fingerprint) and
    signature of every row."""
    bounded_batches(docs.sparkSession)
    kinds = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in carry)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, b = _coefficients(forest)
        for batch in batches:
            sets = _sets(batch, forest.size)
            marks = np.zeros((2, len(batch)), dtype=np.uint64)
            signatures = []
            for i, s in enumerate(sets):
                if not len(s):
                    signatures.append(None)
                    continue
                marks[0, i], marks[1, i] = s.sum(dtype=np.uint64), mix(s * np.uint64(0x9FB21C651E98DF25)).sum(dtype=np.uint64)
                signatures.append(_signature(s, a, b).tobytes())
            made = [pa.array([len(s) for s in sets], pa.int64()), pa.array(marks[0].view(np.int64)), pa.array(marks[1].view(np.int64)), pa.array(signatures, pa.binary())]
            yield pa.RecordBatch.from_arrays([*batch.columns, *made], names=[*carry, "row", "text", "n_shingles", "set_a", "set_b", "signature"])

    rows = docs.select(*[F.col(f"`{c}`") for c in carry], F.monotonically_increasing_id().alias("_row"), F.col("text").alias("_text"))
    return rows.mapInArrow(run, f"{kinds}, row long, text string, n_shingles long, set_a long, set_b long, signature binary")


def _shingle_sets(rows: DataFrame, forest: Forest) -> DataFrame:
    """(rep, low: low bytes of the signature, shingle_set, bytes: length of both) of rows (row,
    signature, text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            low = [np.frombuffer(s, np.uint32).astype(np.uint8).tobytes() for s in batch.column(1).to_pylist()]
            sets = [s.tobytes() for s in _sets(batch, forest.size)]
            size = pa.array([len(x) + len(y) for x, y in zip(low, sets, strict=True)], pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(low, pa.binary()), pa.array(sets, pa.binary()), size], names=["rep", "low", "shingle_set", "bytes"])

    return rows.select("row", "signature", "text").mapInArrow(run, "rep long, low binary, shingle_set binary, bytes long")


def _orders(reps: DataFrame, forest: Forest) -> DataFrame:
    """(region, rep, before, weight) by the sorted orders of (rep, signature): ``before`` is the
    neighbour to the left in the region, ``weight`` the longer of the prefixes shared with either
    neighbour.  Rows that are alone in their region are left out.

    An order is dealt over tasks by sampled splitters.  Where a region goes on in the next task, its
    members on both sides are kept, but the pair across is no neighbour."""
    width, least = 4 * forest.depth, forest.least_depth
    parts = F.transform(
        F.sequence(F.lit(0), F.lit(forest.trees - 1)),
        lambda t: F.struct(
            F.xxhash64(t, F.substring("signature", t * width + 1, F.lit(4 * least))).alias("region"),
            F.substring("signature", t * width + 1 + 4 * least, F.lit(width - 4 * least)).alias("rest"),
        ),
    )
    rows = reps.select("rep", F.explode(parts).alias("o")).select("o.region", "o.rest", "rep")
    ordered = rows.repartitionByRange("region", "rest", "rep").sortWithinPartitions("region", "rest", "rep")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, opening = None, True

        def out(region, rep, before, left, right, keep):
            known = pa.array(before, mask=left == 0)
            return pa.RecordBatch.from_arrays([pa.array(region), pa.array(rep), known, pa.array(np.maximum(left, right).astype(np.int32))], names=["region", "rep", "before", "weight"]).filter(pa.array(keep))

        for batch in batches:
            if not len(batch):
                continue
            region, rep = (batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 2))
            rest = np.frombuffer(b"".join(batch.column(1).to_pylist()), np.uint32).reshape(len(batch), -1)
            left, before = np.zeros(1, np.int64), np.zeros(1, np.int64)
            if held is not None:
                region, rest, rep = np.append(held[0], region), np.concatenate([held[1], rest]), np.append(held[2], rep)
                left, before = held[3], held[4]
            equal = np.cumprod(rest[1:] == rest[:-1], axis=1).sum(axis=1)
            common = np.where(region[1:] == region[:-1], least + equal, 0)
            left, before = np.append(left, common), np.append(before, rep[:-1])
            n = len(rep) - 1
            keep = (left[:n] > 0) | (common > 0)
            if opening and n:
                keep[0], opening = True, False
            yield out(region[:n], rep[:n], before[:n], left[:n], common, keep)
            held = region[n:], rest[n:], rep[n:], left[n:], before[n:]
        if held is not None:
            yield out(held[0], held[2], held[4], held[3], np.zeros(1, np.int64), np.ones(1, bool))

    return ordered.mapInArrow(run, "region long, rep long, before long, weight int")


def _alike(pairs: DataFrame, signatures: DataFrame, floor: float) -> DataFrame:
    """The pairs whose signatures agree in at least ``floor`` of their values."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if len(batch):
                x, y = (np.frombuffer(b"".join(batch.column(i).to_pylist()), np.uint32).reshape(len(batch), -1) for i in (2, 3))
                yield batch.select([0, 1]).filter(pa.array((x == y).mean(axis=1) >= floor))

    one = signatures.select(F.col("rep").alias("a"), F.col("signature").alias("x"))
    two = signatures.select(F.col("rep").alias("b"), F.col("signature").alias("y"))
    return pairs.select("a", "b").join(one, "a").join(two, "b").select("a", "b", "x", "y").mapInArrow(run, pairs.select("a", "b").schema)


def _confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs whose whole sets meet the threshold."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for x, y in zip(batch.column(2), batch.column(3), strict=True):
                x, y = (np.frombuffer(v.as_buffer(), np.uint64) for v in (x, y))
                both = np.concatenate([x, y])
                both.sort(kind="stable")
                common = int(np.count_nonzero(both[1:] == both[:-1]))
                keep.append(100 * common >= percent * (len(both) - common))
            yield batch.select([0, 1]).filter(pa.array(keep, pa.bool_()))

    one = sets.select(F.col("rep").alias("a"), F.col("shingle_set").alias("x"))
    two = sets.select(F.col("rep").alias("b"), F.col("shingle_set").alias("y"))
    return pairs.select("a", "b").join(one, "a").join(two, "b").select("a", "b", "x", "y").mapInArrow(run, pairs.select("a", "b").schema)


def _against_large(frontier: DataFrame, sets: DataFrame, forest: Forest) -> DataFrame:
    """Links (a, b) between members of large components and the other documents that share a region
    with them.  ``frontier``: region, rep, component, size."""
    large = frontier.where(F.col("size") > forest.small).select("region", F.col("component").alias("target"), F.col("size").alias("target_size")).distinct()
    smaller = (F.col("size") < F.col("target_size")) | ((F.col("size") == F.col("target_size")) & (F.col("component") < F.col("target")))
    asked = frontier.join(large, "region").where((F.col("component") != F.col("target")) & smaller).select("target", "rep", "component").distinct()
    asked = materialize(asked, "asked")
    members = frontier.where(F.col("size") > forest.small).select(F.col("component").alias("target"), "rep", "component").distinct().join(asked.select("target").distinct(), "target", "left_semi")
    return _in_blocks(asked, members, sets, forest)


def _in_blocks(asked: DataFrame, members: DataFrame, sets: DataFrame, forest: Forest) -> DataFrame:
    """Links (a, b) between ``asked`` and ``members`` (target, rep, component) of one target that join
    different components.  Both sides are cut into blocks; every block of one meets every block of
    the other in a row of its own, so neither a task nor a join holds a whole target.  Within it
    what has been joined is not compared again."""

    def count(rows: DataFrame, name: str) -> DataFrame:
        """(target, ``name``_blocks)."""
        total = F.sum(F.col("bytes") + 32)
        each = F.least(F.greatest(F.sqrt(total * forest.block_bytes), F.lit(forest.block_bytes)), F.lit(16 * forest.block_bytes))
        return rows.join(sets.select("rep", "bytes"), "rep").groupBy("target").agg((total / each + 1).cast("int").alias(f"{name}_blocks"))

    sizes = materialize(count(asked, "asked").join(count(members, "member"), "target"), "block-counts")
    sizes = broadcast_if_small(sizes)
    parts = ("rep", "component", "low", "shingle_set")

    def blocks(rows: DataFrame, name: str, other: str) -> DataFrame:
        """(target, asked_block, member_block, arrays ``name``_ of rep, component, low and set): each block
        once for every block of the other side."""
        dealt = rows.join(sizes, "target").withColumn(f"{name}_block", F.pmod(F.xxhash64("rep"), F.col(f"{name}_blocks")).cast("int")).join(sets.drop("bytes"), "rep")
        held = dealt.groupBy("target", f"{name}_block", f"{other}_blocks").agg(*[F.collect_list(c).alias(f"{name}_{c}") for c in parts])
        return held.withColumn(f"{other}_block", F.explode(F.sequence(F.lit(0), F.col(f"{other}_blocks") - 1))).drop(f"{other}_blocks")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        floor = forest.floor() * forest.hashes
        for batch in batches:
            found_a, found_b = [], []
            for i in range(len(batch)):
                x_rep, x_of, x_low, x_set, y_rep, y_of, y_low, y_set = (batch.column(c)[i].values for c in range(8))
                x_rep, y_rep, x_of, y_of = (v.to_numpy(zero_copy_only=False).copy() for v in (x_rep, y_rep, x_of, y_of))
                lows = np.frombuffer(b"".join(x_low.to_pylist()), np.uint8).reshape(len(x_rep), -1)
                for j in range(len(y_rep)):
                    apart = np.flatnonzero(x_of != y_of[j])
                    if not len(apart):
                        continue
                    agree = (lows[apart] == np.frombuffer(y_low[j].as_buffer(), np.uint8)).sum(axis=1)
                    values = np.frombuffer(y_set[j].as_buffer(), np.uint64)
                    for k in apart[agree >= floor]:
                        if x_of[k] == y_of[j]:
                            continue
                        both = np.concatenate([np.frombuffer(x_set[int(k)].as_buffer(), np.uint64), values])
                        both.sort(kind="stable")
                        common = int(np.count_nonzero(both[1:] == both[:-1]))
                        if 100 * common >= forest.percent * (len(both) - common):
                            found_a.append(min(x_rep[k], y_rep[j]))
                            found_b.append(max(x_rep[k], y_rep[j]))
                            old, new = x_of[k], y_of[j]
                            x_of[x_of == old] = new
                            y_of[y_of == old] = new
            yield pa.RecordBatch.from_arrays([pa.array(found_a, pa.int64()), pa.array(found_b, pa.int64())], names=["a", "b"])

    met = blocks(asked, "asked", "member").join(blocks(members, "member", "asked"), ["target", "asked_block", "member_block"])
    return met.select(*[f"asked_{c}" for c in parts], *[f"member_{c}" for c in parts]).mapInArrow(run, "a long, b long").distinct()


def near_duplicates(docs: DataFrame, forest: Forest = Forest()) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_shingles, component_id, kept, class_id, first.

    ``class_id`` is the smallest doc_id with the same shingle set, ``component_id`` the smallest
    one reachable over links, ``kept`` says that it is the document itself, ``first`` marks one row
    of every component: of the smallest doc_id, a null one last.  Documents without
    words (null, empty or blank text) have no set, link with nothing, and are kept and first.  Rows
    that repeat a doc_id are judged each by their own text; with the same text all are kept, one is
    first.  The ids of a component whose rows have none are null.  An empty table gives no rows;
    other columns are ignored."""
    return _judged(materialize(profiles(docs, forest, "doc_id"), "profiles"), forest).drop("row")


def distinct_documents(docs: DataFrame, forest: Forest = Forest()) -> DataFrame:
    """The rows of ``docs`` that are ``first`` in ``near_duplicates``, with the columns of ``docs``: one of
    every group of near-duplicates, so that of rows repeated in full one stays, and all rows
    without words.  Columns may have any names; an empty table stays empty."""
    # names of its own, so that none clashes
    named = docs.select("doc_id", "text", *[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(docs.columns)])
    others = [f"c{i}" for i, c in enumerate(docs.columns) if c not in ("doc_id", "text")]
    made = materialize(profiles(named, forest, "doc_id", *others), "profiles")
    gone = materialize(_judged(made, forest).where("not first").select("row"), "near-gone")
    kept = made.join(broadcast_if_small(gone), "row", "left_anti")
    return kept.select(*[F.col(c if c in ("doc_id", "text") else f"c{i}").alias(c) for i, c in enumerate(docs.columns)])


def _judged(made: DataFrame, forest: Forest) -> DataFrame:
    """``near_duplicates``' columns and row for the stored ``profiles``."""
    mark = ["n_shingles", "set_a", "set_b"]
    best = F.min(F.struct(F.col("doc_id").isNull().alias("nil"), "doc_id", "row"))
    classes = materialize(made.where("n_shingles > 0").groupBy(*mark).agg(best.alias("best"), F.count("*").alias("copies")).withColumn("rep", F.col("best.row")), "classes")
    heads = classes.select(F.col("rep").alias("row"))
    reps = made.select("row", "signature").join(broadcast_if_small(heads), "row", "left_semi").withColumnRenamed("row", "rep")
    regions = materialize(_orders(reps, forest), "regions")
    central = materialize(regions.groupBy("rep").agg(F.sum("weight").alias("weight")), "candidates")
    needed = central.select(F.col("rep").alias("row"))
    asked = made.select("row", "signature", "text").join(broadcast_if_small(needed), "row", "left_semi")
    signatures = materialize(asked.select(F.col("row").alias("rep"), "signature"), "signatures")
    sets = materialize(_shingle_sets(asked, forest), "sets")

    # the best of each share of a region, so that several central members are tried
    share = F.pmod(F.xxhash64("rep"), F.lit(forest.hubs))
    weighed = regions.select("region", "rep").join(central, "rep")
    hubs = weighed.groupBy("region", share.alias("share")).agg(F.max(F.struct("weight", (-F.col("rep")).alias("minus"))).alias("hub")).select("region", (-F.col("hub.minus")).alias("hub"))
    pair = lambda a, b: (F.least(a, b).alias("a"), F.greatest(a, b).alias("b"))
    beside = regions.where("before is not null").select(*pair("rep", "before"))
    # each step is written: plans stay small, and with them what the driver holds
    pairs = materialize(regions.join(hubs, "region").where("rep <> hub").select(*pair("rep", "hub")).unionByName(beside).distinct(), "first-pairs")
    alike = materialize(_alike(pairs, signatures, forest.floor()), "alike")
    links = materialize(_confirmed(alike, sets, forest.percent), "confirmed")

    # what is still apart
    label = components(links)
    sizes = label.groupBy("component").agg(F.count("*").alias("size"))
    label = label.join(sizes, "component").withColumnRenamed("node", "rep")
    frontier = regions.select("region", "rep").join(label, "rep", "left").withColumn("component", F.coalesce("component", "rep")).withColumn("size", F.coalesce("size", F.lit(1)))
    frontier = materialize(frontier, "frontier")
    links = links.unionByName(materialize(_against_large(frontier, sets, forest), "block-links"))
    frontier = frontier.where(F.col("size") <= forest.small).drop("size")
    sizes = frontier.groupBy("region", "component").agg(F.count("*").alias("n"))
    stats = sizes.groupBy("region").agg(F.sum("n").alias("total"), F.max(F.struct("n", (-F.col("component")).alias("minus"))).alias("top")).select("region", "total", (-F.col("top.minus")).alias("major"), (F.col("total") - F.col("top.n")).alias("apart")).where("apart > 0")
    open_rows = materialize(frontier.join(stats, "region").select("region", "rep", "component", (F.col("component") == F.col("major")).alias("of_major"), (F.col("apart") * F.col("total") > forest.crowd).alias("crowded")), "open")
    now, dense = open_rows.where("not crowded"), open_rows.where("crowded").withColumnRenamed("region", "target")
    minor = now.where("not of_major").select("region", F.col("rep").alias("p"), F.col("component").alias("pc"))
    other = now.select("region", F.col("rep").alias("q"), F.col("component").alias("qc"))
    met = minor.join(other, "region").where("pc <> qc").select(*pair("p", "q")).distinct()
    rest = materialize(met.join(pairs, ["a", "b"], "left_anti"), "rest-pairs")
    members = dense.select("target", "rep", "component")
    links = links.unionByName(materialize(_in_blocks(dense.where("not of_major").select(*members.columns), members, sets, forest), "dense-links"))
    alike = materialize(_alike(rest, signatures, forest.floor()), "alike")
    more = materialize(_confirmed(alike, sets, forest.percent), "confirmed")
    label = materialize(components(links.unionByName(more)), "components")

    # components by their first document; classes that stand alone need no row
    of_class = classes.join(label.withColumnRenamed("node", "rep"), "rep", "left").withColumn("component", F.coalesce("component", "rep"))
    of_class = materialize(of_class.where("copies > 1 or component <> rep").unionByName(of_class.where("copies = 1 and component = rep").join(label.where("node <> component").select("component").distinct(), "component", "left_semi")), "linked")
    top = of_class.groupBy("component").agg(F.min("best").alias("top"))
    known = of_class.join(top, "component").select(*mark, "copies", F.col("best.doc_id").alias("class_id"), F.col("top.doc_id").alias("component_id"), F.col("top.row").alias("first_row"))
    narrow = made.select("doc_id", "row", *mark)
    joined = join_hot(narrow.where("n_shingles > 0"), known, mark, "copies", made.count())
    alone = narrow.where("n_shingles = 0")
    for name, kind in joined.dtypes[len(narrow.columns) :]:
        alone = alone.withColumn(name, F.lit(None).cast(kind))
    linked = F.col("copies").isNotNull()
    return joined.unionByName(alone).select(
        "doc_id", "n_shingles", F.when(linked, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"),
        (~linked | F.col("doc_id").eqNullSafe(F.col("component_id"))).alias("kept"), F.when(linked, F.col("class_id")).otherwise(F.col("doc_id")).alias("class_id"),
        (~linked | (F.col("row") == F.col("first_row"))).alias("first"), "row",
    )
