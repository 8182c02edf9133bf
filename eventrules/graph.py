"""Temporal graphs as DataFrames.

A graph is a table of labelled edges ``(src, src_label, elabel, dst, dst_label, t)`` and, where
needed, a table of nodes ``(node_id, label)``.  Labels of end points are stored on the edge: matching
then starts with a filter on one table, which column pruning and Parquet statistics serve, instead
of two joins.  Edges that exist at every tick are kept apart without a tick; matching gives them the ticks of what
they touch in a pattern (plans/matching.py).
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Node ids of several kinds share one LONG space: kind * 2^48 + key.
KIND_SHIFT = 1 << 48

EDGE_COLUMNS = ("src", "src_label", "elabel", "dst", "dst_label", "t")
STATIC_COLUMNS = EDGE_COLUMNS[:-1]


def node_id(kind: int, key: Column) -> Column:
    return F.lit(kind * KIND_SHIFT) + key.cast("long")


def node_key(node: Column) -> Column:
    return F.pmod(node, F.lit(KIND_SHIFT))


@dataclass(frozen=True)
class Horizon:
    """The window of ticks 1..T.  ``grain`` and ``origin`` say what a tick is; ``mode`` is
    'calendar' (every tick counts) or 'active' (only ticks that carry edges)."""

    T: int
    grain: str = "day"
    origin: str | None = None
    mode: str = "calendar"


@dataclass(frozen=True)
class TemporalGraph:
    edges: DataFrame
    horizon: Horizon
    static: DataFrame | None = None
    nodes: DataFrame | None = None

    @classmethod
    def from_parts(cls, nodes: DataFrame, edges: DataFrame, horizon: Horizon) -> TemporalGraph:
        """Labels the ends of ``edges(src, dst, elabel, t)`` from ``nodes(node_id, label)`` and makes
        the edges a set."""
        labels = nodes.select("node_id", "label")
        ends = edges.join(labels.select(F.col("node_id").alias("src"), F.col("label").alias("src_label")), "src").join(labels.select(F.col("node_id").alias("dst"), F.col("label").alias("dst_label")), "dst")
        return cls(ends.select(*EDGE_COLUMNS).dropDuplicates(), horizon, nodes=nodes)

    def snapshot(self, t: int) -> DataFrame:
        """The edges that exist at tick ``t``, static ones included."""
        now = self.edges.where(F.col("t") == t)
        return now if self.static is None else now.unionByName(self.static.withColumn("t", F.lit(t).cast("int")))

    def between(self, lo: int, hi: int, *, rebase: bool = True) -> TemporalGraph:
        """The graph of ticks lo..hi, renumbered from 1 unless ``rebase`` is off."""
        part = self.edges.where(F.col("t").between(lo, hi))
        if rebase and lo != 1:
            part = part.withColumn("t", (F.col("t") - (lo - 1)).cast("int"))
        return replace(self, edges=part, horizon=replace(self.horizon, T=hi - lo + 1 if rebase else hi))

    def with_edges(self, edges: DataFrame) -> TemporalGraph:
        return replace(self, edges=edges)

    def candidates_of(self, label: str) -> DataFrame:
        """Distinct nodes with ``label``: from the node table, else from the edges' ends."""
        if self.nodes is not None:
            return self.nodes.where(F.col("label") == label).select(F.col("node_id").alias("node")).distinct()
        ends = self.edges.select(F.col("src").alias("node"), F.col("src_label").alias("label")).unionByName(self.edges.select(F.col("dst").alias("node"), F.col("dst_label").alias("label")))
        return ends.where(F.col("label") == label).select("node").distinct()
