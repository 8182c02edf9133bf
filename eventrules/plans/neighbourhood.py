"""The part of a graph that patterns around a few focus nodes can see.

A tree pattern of b edges reaches at most b steps from its focus, all in one tick, so matching on the
edges found by b expanding semi-joins gives the same focus occurrences as on the whole graph.  That
turns a scan of everything, repeated for every batch of patterns, into one extraction.  It is not
exact for patterns with cycles: dual simulation may need witnesses further out."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from eventrules.graph import TemporalGraph


def around(graph: TemporalGraph, focus: DataFrame, hops: int) -> TemporalGraph:
    """Edges within ``hops`` steps of the focus nodes (column ``node``), tick by tick; static edges
    count at every tick and are kept where they touch a node that was reached."""
    if hops < 1:
        raise ValueError("hops must be at least 1")
    edges, static = graph.edges, graph.static
    # (node, t) pairs reached; a null tick stands for every tick
    reached = focus.select("node").distinct().withColumn("t", F.lit(None).cast("int"))
    found = lasting = None
    for _ in range(hops):
        at_tick = reached.where("t is not null").distinct()
        always = reached.where("t is null").select("node").distinct()
        parts = []
        for end in ("src", "dst"):
            parts.append(edges.join(always, F.col(end) == F.col("node"), "left_semi"))
            parts.append(edges.join(at_tick.select(F.col("node").alias("n"), F.col("t").alias("u")), (F.col(end) == F.col("n")) & (F.col("t") == F.col("u")), "left_semi"))
        found = parts[0]
        for p in parts[1:]:
            found = found.unionByName(p)
        found = found.dropDuplicates()
        more = found.select(F.explode(F.array("src", "dst")).alias("node"), "t")
        if static is not None:
            seen = reached.select("node").distinct()
            lasting = static.join(seen, F.col("src") == F.col("node"), "left_semi").unionByName(static.join(seen, F.col("dst") == F.col("node"), "left_semi")).dropDuplicates()
            ends = lasting.select("src", "dst").join(reached.withColumnRenamed("node", "from"), (F.col("src") == F.col("from")) | (F.col("dst") == F.col("from")))
            more = more.unionByName(ends.select(F.explode(F.array("src", "dst")).alias("node"), "t"))
        reached = reached.unionByName(more).distinct()
    return replace(graph, edges=found, static=lasting)
