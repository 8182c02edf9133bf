"""Rules as predictions on later time."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from eventrules.graph import TemporalGraph
from eventrules.operators.measures import rule_measures
from eventrules.operators.occurrence import minimal_occurrences
from eventrules.plans.matching import focus_occurrences
from eventrules.plans.pattern import Pattern


def split(graph: TemporalGraph, share: float = 0.75) -> tuple[TemporalGraph, TemporalGraph]:
    """The first ``share`` of the ticks, and the rest renumbered; no window crosses the border."""
    cut = int(graph.horizon.T * share)
    return graph.between(1, cut), graph.between(cut + 1, graph.horizon.T)


def predict(graph: TemporalGraph, rules: list[tuple[Pattern, Pattern, int]], focus: DataFrame | None = None) -> DataFrame:
    """(lhs_id, rhs_id, node, t1, deadline, t2): every antecedent occurrence, by when its consequent is
    due, and when it came (null if it did not, as a minimal window)."""
    spark = graph.edges.sparkSession
    patterns = {p.code: p for lhs, rhs, _ in rules for p in (lhs, rhs)}
    occ = focus_occurrences(graph, patterns, focus=focus)
    rows = spark.createDataFrame([(a.code, b.code, d) for a, b, d in rules], "lhs_id string, rhs_id string, delta int")
    starts = occ.join(F.broadcast(rows), F.col("pattern_id") == F.col("lhs_id")).select("lhs_id", "rhs_id", "node", F.col("t").alias("t1"), (F.col("t") + F.col("delta")).alias("deadline"))
    return starts.join(minimal_occurrences(occ, rows), ["lhs_id", "rhs_id", "node", "t1"], "left")


def prediction_rate(graph: TemporalGraph, rules: list[tuple[Pattern, Pattern, int]], n_candidates: int, focus: DataFrame | None = None) -> DataFrame:
    """Measures of training rules on a test graph; ``conf`` is the prediction rate."""
    spark = graph.edges.sparkSession
    patterns = {p.code: p for lhs, rhs, _ in rules for p in (lhs, rhs)}
    rows = spark.createDataFrame([(a.code, b.code, d) for a, b, d in rules], "lhs_id string, rhs_id string, delta int")
    return rule_measures(focus_occurrences(graph, patterns, focus=focus), rows, n_candidates, graph.horizon.T)


def rate_summary(measured: DataFrame) -> DataFrame:
    return measured.agg(F.avg("conf").alias("mean_rate"), F.max("conf").alias("best_rate"), F.count("*").alias("n_rules"))
