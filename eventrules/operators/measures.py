"""Support and confidence: integer counts, divided once at the end."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from eventrules.operators.occurrence import count_windows


def support(n: Column | str, n_candidates: int, ticks: int) -> Column:
    """Occurrences over candidates times ticks."""
    n = F.col(n) if isinstance(n, str) else n
    return n / F.lit(float(n_candidates) * ticks) if n_candidates and ticks else F.lit(None).cast("double")


def confidence(n_min: Column | str, n_lhs: Column | str) -> Column:
    """Windows over antecedent occurrences; null without an antecedent."""
    n_min, n_lhs = (F.col(x) if isinstance(x, str) else x for x in (n_min, n_lhs))
    return n_min / F.nullif(n_lhs, F.lit(0))


def event_counts(occ: DataFrame) -> DataFrame:
    return occ.groupBy("pattern_id").agg(F.count("*").alias("n_occ"))


def event_support(occ: DataFrame, n_candidates: int, ticks: int) -> DataFrame:
    return event_counts(occ).withColumn("supp", support("n_occ", n_candidates, ticks))


def rule_measures(occ: DataFrame, rules: DataFrame, n_candidates: int, ticks: int, counting: str = "minimal") -> DataFrame:
    """(lhs_id, rhs_id, delta, n_min, n_lhs, n_rhs, supp, conf) for every given rule."""
    counts = event_counts(occ)
    windows = count_windows(occ, rules, counting)
    out = (
        rules.join(windows, ["lhs_id", "rhs_id"], "left")
        .join(counts.select(F.col("pattern_id").alias("lhs_id"), F.col("n_occ").alias("n_lhs")), "lhs_id", "left")
        .join(counts.select(F.col("pattern_id").alias("rhs_id"), F.col("n_occ").alias("n_rhs")), "rhs_id", "left")
        .na.fill(0, ["n_min", "n_lhs", "n_rhs"])
    )
    return out.select("lhs_id", "rhs_id", "delta", "n_min", "n_lhs", "n_rhs", support("n_min", n_candidates, ticks).alias("supp"), confidence("n_min", "n_lhs").alias("conf"))


def upper_bound(occ: DataFrame, rules: DataFrame) -> DataFrame:
    """(lhs_id, rhs_id, most): a node's windows pair each occurrence of either side at most once, so
    the sum over nodes of the smaller count bounds n_min, without a sort."""
    per_node = occ.groupBy("pattern_id", "node").agg(F.count("*").alias("n"))
    small = F.broadcast(rules.select("lhs_id", "rhs_id"))
    left = per_node.join(small, F.col("pattern_id") == F.col("lhs_id")).select("lhs_id", "rhs_id", "node", F.col("n").alias("a"))
    right = per_node.join(small, F.col("pattern_id") == F.col("rhs_id")).select("lhs_id", "rhs_id", "node", F.col("n").alias("b"))
    return left.join(right, ["lhs_id", "rhs_id", "node"]).groupBy("lhs_id", "rhs_id").agg(F.sum(F.least("a", "b")).alias("most"))


def multi_focus_support(parts: list[tuple[DataFrame, DataFrame, float, int]], ticks: int) -> DataFrame:
    """(rule_id, n_weighted, supp, conf) of rules with several foci.

    ``parts``: per focus its occurrences, its rules (with ``rule_id``), its weight and its number of
    candidates.  Windows, antecedents and the normaliser are weighted alike."""
    total = sum(w * n for _, _, w, n in parts) * ticks
    rows = None
    for occ, rules, weight, _ in parts:
        n = rules.join(count_windows(occ, rules.select("lhs_id", "rhs_id", "delta")), ["lhs_id", "rhs_id"], "left")
        n = n.join(event_counts(occ).select(F.col("pattern_id").alias("lhs_id"), F.col("n_occ").alias("n_lhs")), "lhs_id", "left")
        n = n.select("rule_id", (F.coalesce("n_min", F.lit(0)) * F.lit(weight)).alias("n"), (F.coalesce("n_lhs", F.lit(0)) * F.lit(weight)).alias("l"))
        rows = n if rows is None else rows.unionByName(n)
    summed = rows.groupBy("rule_id").agg(F.sum("n").alias("n_weighted"), F.sum("l").alias("lhs_weighted"))
    return summed.select("rule_id", "n_weighted", (F.col("n_weighted") / F.lit(float(total))).alias("supp"), confidence("n_weighted", "lhs_weighted").alias("conf"))
