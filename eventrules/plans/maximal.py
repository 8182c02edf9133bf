"""Maximal rules and rankings."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from eventrules.plans.pattern import Pattern, refines

Rule = tuple[Pattern, Pattern]


def b_maximal(rules: Iterable[Rule], b: int) -> set[Rule]:
    """The rules that no other of them refines; sides beyond ``b`` edges do not take part."""
    pool = [r for r in rules if r[0].size <= b and r[1].size <= b]
    pool.sort(key=lambda r: -(r[0].size + r[1].size))
    kept: list[Rule] = []
    for lhs, rhs in pool:  # whatever dominates a rule is larger, and dominated by a kept one or kept
        if not any((big[0], big[1]) != (lhs, rhs) and refines(lhs, big[0]) and refines(rhs, big[1]) for big in kept):
            kept.append((lhs, rhs))
    return set(kept)


def drop_dominated(rules: DataFrame, pairs: DataFrame) -> DataFrame:
    """``rules`` (lhs_id, rhs_id, ..) without those that another refines; ``pairs`` (small_id, large_id)
    is the refinement relation of the patterns, reflexive."""
    other = rules.select(F.col("lhs_id").alias("l2"), F.col("rhs_id").alias("r2"))
    left = pairs.select(F.col("small_id").alias("lhs_id"), F.col("large_id").alias("l2"))
    right = pairs.select(F.col("small_id").alias("rhs_id"), F.col("large_id").alias("r2"))
    dominated = other.join(left, "l2").join(right, "r2").where("not (lhs_id = l2 and rhs_id = r2)").select("lhs_id", "rhs_id").distinct()
    return rules.join(dominated, ["lhs_id", "rhs_id"], "left_anti")


def top_rules(rules: DataFrame, k: int | None = None, frac: float | None = None, by: str = "conf") -> DataFrame:
    """The best ``k`` rules, or the best share ``frac`` of them; ties by support, then by ids."""
    order = [F.col(by).desc(), F.col("supp").desc(), F.col("lhs_id"), F.col("rhs_id")]
    if k is not None:
        return rules.orderBy(*order).limit(k)
    total = rules.count()
    return rules.orderBy(*order).limit(max(1, int(total * frac + 0.5)) if total else 0)


def top_per_lhs(rules: DataFrame, k: int) -> DataFrame:
    """The best ``k`` consequents of every antecedent."""
    order = Window.partitionBy("lhs_id").orderBy(F.col("conf").desc(), F.col("rhs_id"))
    return rules.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
