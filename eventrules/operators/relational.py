"""Relational building blocks around the methods, each a thin composition of DataFrame operators."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


# -- projection and filters ------------------------------------------------------------------------
def label_nodes(nodes: DataFrame, rules: list[tuple[str, Column]], default: str) -> DataFrame:
    """A label per node: the first rule whose condition holds."""
    label = F.lit(default)
    for name, condition in reversed(rules):
        label = F.when(condition, F.lit(name)).otherwise(label)
    return nodes.withColumn("label", label)


def tick_range(edges: DataFrame, lo: int, hi: int) -> DataFrame:
    return edges.where(F.col("t").between(lo, hi))


def threshold(rules: DataFrame, sigma: float, theta: float) -> DataFrame:
    return rules.where((F.col("supp") >= sigma) & (F.col("conf") >= theta))


# -- joins ------------------------------------------------------------------------------------------
def join_at_tick(left: DataFrame, right: DataFrame, strategy: str | None = None) -> DataFrame:
    """Equal node and tick; ``strategy``: a join hint such as 'merge' or 'shuffle_hash'."""
    return left.join(right.hint(strategy) if strategy else right, ["node", "t"])


def keep_supported(candidates: DataFrame, alive: DataFrame, keys: list[str]) -> DataFrame:
    return candidates.join(alive, keys, "left_semi")


def drop_included(windows: DataFrame, inner: DataFrame) -> DataFrame:
    """Windows that hold none of ``inner`` (node, i1, i2)."""
    return windows.join(inner, (windows["node"] == inner["node"]) & (F.col("i1") >= F.col("t1")) & (F.col("i2") <= F.col("t2")), "left_anti")


def within_delta(left: DataFrame, right: DataFrame, delta: int) -> DataFrame:
    """(node, t1, t2) with t2 in [t1, t1 + delta], by buckets of delta + 1 ticks."""
    size = delta + 1
    left = left.select("node", F.col("t").alias("t1")).withColumn("bucket", F.explode(F.expr(f"array(cast(t1 div {size} as bigint), cast(t1 div {size} as bigint) + 1)")))
    right = right.select("node", F.col("t").alias("t2"), F.expr(f"cast(t div {size} as bigint)").alias("bucket"))
    return left.join(right, ["node", "bucket"]).where(F.col("t2").between(F.col("t1"), F.col("t1") + delta)).drop("bucket")


def windows_in(outer: DataFrame, inner: DataFrame) -> DataFrame:
    """(node, t1, t2, i1, i2): windows of ``inner`` inside those of ``outer``."""
    inner = inner.select("node", F.col("t1").alias("i1"), F.col("t2").alias("i2"))
    return outer.join(inner, "node").where("i1 >= t1 and i2 <= t2")


def latest_before(left: DataFrame, right: DataFrame, keys: list[str]) -> DataFrame:
    """As-of join: every row of ``right`` with the latest tick ``lhs_t`` of ``left`` up to its own."""
    both = left.select(*keys, "t", F.lit(0).alias("side")).unionByName(right.select(*keys, "t", F.lit(1).alias("side")))
    line = Window.partitionBy(*keys).orderBy("t", "side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn("lhs_t", F.last(F.when(F.col("side") == 0, F.col("t")), ignorenulls=True).over(line)).where("side = 1").drop("side")


def pair_events(events: DataFrame) -> DataFrame:
    """Ordered pairs of distinct events, from a table of patterns (driver metadata in size)."""
    small = F.broadcast(events.select(F.col("pattern_id").alias("rhs_id")))
    return events.select(F.col("pattern_id").alias("lhs_id")).join(small, F.col("lhs_id") != F.col("rhs_id"))


def with_zero_support(patterns: DataFrame, counts: DataFrame) -> DataFrame:
    return patterns.join(counts, "pattern_id", "left").na.fill(0)


def diff_rules(one: DataFrame, two: DataFrame) -> DataFrame:
    """(lhs_id, rhs_id, n_one, n_two) where two rule sets differ; empty when they agree."""
    a = one.select("lhs_id", "rhs_id", F.col("n_min").alias("n_one"))
    b = two.select("lhs_id", "rhs_id", F.col("n_min").alias("n_two"))
    return a.join(b, ["lhs_id", "rhs_id"], "full_outer").where("not (n_one <=> n_two)")


def co_item_pairs(edges: DataFrame) -> DataFrame:
    """(t, a, b): pairs of sources, a < b, with a common target in a tick."""
    ends = edges.select("src", "dst", "t").distinct()
    return ends.select(F.col("src").alias("a"), "dst", "t").join(ends.select(F.col("src").alias("b"), "dst", "t"), ["dst", "t"]).where("a < b").select("t", "a", "b").distinct()


# -- aggregation ------------------------------------------------------------------------------------
def collect_ticks(occ: DataFrame) -> DataFrame:
    return occ.groupBy("pattern_id", "node").agg(F.sort_array(F.collect_set("t")).alias("ticks"))


def active_ticks(edges: DataFrame) -> DataFrame:
    return edges.agg(F.count_distinct("t").alias("n_ticks"))


def support_report(occ: DataFrame, bucket: int, how: str = "cube") -> DataFrame:
    """(pattern_id, bucket, grouping, n_occ, n_nodes) over patterns, spans of ticks, and both."""
    rows = occ.withColumn("bucket", F.expr(f"cast((t - 1) div {bucket} as int)"))
    grouped = rows.cube("pattern_id", "bucket") if how == "cube" else rows.rollup("pattern_id", "bucket")
    return grouped.agg(F.grouping_id().cast("int").alias("grouping"), F.count("*").alias("n_occ"), F.count_distinct("node").alias("n_nodes"))


def rule_matrix(rules: DataFrame, value: str, columns: list[str]) -> DataFrame:
    return rules.groupBy("lhs_id").pivot("rhs_id", columns).agg(F.first(value))


def long_form(wide: DataFrame, keys: list[str], values: list[str]) -> DataFrame:
    """(keys, measure, value) from one column per measure."""
    return wide.unpivot(keys, values, "measure", "value")


# -- windows ----------------------------------------------------------------------------------------
def rhs_within(occ: DataFrame, rhs: str, delta: int) -> DataFrame:
    """Every occurrence with the number of ``rhs`` occurrences of its node in the next ``delta`` ticks."""
    frame = Window.partitionBy("node").orderBy("t").rangeBetween(0, delta)
    return occ.withColumn("n_rhs", F.count(F.when(F.col("pattern_id") == rhs, 1)).over(frame))


# -- sets -------------------------------------------------------------------------------------------
def common_focus(one: DataFrame, two: DataFrame) -> DataFrame:
    return one.select("node", "t").intersect(two.select("node", "t"))


def subset_violations(child: DataFrame, parent: DataFrame) -> DataFrame:
    """Occurrences of a refinement that what it refines lacks; there must be none."""
    return child.select("node", "t").exceptAll(parent.select("node", "t"))


def sample_nodes(nodes: DataFrame, share: float, seed: int = 0) -> DataFrame:
    return nodes.where(F.pmod(F.xxhash64("node", F.lit(seed)), F.lit(1_000_003)) < int(share * 1_000_003))
