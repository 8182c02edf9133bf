"""Runs and words: edges that persist over ticks in one row instead of one row a tick."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

WORD = 64


def to_runs(edges: DataFrame) -> DataFrame:
    """Maximal runs of consecutive ticks: ``t`` becomes (t_from, t_to)."""
    keys = [c for c in edges.columns if c != "t"]
    line = Window.partitionBy(*keys).orderBy("t")
    islands = edges.dropDuplicates().withColumn("island", F.col("t") - F.row_number().over(line))
    return islands.groupBy(*keys, "island").agg(F.min("t").alias("t_from"), F.max("t").alias("t_to")).drop("island")


def from_runs(runs: DataFrame) -> DataFrame:
    return runs.withColumn("t", F.explode(F.sequence("t_from", "t_to"))).drop("t_from", "t_to")


def to_words(edges: DataFrame) -> DataFrame:
    """64 ticks a row: ``t`` becomes word number ``w`` and the long ``bits``."""
    keys = [c for c in edges.columns if c != "t"]
    return edges.groupBy(*keys, F.expr(f"cast((t - 1) div {WORD} as int)").alias("w")).agg(F.bit_or(F.expr(f"shiftleft(1L, cast((t - 1) % {WORD} as int))")).alias("bits"))


def from_words(words: DataFrame) -> DataFrame:
    bit = F.explode(F.expr(f"filter(sequence(0, {WORD - 1}), i -> getbit(bits, i) = 1)"))
    return words.withColumn("bit", bit).withColumn("t", (F.col("w") * WORD + F.col("bit") + 1).cast("int")).drop("w", "bits", "bit")


def static_words(static: DataFrame, ticks: int) -> DataFrame:
    """Static edges as words: all ones, the last word cut at the horizon."""
    words = (ticks + WORD - 1) // WORD
    rest = ticks - (words - 1) * WORD
    full, last = -1, (1 << rest) - 1 if rest < WORD else -1
    return static.withColumn("w", F.explode(F.sequence(F.lit(0), F.lit(words - 1)))).withColumn("bits", F.when(F.col("w") == words - 1, F.lit(last)).otherwise(F.lit(full)).cast("long"))


def merge_runs(runs: DataFrame, keys: list[str]) -> DataFrame:
    """Union of overlapping or adjacent runs per key."""
    line = Window.partitionBy(*keys).orderBy("t_from", "t_to")
    reach = F.max("t_to").over(line.rowsBetween(Window.unboundedPreceding, -1))
    opened = F.when(reach.isNull() | (F.col("t_from") > reach + 1), 1).otherwise(0)
    grouped = runs.select(*keys, "t_from", "t_to").withColumn("opened", opened).withColumn("island", F.sum("opened").over(line))
    return grouped.groupBy(*keys, "island").agg(F.min("t_from").alias("t_from"), F.max("t_to").alias("t_to")).drop("island")


def overlap_runs(left: DataFrame, right: DataFrame, keys: list[str]) -> DataFrame:
    """Intersections of the runs of both sides that share ``keys``; other columns of ``left`` stay."""
    other = right.select(*keys, F.col("t_from").alias("o_from"), F.col("t_to").alias("o_to"))
    met = left.join(other, keys).where("t_from <= o_to and o_from <= t_to")
    return met.withColumn("t_from", F.greatest("t_from", "o_from")).withColumn("t_to", F.least("t_to", "o_to")).drop("o_from", "o_to")
