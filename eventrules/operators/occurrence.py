"""Focus occurrences, rule windows and minimal windows.

``occ``: (pattern_id, node, t), ``rules``: (lhs_id, rhs_id, delta).  A minimal window is an adjacent
(antecedent, consequent) pair in a node's merged time line, antecedents first on ties, no longer
than delta: a window with no antecedent after its start and no consequent before its end has no
smaller one inside, and any other has.  One sort replaces the theta join.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def tag_sides(occ: DataFrame, rules: DataFrame) -> DataFrame:
    """(lhs_id, rhs_id, delta, node, t, side): both sides of every rule, 0 before 1 on ties.

    ``rules`` is driver metadata, as many rows as rules are being looked at, hence the broadcast."""
    small = F.broadcast(rules)
    left = occ.join(small, F.col("pattern_id") == F.col("lhs_id")).select("lhs_id", "rhs_id", "delta", "node", "t", F.lit(0).alias("side"))
    right = occ.join(small, F.col("pattern_id") == F.col("rhs_id")).select("lhs_id", "rhs_id", "delta", "node", "t", F.lit(1).alias("side"))
    return left.unionByName(right)


def minimal_occurrences(occ: DataFrame, rules: DataFrame) -> DataFrame:
    """(lhs_id, rhs_id, node, t1, t2): inclusion-minimal windows of every rule and node."""
    line = Window.partitionBy("lhs_id", "rhs_id", "node").orderBy("t", "side")
    merged = tag_sides(occ, rules).withColumn("t1", F.lag("t").over(line)).withColumn("before", F.lag("side").over(line))
    return merged.where("side = 1 and before = 0 and t - t1 <= delta").select("lhs_id", "rhs_id", "node", "t1", F.col("t").alias("t2"))


def all_occurrences(occ: DataFrame, rules: DataFrame) -> DataFrame:
    """(lhs_id, rhs_id, node, t1, t2): every window that starts with an antecedent and ends, within
    delta, with a consequent at the same node.

    Ticks are bucketed by delta + 1, so that the join's keys bound the pairs that are tried."""
    small = F.broadcast(rules)
    left = occ.join(small, F.col("pattern_id") == F.col("lhs_id")).select("lhs_id", "rhs_id", "delta", "node", F.col("t").alias("t1"))
    right = occ.join(small, F.col("pattern_id") == F.col("rhs_id")).select("lhs_id", "rhs_id", "node", F.col("t").alias("t2"), F.expr("cast(t div (delta + 1) as bigint)").alias("bucket"))
    left = left.withColumn("bucket", F.explode(F.expr("array(cast(t1 div (delta + 1) as bigint), cast(t1 div (delta + 1) as bigint) + 1)")))
    met = left.join(right, ["lhs_id", "rhs_id", "node", "bucket"]).where("t2 between t1 and t1 + delta")
    return met.select("lhs_id", "rhs_id", "node", "t1", "t2")


def count_windows(occ: DataFrame, rules: DataFrame, counting: str = "minimal") -> DataFrame:
    """(lhs_id, rhs_id, n_min): windows per rule; rules without one do not appear."""
    windows = minimal_occurrences(occ, rules) if counting == "minimal" else all_occurrences(occ, rules)
    return windows.groupBy("lhs_id", "rhs_id").agg(F.count("*").alias("n_min"))


def occurs_at(occ: DataFrame) -> DataFrame:
    """(pattern_id, t): the ticks at which a pattern occurs."""
    return occ.select("pattern_id", "t").distinct()


def witnesses(occ: DataFrame, rules: DataFrame) -> DataFrame:
    """(lhs_id, rhs_id, node, n_windows, first_t, last_t): the entities that support a rule."""
    return minimal_occurrences(occ, rules).groupBy("lhs_id", "rhs_id", "node").agg(F.count("*").alias("n_windows"), F.min("t1").alias("first_t"), F.max("t2").alias("last_t"))


def to_words(occ: DataFrame) -> DataFrame:
    """(pattern_id, node, words map<int, long>): occurrence ticks as bits, 64 to a word."""
    bit = F.expr("shiftleft(1L, cast((t - 1) % 64 as int))")
    words = occ.groupBy("pattern_id", "node", F.expr("cast((t - 1) div 64 as int)").alias("w")).agg(F.bit_or(bit).alias("bits"))
    return words.groupBy("pattern_id", "node").agg(F.map_from_entries(F.collect_list(F.struct("w", "bits"))).alias("words"))


def minimal_from_arrays(ticks: DataFrame) -> DataFrame:
    """(.., n_min) from rows with arrays ``lhs`` and ``rhs`` of ticks and ``delta``: the merged line as
    one array walk, for occurrence stores that keep a node's ticks together."""
    return ticks.withColumn(
        "n_min",
        F.expr("""aggregate(array_sort(concat(transform(lhs, x -> struct(x as t, 0 as side)), transform(rhs, x -> struct(x as t, 1 as side)))),
            named_struct('last', cast(null as int), 'n', 0L),
            (a, s) -> named_struct('last', if(s.side = 0, cast(s.t as int), cast(null as int)),
                                   'n', a.n + if(s.side = 1 and a.last is not null and s.t - a.last <= delta, 1, 0)),
            a -> a.n)"""),
    )
