"""A traffic-like temporal graph of any size, from arithmetic alone: vehicles pass locations that
carry signs.  Every value is a function of its row's number, so any engine can make the same rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from eventrules.graph import EDGE_COLUMNS, STATIC_COLUMNS, Horizon, TemporalGraph

# Multipliers of the seeded mix.
_PRIME, _A, _C = 2_147_483_647, 48_271, 11


def scramble(x: Column, salt: int) -> Column:
    """A reproducible number below 2^31 - 1 from ``x``: two rounds of a multiplicative mix."""
    one = F.pmod(x * _A + F.lit(salt * 7919 + _C), F.lit(_PRIME))
    return F.pmod(one * _A + F.floor(one / 127).cast("long") + F.lit(salt), F.lit(_PRIME))


def traffic(spark: SparkSession, n_nodes: int, n_edges: int, ticks: int, persistence: int = 1, seed: int = 1) -> TemporalGraph:
    """``n_edges`` vehicle-location edges at each of ``ticks`` snapshots, which last ``persistence``
    ticks.  A tenth of the nodes are locations of four classes, a hundredth signs; each location has
    one sign, for good."""
    rows = spark.range(n_edges * ticks).select((F.col("id") % n_edges).alias("e"), F.floor(F.col("id") / n_edges).alias("tick"))
    block = F.floor(F.col("tick") / persistence)
    return _graph(rows.select((F.col("tick") + 1).cast("int").alias("t"), (F.col("e") + block * n_edges).alias("x")), n_nodes, ticks, seed)


def traffic_of(passages: DataFrame, n_nodes: int, ticks: int, persistence: int = 1, seed: int = 1) -> TemporalGraph:
    """The same graph over given rows: each ``x`` (a number of its own, from 0) of ``passages(x, t)`` is a
    vehicle-location edge that begins at tick ``t`` and lasts ``persistence`` ticks, up to the last of
    all.  Rows without x or t make no edge."""
    began = passages.select("x", F.col("t").cast("int").alias("t")).where("x is not null and t is not null")
    lasting = began.select(F.explode(F.sequence("t", F.col("t") + (persistence - 1))).alias("t"), F.col("x").cast("long").alias("x"))
    return _graph(lasting.where(F.col("t").between(1, ticks)), n_nodes, ticks, seed)


def _graph(mixed: DataFrame, n_nodes: int, ticks: int, seed: int) -> TemporalGraph:
    """The graph whose edges at ``t`` are made from the numbers ``x`` of ``mixed(t, x)``."""
    spark = mixed.sparkSession
    locations, signs = max(4, n_nodes // 10), max(2, n_nodes // 100)
    vehicles = max(1, n_nodes - locations - signs)
    vehicle, place = F.pmod(scramble(F.col("x"), seed), F.lit(vehicles)), F.pmod(scramble(F.col("x"), seed + 1), F.lit(locations))
    kind = F.when(F.pmod(scramble(F.col("x"), seed + 2), F.lit(4)) == 0, "stop").otherwise("pass")
    edges = mixed.select(vehicle.alias("src"), F.lit("vehicle").alias("src_label"), kind.alias("elabel"), (place + vehicles).alias("dst"), F.concat(F.lit("location:"), (place % 4).cast("string")).alias("dst_label"), "t").dropDuplicates()
    static = spark.range(locations).select((F.col("id") + vehicles).alias("src"), F.concat(F.lit("location:"), (F.col("id") % 4).cast("string")).alias("src_label"), F.lit("has").alias("elabel"), (F.pmod(scramble(F.col("id"), seed + 3), F.lit(signs)) + vehicles + locations).alias("dst"), F.lit("sign").alias("dst_label"))
    return TemporalGraph(edges.select(*EDGE_COLUMNS), Horizon(ticks, "tick"), static.select(*STATIC_COLUMNS))


def density(graph: TemporalGraph) -> DataFrame:
    """(t, n_edges): the size of every snapshot."""
    return graph.edges.groupBy("t").agg(F.count("*").alias("n_edges"))
