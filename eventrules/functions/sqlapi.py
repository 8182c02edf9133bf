"""Graph, occurrences and rules as SQL views, and measures as SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from eventrules.functions import udf
from eventrules.graph import TemporalGraph


def create_views(graph: TemporalGraph, occ: DataFrame | None = None, rules: DataFrame | None = None, prefix: str = "eg") -> None:
    spark = graph.edges.sparkSession
    graph.edges.createOrReplaceTempView(f"{prefix}_edges")
    if graph.nodes is not None:
        graph.nodes.createOrReplaceTempView(f"{prefix}_nodes")
    if occ is not None:
        occ.createOrReplaceTempView(f"{prefix}_occ")
    if rules is not None:
        rules.createOrReplaceTempView(f"{prefix}_rules")
    udf.register(spark)


def measures(spark: SparkSession, n_candidates: int, ticks: int, prefix: str = "eg") -> DataFrame:
    """The measures of the rules in the views, in SQL."""
    return spark.sql(f"""
        WITH sides AS (
            SELECT lhs_id, rhs_id, delta, node, t, 0 AS side FROM {prefix}_occ JOIN {prefix}_rules ON pattern_id = lhs_id
            UNION ALL
            SELECT lhs_id, rhs_id, delta, node, t, 1 AS side FROM {prefix}_occ JOIN {prefix}_rules ON pattern_id = rhs_id),
        line AS (
            SELECT *, lag(t) OVER w AS before_t, lag(side) OVER w AS before_side
            FROM sides WINDOW w AS (PARTITION BY lhs_id, rhs_id, node ORDER BY t, side)),
        counted AS (
            SELECT lhs_id, rhs_id, count_if(side = 1 AND before_side = 0 AND t - before_t <= delta) AS n_min, count_if(side = 0) AS n_lhs
            FROM line GROUP BY lhs_id, rhs_id)
        SELECT lhs_id, rhs_id, n_min, n_lhs, n_min / {float(n_candidates) * ticks!r}D AS supp, n_min / nullif(n_lhs, 0) AS conf FROM counted""")
