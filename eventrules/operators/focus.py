"""Which entities a problem is about."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from eventrules.graph import TemporalGraph


@dataclass(frozen=True)
class Focus:
    """Entities with ``label``, those that meet ``where`` (over a table with a ``node`` column), and of
    them ``limit`` in the order of a seeded MD5, which repeats on every run and in any SQL engine."""

    label: str
    limit: int | None = None
    seed: int = 0

    def resolve(self, graph: TemporalGraph, table: DataFrame | None = None, where: Column | None = None) -> DataFrame:
        nodes = graph.candidates_of(self.label)
        if table is not None:
            chosen = table if where is None else table.where(where)
            nodes = nodes.join(chosen.select("node").distinct(), "node", "left_semi")
        if self.limit is not None:
            nodes = nodes.orderBy(F.md5(F.concat(F.lit(f"{self.seed}:"), F.col("node").cast("string")).cast("binary")), "node").limit(self.limit)
        return nodes


def approx_support(occ: DataFrame, n_candidates: int, ticks: int, share: float, seed: int = 0) -> DataFrame:
    """(pattern_id, supp, error): support from a hashed share of the focus nodes, with the standard
    error of a node sample."""
    cut = int(share * 1_000_003)
    part = occ.where(F.pmod(F.xxhash64("node", F.lit(seed)), F.lit(1_000_003)) < cut)
    per_node = part.groupBy("pattern_id", "node").agg(F.count("*").alias("n"))
    size = max(1.0, n_candidates * share)
    return per_node.groupBy("pattern_id").agg((F.sum("n") / F.lit(size * ticks)).alias("supp"), (F.sqrt(F.greatest(F.sum(F.col("n") * F.col("n")) / size - F.pow(F.sum("n") / size, F.lit(2)), F.lit(0.0)) / size) / ticks).alias("error"))
