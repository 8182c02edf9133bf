"""Python functions for SQL users; the engine itself runs on built-in expressions."""

from __future__ import annotations

import json

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType

from eventrules.plans.lattice import spawn
from eventrules.plans.pattern import Pattern


@F.udtf(returnType="t: int")
class UnpackRun:
    """SELECT t FROM unpack_run(from, to): the ticks of a run."""

    def eval(self, t_from: int, t_to: int):
        if t_from is not None and t_to is not None:
            for t in range(t_from, t_to + 1):
                yield (t,)


@F.udtf(returnType="pattern: string, n_edges: int")
class Spawn:
    """SELECT * FROM spawn_event(pattern JSON, triples JSON): a pattern's one-edge extensions."""

    def eval(self, pattern: str, triples: str):
        for p in spawn(Pattern.from_json(pattern), [tuple(t) for t in json.loads(triples)]):
            yield p.to_json(), p.size


@F.pandas_udf(LongType())
def min_occ_count(lhs: pd.Series, rhs: pd.Series, delta: pd.Series) -> pd.Series:
    """Minimal windows from two arrays of ticks: a two-pointer walk, to check the window plan."""

    def count(a, b, d) -> int:
        a, b = sorted(a if a is not None else []), sorted(b if b is not None else [])
        i = n = 0
        last = None
        for t in b:
            while i < len(a) and a[i] <= t:
                last, i = a[i], i + 1
            if last is not None and t - last <= d:
                n += 1
            last = None
        return n

    return pd.Series([count(a, b, d) for a, b, d in zip(lhs, rhs, delta, strict=True)])


def register(spark: SparkSession) -> None:
    spark.udtf.register("unpack_run", UnpackRun)
    spark.udtf.register("spawn_event", Spawn)
    spark.udf.register("min_occ_count", min_occ_count)
