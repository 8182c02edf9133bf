"""Given rules, kept up to date over a stream of events.

Ticks are tumbling windows of event time.  A rule's state per focus is the last unmatched antecedent
tick and two counters.  Ticks are settled only when the watermark has closed them, so that an
antecedent and a consequent of one tick come in the right order however they arrive.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from eventrules.functions.clock import tick


def replay(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    """A folder of Parquet files as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def tick_edges(events: DataFrame, origin: str, grain: str = "day", lateness: str = "1 day") -> DataFrame:
    """(node, elabel, item, t, ts) with a watermark: an edge once per tick however often it comes."""
    ts = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", lateness)
    return ts.select(F.col("user_id").alias("node"), F.col("event_type").alias("elabel"), F.get_json_object("props", "$.k").cast("int").alias("item"), tick(F.col("ts"), grain, origin).alias("t"), "ts")


def focus_events(edges: DataFrame, lhs: str, rhs: str) -> DataFrame:
    """(node, t, side, ts) of a rule whose sides are single edges with these labels."""
    return edges.where(F.col("elabel").isin(lhs, rhs)).select("node", "t", F.when(F.col("elabel") == lhs, 0).otherwise(1).alias("side"), "ts")


#: ``waiting``: open ticks as 2 * t + side
STATE = "last int, n_min long, n_lhs long, settled long, waiting array<long>"


def _settle(last: int | None, ticks: list[tuple[int, int]], delta: int) -> tuple[int | None, int, int]:
    """Walks (t, side) in order: the unmatched antecedent, windows and antecedents counted."""
    n_min = n_lhs = 0
    for t, side in sorted(set(ticks)):
        if side == 0:
            last, n_lhs = t, n_lhs + 1
        else:
            if last is not None and t - last <= delta:
                n_min += 1
            last = None
    return last, n_min, n_lhs


def rule_counters(events: DataFrame, delta: int, tick_ms: int, origin_ms: int) -> DataFrame:
    """(node, n_min, n_lhs): running counters per focus of ``focus_events`` rows.

    A node's rows wait until the watermark has passed their tick; each update settles what has
    closed.  State per node: the waiting ticks of the open window, a last tick and two counters."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last, n_min, n_lhs, settled, waiting = state.get if state.exists else (None, 0, 0, 0, [])
        pending = {(int(w) // 2, int(w) % 2) for w in waiting}
        for frame in frames:
            pending |= {(int(t), int(s)) for t, s in zip(frame.t, frame.side, strict=True) if int(t) > settled}
        mark = state.getCurrentWatermarkMs()
        closed = max(settled, (mark - origin_ms) // tick_ms if mark > 0 else 0)
        ready = [x for x in pending if x[0] <= closed]
        last, more_min, more_lhs = _settle(last, ready, delta)
        pending -= set(ready)
        n_min, n_lhs = n_min + more_min, n_lhs + more_lhs
        state.update((last, n_min, n_lhs, int(closed), sorted(2 * t + s for t, s in pending)))
        if pending:
            state.setTimeoutTimestamp(max(origin_ms + (min(t for t, _ in pending) + 1) * tick_ms, mark + 1))
        if ready:
            yield pd.DataFrame({"node": [key[0]], "n_min": [n_min], "n_lhs": [n_lhs]})

    return events.groupBy("node").applyInPandasWithState(update, "node long, n_min long, n_lhs long", STATE, "update", GroupStateTimeout.EventTimeTimeout)


def batch_upsert(counters: DataFrame, path: str, name: str = "rule_counters"):
    """A query that settles every micro-batch into ``path``: the newest row of a node wins by its count."""

    def write(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number)).write.mode("append").parquet(path)

    return counters.writeStream.outputMode("update").queryName(name).foreachBatch(write)


def latest(spark: SparkSession, path: str) -> DataFrame:
    """(node, n_min, n_lhs): the last state written by ``batch_upsert``."""
    rows = spark.read.parquet(path)
    return rows.groupBy("node").agg(F.max(F.struct("batch", "n_min", "n_lhs")).alias("x")).select("node", "x.n_min", "x.n_lhs")


def alerts(lhs: DataFrame, rhs: DataFrame, delta: int, lateness: str = "1 day", missed: bool = False) -> DataFrame:
    """Stream-stream join of antecedents and consequents within delta ticks of days; with ``missed``
    antecedents whose deadline passes without one come out with a null t2.  Both carry a watermark."""
    left = lhs.select(F.col("node").alias("l_node"), F.col("t").alias("t1"), F.col("ts").alias("l_ts"))
    right = rhs.select(F.col("node").alias("r_node"), F.col("t").alias("t2"), F.col("ts").alias("r_ts"))
    near = F.expr(f"l_node = r_node and t2 between t1 and t1 + {delta} and r_ts >= l_ts - interval 1 day and r_ts <= l_ts + interval {delta + 1} days")
    return left.join(right, near, "leftOuter" if missed else "inner").select(F.col("l_node").alias("node"), "t1", (F.col("t1") + delta).alias("deadline"), "t2")


def tumbling_counts(events: DataFrame, size: str, slide: str | None = None) -> DataFrame:
    """(start, event_type, n) per tumbling or sliding window."""
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def session_counts(events: DataFrame, gap: str) -> DataFrame:
    """(user_id, start, end, n): bursts of activity of one user."""
    return events.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def dedup(edges: DataFrame, keys: Iterable[str] = ("node", "elabel", "item", "t")) -> DataFrame:
    return edges.dropDuplicatesWithinWatermark(list(keys))


def to_table(df: DataFrame, path: str, checkpoint: str, mode: str = "append"):
    return df.writeStream.outputMode(mode).format("parquet").option("path", path).option("checkpointLocation", checkpoint)


def match_per_tick(edges: DataFrame, patterns: dict, horizon, sink) -> object:
    """Multi-edge events over a stream of labelled edges: each micro-batch's ticks are matched as a
    batch; ``sink(occ, number)`` takes what is found."""
    from eventrules.graph import TemporalGraph
    from eventrules.plans.matching import focus_occurrences

    def each(batch: DataFrame, number: int) -> None:
        sink(focus_occurrences(TemporalGraph(batch, horizon), patterns), number)

    return edges.writeStream.foreachBatch(each)
