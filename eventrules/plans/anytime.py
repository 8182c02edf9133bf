"""What an interrupted run is worth: confidence mass of the rules known at a time, over that of the
complete answer."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from eventrules.operators.measures import confidence, support
from eventrules.operators.occurrence import minimal_occurrences
from eventrules.plans.miner import Outcome

LOG_SCHEMA = "elapsed_ms long, event string, lhs_id string, rhs_id string, n_min long, supp double, conf double"


def log_frame(spark: SparkSession, outcome: Outcome) -> DataFrame:
    rows = [(ms, what, r.lhs.code, r.rhs.code, r.n_min, r.supp, r.conf) for ms, what, r in outcome.log]
    return spark.createDataFrame(rows, LOG_SCHEMA)


def replay(occ: DataFrame, rules: DataFrame, n_candidates: int, ticks: int, sigma: float, theta: float, tick_ms: int) -> tuple[DataFrame, DataFrame]:
    """The log and the answer of rules that are counted as time goes by: after every tick, those that
    pass both thresholds on what has been seen are known.  ``n_lhs`` counts antecedents up to the tick,
    ``n_min`` windows that have ended by it.  The log is as ``log_frame`` gives it; a rule's measures
    in it are those of the whole time, as in the answer (lhs_id, rhs_id, conf)."""
    starts = occ.join(F.broadcast(rules), F.col("pattern_id") == F.col("lhs_id")).select("lhs_id", "rhs_id", "t", F.lit(1).alias("n_lhs"), F.lit(0).alias("n_min"))
    ends = minimal_occurrences(occ, rules).select("lhs_id", "rhs_id", F.col("t2").alias("t"), F.lit(0).alias("n_lhs"), F.lit(1).alias("n_min"))
    moved = starts.unionByName(ends).groupBy("lhs_id", "rhs_id", "t").agg(F.sum("n_lhs").alias("n_lhs"), F.sum("n_min").alias("n_min"))
    moved = moved.persist()  # one row per rule and tick; log and answer both read it
    line = Window.partitionBy("lhs_id", "rhs_id").orderBy("t")
    whole = Window.partitionBy("lhs_id", "rhs_id")
    upto = line.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    seen = moved.select("lhs_id", "rhs_id", "t", F.sum("n_min").over(upto).alias("n_min"), F.sum("n_lhs").over(upto).alias("n_lhs"))
    known = (support("n_min", n_candidates, ticks) >= sigma) & (confidence("n_min", "n_lhs") >= theta) & (F.col("n_min") > 0)
    known = seen.withColumn("known", F.coalesce(known, F.lit(False)))
    last = {n: F.max(n).over(whole).alias(n) for n in ("n_min", "n_lhs")}  # both only grow
    states = known.select("lhs_id", "rhs_id", "t", "known", F.coalesce(F.lag("known").over(line), F.lit(False)).alias("before"), F.lead("t").over(line).isNull().alias("ends"), *last.values())
    states = states.withColumn("supp", support("n_min", n_candidates, ticks)).withColumn("conf", confidence("n_min", "n_lhs"))
    log = states.where("known <> before").select((F.col("t").cast("long") * tick_ms).alias("elapsed_ms"), F.when(F.col("known"), "add").otherwise("drop").alias("event"), "lhs_id", "rhs_id", "n_min", "supp", "conf")
    return log, states.where("ends and known").select("lhs_id", "rhs_id", "conf")


def append(log: DataFrame, path: str) -> None:
    log.write.mode("append").parquet(path)


def quality_curve(log: DataFrame, final: DataFrame, raw: bool = False) -> DataFrame:
    """(elapsed_ms, quality): rules live at each moment that belong to the final set (all live ones
    with ``raw``).  A log has a row per change of the rule set, far fewer than data rows."""
    total = final.agg(F.sum("conf")).first()[0] or 0.0
    rows = log if raw else log.join(final.select("lhs_id", "rhs_id"), ["lhs_id", "rhs_id"], "left_semi")
    moved = rows.groupBy("elapsed_ms").agg(F.sum(F.when(F.col("event") == "add", F.col("conf")).otherwise(-F.col("conf"))).alias("moved"))
    upto = Window.orderBy("elapsed_ms").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return moved.select("elapsed_ms", (F.sum("moved").over(upto) / F.lit(total or 1.0)).alias("quality"))


def time_to_quality(curve: DataFrame, quality: float) -> DataFrame:
    """(elapsed_ms): the first moment with at least this quality, null if there is none."""
    return curve.agg(F.min(F.when(F.col("quality") >= quality, F.col("elapsed_ms"))).alias("elapsed_ms"))
