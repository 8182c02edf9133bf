"""Reading edge lists, writing rules and occurrences, and the shared scratch folder."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EDGE_SCHEMA = "src long, dst long, elabel string, t int"
NODE_SCHEMA = "node_id long, label string"

_LOCAL: dict[str, str] = {}


def scratch_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``, which all executors share; a local folder only where it is unset and
    the executors are threads of the driver."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    master = spark.sparkContext.master
    if master != "local" and not master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    return _LOCAL.setdefault("dir", tempfile.mkdtemp(prefix="eventrules-"))


def load(spark: SparkSession, directory: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{directory}/{name}.parquet")


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", **options: str) -> DataFrame:
    """Edge lists (src, dst, elabel, t) from csv, json, orc or parquet, as a set."""
    reader = spark.read.format(fmt).options(**options)
    if fmt == "csv":
        reader = reader.option("header", options.get("header", "true"))
    return reader.schema(EDGE_SCHEMA).load(path).dropDuplicates()


def read_nodes(spark: SparkSession, path: str, fmt: str = "parquet", **options: str) -> DataFrame:
    reader = spark.read.format(fmt).options(**options)
    if fmt == "csv":
        reader = reader.option("header", options.get("header", "true"))
    return reader.schema(NODE_SCHEMA).load(path).dropDuplicates(["node_id"])


def write_edges(edges: DataFrame, path: str, ticks_per_file: int = 64, mode: str = "overwrite") -> None:
    """Edges by tick bucket, sorted for row-group statistics on label and source."""
    bucket = F.expr(f"cast((t - 1) div {ticks_per_file} as int)")
    edges.withColumn("t_bucket", bucket).repartition("t_bucket", "elabel").sortWithinPartitions("elabel", "src").write.mode(mode).partitionBy("t_bucket").parquet(path)


def write_rules(rules: DataFrame, path: str, mode: str = "overwrite") -> None:
    rules.write.mode(mode).parquet(path)


def write_occ(occ: DataFrame, path: str, mode: str = "append") -> None:
    occ.write.mode(mode).partitionBy("pattern_id").parquet(path)


def pin(df: DataFrame, *keys: str) -> DataFrame:
    """Partitions by ``keys`` once and keeps the result for several readers, on disk."""
    from pyspark import StorageLevel

    return df.repartition(*keys).persist(StorageLevel.DISK_ONLY)
