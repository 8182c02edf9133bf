"""A Python data source for edge lists in a plain text form: ``src dst label t`` per line, with
``t`` a tick or a run ``from-to``; lines that begin with # are comments.

Use: spark.dataSource.register(EdgeListSource); spark.read.format("edgelist").load(path).  Files are
listed and opened through Spark's own readers' paths only where they are local or mounted; on an
object store use ``read_text`` below, which lets Spark read the lines."""

from __future__ import annotations

import glob
import os
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class _File(InputPartition):
    def __init__(self, path: str):
        self.path = path


class EdgeListReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[InputPartition]:
        names = sorted(glob.glob(os.path.join(self.path, "*"))) if os.path.isdir(self.path) else [self.path]
        return [_File(n) for n in names if not os.path.basename(n).startswith(("_", "."))]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        with open(partition.path, encoding="utf-8") as lines:
            for line in lines:
                if line.strip() and not line.startswith("#"):
                    src, dst, label, ticks = line.split()
                    first, _, last = ticks.partition("-")
                    for t in range(int(first), int(last or first) + 1):
                        yield int(src), int(dst), label, t


class EdgeListSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "edgelist"

    def schema(self) -> str:
        return "src long, dst long, elabel string, t int"

    def reader(self, schema) -> EdgeListReader:
        return EdgeListReader(self.options["path"])


def read_text(spark: SparkSession, path: str) -> DataFrame:
    """The same form through Spark's text reader, from any store."""
    parts = spark.read.text(path).where("length(trim(value)) > 0 and value not like '#%'").select(F.split(F.trim("value"), r"\s+").alias("p"))
    ticks = F.split(F.col("p")[3], "-")
    run = F.sequence(ticks[0].cast("int"), F.coalesce(F.try_element_at(ticks, F.lit(2)), ticks[0]).cast("int"))
    return parts.select(F.col("p")[0].cast("long").alias("src"), F.col("p")[1].cast("long").alias("dst"), F.col("p")[2].alias("elabel"), F.explode(run).alias("t")).dropDuplicates()
