"""Helpers the training-data operators share: shared-folder tables, size-checked broadcasts,
column selection that ignores whatever else a table carries."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of a table that may be broadcast after they have been counted.
BROADCAST_BYTES = 48 << 20
#: A key is hot when it holds more than one in so many of all rows: there are at most so many.
HOT_SHARE = 2_000

ARROW_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch"
ARROW_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch"
_FREED = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_dir(spark: SparkSession) -> str:
    """The folder every executor can read: ``spark.checkpoint.dir``.  Only a session whose executors
    are threads of the driver may go without; it gets a temporary folder."""
    set_dir = spark.conf.get("spark.checkpoint.dir", None)
    if not set_dir:
        master = spark.sparkContext.master
        if master != "local" and not master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        set_dir = _LOCAL.setdefault("dir", tempfile.mkdtemp(prefix="eventrules-"))
    return set_dir.rstrip("/")


_LOCAL: dict[str, str] = {}
_WRITTEN: list[str] = []


def materialize(df: DataFrame, label: str) -> DataFrame:
    """Writes ``df`` once as Parquet in the shared folder and reads it back, so that several
    consumers do not recompute it and a lost executor does not lose it."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _WRITTEN.append(path)
    return spark.read.schema(df.schema).parquet(path)


def dealt(df: DataFrame, label: str, parts: int, key: str, name: str | None = None) -> str:
    """Writes ``df`` to the shared folder as a table dealt by ``key`` into ``parts`` buckets, which
    later groupings by ``key`` take as they lie, and returns the table's name; with ``name``, adds the
    rows to that table.  ``drop`` removes it."""
    spark = df.sparkSession
    name = name or f"{label}_{uuid.uuid4().hex}"
    path = f"{shared_dir(spark)}/{name}"
    df.repartition(parts, key).write.bucketBy(parts, key).option("path", path).option("compression", "zstd").mode("append").saveAsTable(name)
    return name


def remove(spark: SparkSession, path: str) -> None:
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


def drop(spark: SparkSession, name: str) -> None:
    """Removes a table that ``dealt`` has written."""
    spark.sql(f"DROP TABLE IF EXISTS {name}")
    remove(spark, f"{shared_dir(spark)}/{name}")


@contextmanager
def freed_shuffles(spark: SparkSession) -> Iterator[None]:
    """Within it, a query's shuffle files are removed when the query ends (Spark before 4.1 keeps them
    until the driver's garbage collection)."""
    before = spark.conf.get(_FREED, "false")
    spark.conf.set(_FREED, "true")
    try:
        yield
    finally:
        spark.conf.set(_FREED, before)


def written(since: int = 0) -> list[str]:
    """The paths that this process has written, from the given position on."""
    return _WRITTEN[since:]


def sweep(spark: SparkSession, paths: list[str], keep: DataFrame) -> None:
    """Removes the tables at ``paths``, but for those that ``keep`` reads.  For callers that have
    stored the results computed from them."""
    read = {name for path in keep.inputFiles() for name in path.split("/")}
    for path in paths:
        if path.rsplit("/", 1)[-1] not in read:
            remove(spark, path)


def numbered(docs: DataFrame, label: str) -> tuple[DataFrame, str]:
    """``docs`` stored with a number for each row, and that column's name (one ``docs`` does not
    have).  Later steps go by the number: rows may repeat a doc_id, or have none."""
    name = "_row"
    while name in docs.columns:
        name += "_"
    return materialize(docs.withColumn(name, F.monotonically_increasing_id()), label), name


def bounded_batches(spark: SparkSession) -> None:
    """Arrow batches by bytes, so that a run of very long documents stays small in Python."""
    spark.conf.set(ARROW_ROWS, "1000")
    try:
        spark.conf.set(ARROW_BYTES, str(4 << 20))
    except Exception:  # an older runtime has the row bound alone
        pass


def broadcast_if_small(df: DataFrame, width: Column | None = None, limit: int = BROADCAST_BYTES) -> DataFrame:
    """A broadcast hint behind a count of the bytes; beyond the limit Spark shuffles.  ``width``:
    bytes of a row; 16 a column unless given, with the lengths of strings."""
    if width is None:
        width = F.lit(16 * len(df.columns))
        for name, kind in df.dtypes:
            if kind in ("string", "binary"):
                width = width + F.coalesce(F.octet_length(F.col(f"`{name}`")), F.lit(0))
    size = df.agg(F.sum(width.cast("long"))).first()[0] or 0
    return F.broadcast(df) if size <= limit else df


def join_hot(rows: DataFrame, keyed: DataFrame, keys: list[str], copies: str, total: int) -> DataFrame:
    """``rows`` left-joined with ``keyed`` (one row a key; ``copies``: how many rows have it).  Keys
    that hold more than one in HOT_SHARE of all ``total`` rows are at most HOT_SHARE: they are
    broadcast, so none of them meets in one task; the others are shuffled."""
    hot = F.col(copies) * HOT_SHARE > total
    marked = rows.join(F.broadcast(keyed.where(hot).select(*keys, F.lit(True).alias("_hot"))), keys, "left")
    few = marked.where("_hot").drop("_hot").join(F.broadcast(keyed.where(hot)), keys, "left")
    many = marked.where("_hot is null").drop("_hot").join(keyed.where(~hot), keys, "left")
    return few.unionByName(many)


def documents(docs: DataFrame, *names: str) -> DataFrame:
    """The named columns alone, in that order: clashing or extra columns never get further."""
    return docs.select(*[F.col(f"`{n}`") for n in names])


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name), F.lit(""))


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
