"""Exact de-duplication by sorting content.

Texts are compared after dropping white space.

1. One pass normalises.  Within a task, a text that was met before is not carried again: its row
   refers to the first one, so a group holding a third of all rows reaches the sort as one text a
   task.
2. Sampled splitters range-partition those texts by the head of the normalised text and a hash of
   all of it (what is sampled stays short however long the texts are); an external sort by that key
   and the whole text puts equals side by side, and neighbours are compared in full.
3. What is known per text goes back to the documents by the reference, of which each has no more
   rows than one task read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from eventrules.llm.common import bounded_batches, documents, materialize

HEAD = 24  # characters of the normalised text in the range key
BLANKS = " \t\n\x0b\x0c\r"
#: Characters of distinct texts a task remembers to refer to; what it forgets is merged by the sort.
REMEMBERED = 16_000_000


def _referred(docs: DataFrame) -> DataFrame:
    """doc_id, points (code points), ref and, where ``ref`` is new, the normalised text ``norm``."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        drop = dict.fromkeys(map(ord, BLANKS))
        base, made = TaskContext.get().partitionId() << 40, 0
        known: dict[bytes, tuple[int, str]] = {}
        older: dict[bytes, tuple[int, str]] = {}
        held = 0
        for batch in batches:
            points, refs, norms = [], [], []
            for text in batch.column(1).to_pylist():
                text = text or ""
                norm = text.translate(drop)
                mark = hashlib.blake2b(norm.encode("utf-8", "replace"), digest_size=12).digest()
                seen = known.get(mark) or older.get(mark)
                if seen is not None and seen[1] == norm:
                    refs.append(seen[0])
                    norms.append(None)
                else:
                    seen = (base + made, norm)
                    made += 1
                    refs.append(seen[0])
                    norms.append(norm)
                if mark not in known:
                    known[mark] = seen
                    held += len(norm)
                    if held > REMEMBERED // 2:
                        known, older, held = {}, known, 0
                points.append(len(text))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(points, pa.int64()), pa.array(refs, pa.int64()), pa.array(norms, pa.string())], names=["doc_id", "points", "ref", "norm"])

    return documents(docs, "doc_id", "text").mapInArrow(run, f"doc_id {kind}, points long, ref long, norm string")


def exact_duplicates(docs: DataFrame, partitions: int | None = None) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256.

    Of equal texts the one with the most code points before normalising stays, then the smallest
    doc_id (a null one last).  Null and blank texts equal the empty text.  Repeated rows of the kept
    doc_id are all marked kept.  An empty table gives no rows; other columns are ignored."""
    bounded_batches(docs.sparkSession)
    made = materialize(_referred(docs), "content")
    texts = made.where("norm is not null").select("ref", "norm", F.substring("norm", 1, HEAD).alias("head"), F.xxhash64("norm").alias("mark"))
    keys = ["head", "mark"]
    ranged = texts.repartitionByRange(partitions, *keys) if partitions else texts.repartitionByRange(*keys)
    equal = Window.partitionBy(*keys, "norm").orderBy("ref").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    grouped = materialize(ranged.select("ref", F.first("ref").over(equal).alias("content"), F.sha2("norm", 256).alias("text_sha256")), "content-groups")

    members = made.select("doc_id", "points", "ref")
    rank = F.struct(F.col("points"), F.col("doc_id").isNotNull().alias("known"), (-F.col("doc_id")).alias("minus"))
    local = members.groupBy("ref").agg(F.max(rank).alias("best"), F.count("*").alias("n"))
    whole = local.join(grouped.select("ref", "content"), "ref").groupBy("content").agg(F.max("best").alias("best"), F.sum("n").alias("group_size"))
    of_ref = grouped.join(whole, "content").select("ref", (-F.col("best.minus")).alias("keep_id"), "group_size", "text_sha256")
    return members.join(of_ref, "ref").select("doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), "text_sha256")
