"""Hierarchical multi-length packing.

Every document's tokens (ended by a separator) are routed by length: whole windows of the longest
tier leave at once, and what is left goes to the shortest tier that holds it.  Each tier has a pool
of its own and is packed on its own into sequences as long as the tier: one is begun by the longest
waiting piece of the tier, and its gap is filled by the longest fitting pieces, of its own tier
first, then of shorter ones.  When nothing that waits fits, the next shorter piece is cut.  So a
sequence is as long as its tier and needs no padding; only the last pieces of a task, which no tier
is filled by, are padded to the longest.

Sequences of a tier are then dealt to step groups over the whole corpus: a group holds sequences of
one tier, the groups of a tier differ by one sequence at most, and so each step has as many tokens
as any other.

No text is shuffled: a task packs what it reads, and keeps at most one pool of pieces per tier.
"""

from __future__ import annotations

import zlib
from bisect import bisect_right, insort
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from eventrules.llm.bpe import ids_of, texts_of
from eventrules.llm.common import bounded_batches, broadcast_if_small, documents, materialize

WINDOW = 1024
TIERS = (1024, 512, 256, 128, 64)
POOL = 1024
STEP_TOKENS = 65_536
_SEPARATOR = (0).to_bytes(4, "little")


class _Packer:
    """Packs one task's documents; rows pile up in ``rows`` until taken."""

    def __init__(self, task: int, tiers: tuple[int, ...], pool: int, with_ids: bool):
        self.window, self.tiers, self.limit, self.with_ids = tiers[0], tiers, pool, with_ids
        self.base, self.sequences = task << 33, 0
        self.pools: dict[int, list[tuple[int, int, object, int, int, bytes]]] = {t: [] for t in tiers}  # (length, n, doc_id, start, doc_tokens, ids)
        self.waiting = dict.fromkeys(tiers, 0)  # tokens
        self.n = 0
        self.rows: list[tuple] = []

    def _emit(self, pieces: list[tuple]) -> None:
        """One sequence of these pieces, offsets without gaps."""
        total = sum(p[0] for p in pieces)
        tier = total if total in self.pools else self.window
        sequence = self.base + self.sequences
        self.sequences += 1
        offset = 0
        for length, _, doc_id, start, doc_tokens, ids in pieces:
            row = (doc_id, start, length, zlib.crc32(ids), doc_tokens, sequence, offset, tier)
            self.rows.append((*row, np.frombuffer(ids, "<u4").astype(np.int32)) if self.with_ids else row)
            offset += length

    def _route(self, doc_id: object, start: int, doc_tokens: int, ids: bytes) -> int:
        """Puts a piece into the pool of the shortest tier that holds it."""
        length = len(ids) // 4
        tier = next(t for t in reversed(self.tiers) if t >= length)
        self.n += 1
        insort(self.pools[tier], (length, self.n, doc_id, start, doc_tokens, ids))
        self.waiting[tier] += length
        return tier

    def _take(self, tier: int, at: int) -> tuple:
        piece = self.pools[tier].pop(at)
        self.waiting[tier] -= piece[0]
        return piece

    def add(self, doc_id: object, ids: bytes) -> None:
        total, wide = len(ids) // 4, self.window * 4
        start = 0
        while len(ids) - start * 4 >= wide:
            self._emit([(self.window, 0, doc_id, start, total, ids[start * 4 : start * 4 + wide])])
            start += self.window
        if (rest := total - start) in self.pools:
            self._emit([(rest, 0, doc_id, start, total, ids[start * 4 :])])
        elif rest:
            tier = self._route(doc_id, start, total, ids[start * 4 :])
            if len(self.pools[tier]) >= self.limit:
                self._pack(tier, self.limit // 2)

    def _fill(self, tier: int, room: int) -> list[tuple]:
        """Pieces of ``tier`` and shorter ones that take up ``room`` tokens, or all there are."""
        below, chosen = self.tiers[self.tiers.index(tier) :], []
        while room:
            for t in below:
                if at := bisect_right(self.pools[t], (room, self.n + 1)):
                    chosen.append(self._take(t, at - 1))
                    break
            else:  # whatever waits is longer than the gap: cut the shortest piece
                t = next((t for t in reversed(below) if self.pools[t]), None)
                if t is None:
                    break
                _, _, doc_id, start, total, ids = self._take(t, 0)
                chosen.append((room, 0, doc_id, start, total, ids[: room * 4]))
                self._route(doc_id, start + room, total, ids[room * 4 :])
            room -= chosen[-1][0]
        return chosen

    def _pack(self, tier: int, keep: int) -> None:
        """Full sequences of ``tier`` until at most ``keep`` of its pieces wait."""
        below = self.tiers[self.tiers.index(tier) :]
        while len(self.pools[tier]) > keep and sum(self.waiting[t] for t in below) >= tier:
            self._emit(self._fill(tier, tier))

    def finish(self) -> None:
        for tier in self.tiers:
            self._pack(tier, 0)
            if tier != self.tiers[-1]:  # pieces that are left are packed with the next tier's
                below = self.tiers[self.tiers.index(tier) + 1]
                while self.pools[tier]:
                    piece = self._take(tier, 0)
                    insort(self.pools[below], piece)
                    self.waiting[below] += piece[0]
        last = self.tiers[-1]
        while self.waiting[last] >= last:
            self._emit(self._fill(last, last))
        while self.pools[last]:
            self._emit(self._fill(last, self.window))


def pack(docs: DataFrame, *, window: int = WINDOW, tiers: tuple[int, ...] = TIERS, pool: int = POOL, step_tokens: int = STEP_TOKENS, tokenizer: str | None = None, with_ids: bool = False) -> DataFrame:
    """One row per piece of a document: doc_id, start, length, ids_crc32, doc_tokens, sequence_id,
    offset, tier (the padded length), step_group, and with ``with_ids`` the piece's ids.

    A document is its token ids and one separator 0; null and empty texts are the separator alone.
    An empty table gives no rows; rows that repeat a doc_id, or have none, are packed each; other
    columns are ignored.  ``sequence_id`` counts within the task that packs, whose number fills the
    high bits."""
    if tiers[0] != window or sorted(set(tiers), reverse=True) != list(tiers) or any(t & (t - 1) for t in tiers):
        raise ValueError("tiers must be falling powers of two that begin with the window")
    bounded_batches(docs.sparkSession)
    kind = docs.schema["doc_id"].dataType.simpleString()
    names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "tier"] + ["ids"] * with_ids
    schema = f"doc_id {kind}, " + ", ".join(f"{n} long" for n in names[1:8]) + ", ids array<int>" * with_ids

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids = ids_of(tokenizer)
        packer = _Packer(TaskContext.get().partitionId(), tiers, pool, with_ids)
        key_type: pa.DataType = pa.int64()

        def taken() -> pa.RecordBatch:
            columns = list(zip(*packer.rows, strict=True)) or [()] * len(names)
            packer.rows = []
            types = [key_type] + [pa.int64()] * 7 + [pa.list_(pa.int32())] * with_ids
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=names)

        for batch in batches:
            key_type = batch.column(0).type
            for doc_id, text in zip(batch.column(0).to_pylist(), texts_of(batch.column(1)), strict=True):
                packer.add(doc_id, ids(text) + _SEPARATOR)
            yield taken()
        packer.finish()
        if packer.rows:
            yield taken()

    pieces = materialize(documents(docs, "doc_id", "text").mapInArrow(run, schema), "pieces")
    return step_groups(pieces, step_tokens, tiers).select(*names[:8], "step_group", *names[8:])


def step_groups(pieces: DataFrame, step_tokens: int, tiers: tuple[int, ...]) -> DataFrame:
    """``pieces``, a stored table, with ``step_group``: a tier's sequences are numbered over the corpus
    in the order of their ids, and dealt in turn to as many groups as ``step_tokens`` asks for."""
    last = pieces.where("offset = 0").select("tier", "sequence_id", F.expr("shiftright(sequence_id, 33)").alias("task"))
    # one row a task and tier: what earlier tasks have made of the tier
    made = last.groupBy("tier", "task").agg(F.count("*").alias("n"))
    before = Window.partitionBy("tier").orderBy("task")
    whole = made.groupBy("tier").agg(F.sum("n").alias("all"))
    offsets = made.join(F.broadcast(whole), "tier").withColumn("before", F.sum("n").over(before) - F.col("n"))
    local = Window.partitionBy("tier", "task").orderBy("sequence_id")
    ranked = last.withColumn("rank", F.row_number().over(local) - 1).join(broadcast_if_small(offsets), ["tier", "task"])
    groups = F.greatest(F.lit(1), F.expr(f"cast(ceil(all * tier / {step_tokens}) as bigint)"))
    of_tier = F.lit(0).cast("long")
    for i, t in enumerate(tiers):
        of_tier = F.when(F.col("tier") == t, F.lit(i).cast("long")).otherwise(of_tier)
    dealt = ranked.select("sequence_id", (F.pmod(F.col("before") + F.col("rank"), groups) * len(tiers) + of_tier).alias("step_group"))
    return pieces.join(broadcast_if_small(dealt), "sequence_id")


def padding_report(pieces: DataFrame) -> DataFrame:
    """tier, sequences, tokens, padding of ``pack``'s rows."""
    per_sequence = pieces.groupBy("sequence_id", "tier").agg(F.sum("length").alias("tokens"))
    return per_sequence.groupBy("tier").agg(F.count("*").alias("sequences"), F.sum("tokens").alias("tokens"), F.sum(F.col("tier") - F.col("tokens")).alias("padding"))


def step_report(pieces: DataFrame) -> DataFrame:
    """tier, groups, and the least and most sequences and tokens in one group."""
    per_group = pieces.groupBy("tier", "step_group").agg(F.count_if(F.col("offset") == 0).alias("n"), F.sum("length").alias("tokens"))
    return per_group.groupBy("tier").agg(F.count("*").alias("groups"), *[f(c).alias(f"{name}_{c}") for c in ("n", "tokens") for name, f in (("least", F.min), ("most", F.max))])
