"""Language identification: multinomial naive Bayes over hashed character n-grams.

Training counts n-grams per language on the cluster; the table of log-probabilities has one row
per hash bucket and one column per language, a size that does not grow with the data, and is
broadcast.  Scoring works on runs of documents: the n-grams of all of them are, order by order, the
column indices of a sparse matrix in row order, whose product with the table is a gather of table
rows and a sum over each document's run of them.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from eventrules.llm.common import bounded_batches, documents

BUCKETS = 1 << 16
ORDERS = (1, 2, 3)
SMOOTHING = 0.5
#: Labelled documents that training reads at most, chosen by a hash of their doc_id.
TRAINING_DOCUMENTS = 20_000
UNKNOWN = "und"
_CHARS = 1 << 16  # characters looked at in one go
_GATHERED = 1 << 19  # table cells that a product holds at once
#: Languages of one broadcast table (64 MB); a model with more is several tables.
COLUMNS = 256


class _Alphabet:
    """Code point -> lowered code point when it is a letter, else a blank."""

    table: np.ndarray | None = None

    @classmethod
    def get(cls) -> np.ndarray:
        if cls.table is None:
            table = np.full(0x110000, 32, dtype=np.uint32)
            for i in [*range(0x30000), *range(0xE0000, 0xE0200)]:
                c = chr(i)
                if c.isalpha():
                    low = c.lower()
                    table[i] = ord(low) if len(low) == 1 else i
            cls.table = table
        return cls.table


def _grams(letters: np.ndarray, owner: np.ndarray, fresh: np.ndarray) -> list[tuple[np.ndarray, np.ndarray]]:
    """By order, the buckets of the n-grams of the letters that end in a ``fresh`` one, and whose they are,
    in rising order.  A gram lies within one document and spans blanks only at its ends (word borders)."""
    found = []
    for n in ORDERS:
        if len(letters) < n:
            continue
        size = len(letters) - n + 1
        h = np.full(size, n * 0x9E3779B1 & 0xFFFFFFFF, dtype=np.uint32)
        blanks = np.zeros(size, dtype=np.int8)
        for j in range(n):
            part = letters[j : j + size]
            h = (h ^ part) * np.uint32(0x85EBCA6B)
            h ^= h >> np.uint32(13)
            blanks += part == 32
        keep = (blanks == 0 if n == 1 else blanks < 2) & (owner[:size] == owner[n - 1 :]) & fresh[n - 1 :]
        found.append(((h[keep] * np.uint32(0xC2B2AE35)) >> np.uint32(16), owner[:size][keep]))
    return found


def _runs(texts: list[str | None]) -> Iterator[tuple[list[tuple[np.ndarray, np.ndarray]], np.ndarray]]:
    """(``_grams``, documents with a letter) of runs of the texts; a long text comes in pieces that
    overlap by the longest gram less one."""
    held: list[tuple[int, str, int]] = []  # document, piece, characters of it that the last piece had
    waiting = 0

    def run() -> tuple[list[tuple[np.ndarray, np.ndarray]], np.ndarray]:
        points = np.frombuffer("".join(t for _, t, _ in held).encode("utf-32-le", "replace"), np.uint32)
        sizes = np.array([len(t) for _, t, _ in held])
        owner = np.repeat(np.array([i for i, _, _ in held], np.int32), sizes)
        inside = np.arange(len(points)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
        letters = _Alphabet.get()[points]
        return _grams(letters, owner, inside >= np.repeat([o for _, _, o in held], sizes)), np.unique(owner[letters != 32])

    for i, text in enumerate(texts):
        for at in range(0, len(text or ""), _CHARS):
            if at and held and held[-1][0] == i:  # pieces of one text are never in one run
                yield run()
                held, waiting = [], 0
            overlap = min(at, max(ORDERS) - 1)
            piece = text[at - overlap : at + _CHARS]
            held.append((i, piece, overlap))
            waiting += len(piece)
            if waiting >= _CHARS:
                yield run()
                held, waiting = [], 0
    if held:
        yield run()


@dataclass(frozen=True)
class LanguageModel:
    """``tables``: BUCKETS x up to ``columns`` log-probabilities each, float32, side by side."""

    languages: tuple[str, ...]
    tables: tuple[np.ndarray, ...]
    log_prior: np.ndarray
    columns: int

    def scores(self, texts: list[str | None], table: Callable[[int], np.ndarray] | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Index of the best language (-1: no letter, or an empty model) and its probability.
        ``table``: how to get the i-th table, where the model was sent without them."""
        n, width = len(texts), len(self.languages)
        lettered = np.zeros(n, bool)
        logit = np.tile(self.log_prior.astype(np.float64), (n, 1))
        for grams, seen in _runs(texts) if width else ():
            lettered[seen] = True
            for i in range(0, width, self.columns):
                part = (table or self.tables.__getitem__)(i // self.columns)
                step = max(1, _GATHERED // part.shape[1])
                for buckets, owners in grams:
                    for at in range(0, len(buckets), step):
                        own = owners[at : at + step]
                        first = np.flatnonzero(np.append(True, own[1:] != own[:-1]))
                        logit[own[first], i : i + self.columns] += np.add.reduceat(part[buckets[at : at + step]], first, axis=0, dtype=np.float64)
        if not width:
            return np.full(n, -1), np.zeros(n)
        best = logit.argmax(axis=1)
        score = 1 / np.exp(np.clip(logit - logit[np.arange(n), best][:, None], -700, 0)).sum(axis=1)
        return np.where(lettered, best, -1), np.where(lettered, score, 0.0)


def train(labelled: DataFrame, max_documents: int = TRAINING_DOCUMENTS) -> LanguageModel:
    """Fits on (doc_id, text, lang) rows with a language, at most about ``max_documents`` of them
    (those with the smallest hashes of doc_id, whole texts); no rows give an empty model."""
    bounded_batches(labelled.sparkSession)
    rows = documents(labelled, "doc_id", "text", "lang").where("lang is not null and text is not null")
    total = rows.count()
    if total > max_documents:
        rows = rows.where(F.pmod(F.xxhash64("doc_id"), F.lit(1_000_003)) < F.lit(int(1_000_003 * max_documents / total)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tables: dict[str, np.ndarray] = {}
        seen: dict[str, int] = {}

        def counted() -> Iterator[pa.RecordBatch]:
            for lang, table in tables.items():
                where = np.flatnonzero(table)
                bucket, count = np.append(where, -1), np.append(table[where], seen[lang])  # -1: documents
                yield pa.RecordBatch.from_arrays([pa.array([lang] * len(bucket), pa.string()), pa.array(bucket, pa.int32()), pa.array(count, pa.int64())], names=["lang", "bucket", "n"])

        for batch in batches:
            texts, langs = batch.column(1).to_pylist(), batch.column(2).to_pylist()
            told: set[int] = set()
            for grams, lettered in _runs(texts):
                for i in lettered.tolist():
                    if langs[i] not in tables and len(tables) >= COLUMNS:
                        yield from counted()
                        tables, seen = {}, {}
                    if langs[i] not in tables:
                        tables[langs[i]] = np.zeros(BUCKETS, np.int64)
                    for buckets, owners in grams:
                        lo, hi = np.searchsorted(owners, [i, i + 1])
                        np.add.at(tables[langs[i]], buckets[lo:hi], 1)
                    seen[langs[i]] = seen.get(langs[i], 0) + (i not in told)
                    told.add(i)
        yield from counted()

    counted = rows.mapInArrow(run, "lang string, bucket int, n long").groupBy("lang", "bucket").agg(F.sum("n").alias("n")).toArrow()
    names = counted["lang"].combine_chunks().dictionary_encode() if len(counted) else None
    languages = tuple(sorted(names.dictionary.to_pylist())) if names is not None else ()
    if not languages:
        return LanguageModel((), (), np.ones(0, np.float32), COLUMNS)
    position = {x: i for i, x in enumerate(languages)}
    column = np.array([position[x] for x in names.dictionary.to_pylist()])[names.indices.to_numpy()]
    bucket, n = counted["bucket"].to_numpy(), counted["n"].to_numpy()
    gram, prior, tables = bucket >= 0, np.ones(len(languages)), []
    np.add.at(prior, column[~gram], n[~gram])
    for at in range(0, len(languages), COLUMNS):
        part = np.full((BUCKETS, min(COLUMNS, len(languages) - at)), SMOOTHING)
        here = gram & (column >= at) & (column < at + COLUMNS)
        part[bucket[here], column[here] - at] += n[here]
        tables.append(np.log(part / part.sum(axis=0)).astype(np.float32))
    return LanguageModel(languages, tuple(tables), np.log(prior / prior.sum()).astype(np.float32), COLUMNS)


def predict(docs: DataFrame, model: LanguageModel, *carry: str) -> DataFrame:
    """The ``carry`` columns, lang_pred and score (0 to 1) of every whole text; ``und`` with score
    0 for null texts, texts without a letter and an empty model."""
    spark = docs.sparkSession
    bounded_batches(spark)
    shared = [spark.sparkContext.broadcast(t) for t in model.tables]
    bare = replace(model, tables=())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            best, score = bare.scores(batch.column(0).to_pylist(), lambda i: shared[i].value)
            named = [bare.languages[i] if i >= 0 else UNKNOWN for i in best.tolist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array(named, pa.string()), pa.array(score, pa.float64())], names=[*batch.schema.names[1:], "lang_pred", "score"])

    kept = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in carry)
    return docs.select(F.col("text").alias("_text"), *[F.col(f"`{c}`") for c in carry]).mapInArrow(run, f"{kept}, lang_pred string, score double")


def held_out(name: str = "doc_id"):
    """The fold that training never reads."""
    return F.pmod(F.crc32(F.col(name).cast("string").cast("binary")), F.lit(4)) == 2


def identify(docs: DataFrame, max_documents: int = TRAINING_DOCUMENTS) -> DataFrame:
    """doc_id, held_out, lang_pred, score for every row.  Trains on the rows outside the held-out
    fold that carry a language.  Null doc_ids count as not held out; repeated rows are predicted
    each; an empty table gives no rows; other columns are ignored."""
    narrow = documents(docs, "doc_id", "text", "lang")
    fold = F.coalesce(held_out(), F.lit(False))
    model = train(narrow.where(~fold), max_documents)
    return predict(narrow, model, "doc_id").select("doc_id", fold.alias("held_out"), "lang_pred", "score")
