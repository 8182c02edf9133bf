"""Quality by perplexity under an interpolated modified Kneser-Ney trigram model of trusted text.

Training counts the word trigrams of all trusted documents outside the calibration fold.  The model
is a table of hashed n-grams, dealt over shards by their leading bits, and never leaves the cluster.
A block of documents tells every shard its distinct trigrams with their counts.  The shard adds up,
and says of each trigram to one of the blocks that have it (its owner) how often it occurs, to the
others 0.  From what they own the blocks tell the shards in the same way of bigrams, and then of
words: an owned n-gram is one continuation of its end, and one that follows its beginning.

Scoring asks every shard once for the distinct n-grams of a block, and the answers meet the block's
words again, which gives each document's perplexity.  Both steps go over the corpus in turns, so that
only the model and a turn's share of questions lie on disk at a time.  A document is kept when its
perplexity is at most a threshold of its language: a quantile of what trusted documents outside the
training fold get, times a slack.
"""

from __future__ import annotations

import os
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from eventrules.llm.common import bounded_batches, broadcast_if_small, dealt, documents, drop, freed_shuffles, materialize
from eventrules.llm.wordhash import column_words, mix

#: Leading bits of an n-gram's hash that name its shard.
SHARD_BITS = 9
#: Words from which a block of documents is full.
BLOCK_WORDS = 1 << 18
#: Turns in which documents are scored, and bigrams trained, at most; and bytes of text worth a turn.
SCORING_TURNS, BIGRAM_TURNS, TURN_BYTES = 12, 2, 32 << 20
#: Bytes of trusted text for each task over the shards.
PART_BYTES = 16 << 20
CALIBRATION_FOLD = 5  # one trusted document in five sets thresholds and is not trained on
QUANTILE = 0.99
SLACK = 1.25
#: Trusted calibration documents a language needs for a threshold of its own.
LEAST_CALIBRATION = 30

_BEGIN = np.uint64(0x5851F42D4C957F2D)
_ONE = np.array([0x9FB21C651E98DF25], dtype=np.uint64)
_TWO = np.array([0xA0761D6478BD642F, 0xE7037ED1A0B428DB], dtype=np.uint64)
_THREE = np.array([0x8EBC6AF09C88C6E3, 0x589965CC75374CC3, 0x1D8E4E27C47D124F], dtype=np.uint64)


def _before(words: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The two words before every word; documents open with two marks."""
    v = np.empty_like(words)
    u = np.empty_like(words)
    if len(words):
        v[1:], v[0] = words[:-1], _BEGIN
        opens = bounds[:-1][bounds[:-1] < bounds[1:]]
        v[opens] = _BEGIN
        u[1:], u[0] = v[:-1], _BEGIN
        u[opens] = _BEGIN
    return u, v


def _key(*words: np.ndarray) -> np.ndarray:
    """Hash of n-grams, other for each length."""
    factors = (_ONE, _TWO, _THREE)[len(words) - 1]
    return mix(sum(w * f for w, f in zip(words, factors, strict=True)))


def _shards(keys: np.ndarray) -> np.ndarray:
    """Where each shard begins in sorted keys, and the end of the last one."""
    return np.searchsorted(keys >> np.uint64(64 - SHARD_BITS), np.arange((1 << SHARD_BITS) + 1, dtype=np.uint64))


def _order(keys: np.ndarray) -> np.ndarray:
    """Places of the keys in rising order.  Leading bits with the place behind them are sorted as plain
    numbers, much faster than places by keys; keys that only differ in the bits behind may lie in a wrong
    order then, and are sorted in full."""
    place = np.uint64((1 << max(len(keys) - 1, 0).bit_length()) - 1)
    order = (np.sort(keys & ~place | np.arange(len(keys), dtype=np.uint64)) & place).astype(np.int64)
    ordered = keys[order]
    return order if (ordered[1:] >= ordered[:-1]).all() else np.argsort(keys)


def _distinct(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """The distinct keys, sorted; a place of each, the place of every key among them, and their counts."""
    order = _order(keys)
    ordered = keys[order]
    new = np.ones(len(keys), bool)
    new[1:] = ordered[1:] != ordered[:-1]
    at = np.empty(len(keys), np.int64)
    at[order] = np.cumsum(new) - 1
    return ordered[new], order[new], at, np.diff(np.append(np.flatnonzero(new), len(keys)))


def _planes(x: np.ndarray) -> bytes:
    """First bytes of all numbers, then second ones, and so on: equal bytes lie side by side."""
    return x.view(np.uint8).reshape(-1, x.itemsize).T.tobytes() if x.itemsize > 1 else x.tobytes()


def _numbers(data: bytes, width: int) -> np.ndarray:
    data = np.frombuffer(data, np.uint8)
    return np.ascontiguousarray(data.reshape(width, -1).T).view(f"u{width}").ravel() if width > 1 else data


def _from_lists(keys: np.ndarray, ends: np.ndarray) -> list[bytes]:
    """Sorted keys of each list, which lies between two of the ``ends``, as steps, in planes."""
    steps = keys.copy()
    steps[1:] -= keys[:-1]
    first = ends[:-1][ends[:-1] < ends[1:]]
    steps[first] = keys[first]
    planes = np.empty((8, len(keys)), np.uint8)
    for i in range(8):
        planes[i] = steps >> np.uint64(8 * i)
    return [planes[:, i:j].tobytes() for i, j in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)]


def _to_lists(data: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """The keys of all lists one after the other, and their ends."""
    ends = np.cumsum([0, *[len(x) // 8 for x in data]])
    steps = np.zeros(ends[-1], np.uint64)
    for i, plane in enumerate(np.concatenate([np.empty((8, 0), np.uint8), *[np.frombuffer(x, np.uint8).reshape(8, -1) for x in data]], axis=1)):
        steps |= plane.astype(np.uint64) << np.uint64(8 * i)
    sums = np.cumsum(np.append(np.uint64(0), steps), dtype=np.uint64)
    return sums[1:] - np.repeat(sums[ends[:-1]], np.diff(ends)), ends


def _from_keys(keys: np.ndarray) -> bytes:
    return _from_lists(keys, np.array([0, len(keys)]))[0]


def _to_keys(data: bytes) -> np.ndarray:
    return _to_lists([data])[0]


def _narrow(counts: np.ndarray) -> np.ndarray:
    return counts.astype(np.min_scalar_type(int(counts.max(initial=0))))


def _from_counts(counts: np.ndarray) -> bytes:
    """Numbers from 0 on, in planes; the first byte is their width."""
    return bytes([counts.itemsize]) + _planes(counts)


def _to_counts(data: bytes) -> np.ndarray:
    return _numbers(data[1:], data[0])


def _joined(arrays: Iterable[np.ndarray], kind: type) -> np.ndarray:
    return np.concatenate([np.empty(0, kind), *arrays]).astype(kind, copy=False)


def _rows(names: dict[str, pa.DataType], rows: list[tuple]) -> pa.Table:
    return pa.table({n: pa.array([r[i] for r in rows], t) for i, (n, t) in enumerate(names.items())})


def _discounts(n1: int, n2: int, n3: int, n4: int) -> tuple[float, float, float]:
    """Modified Kneser-Ney discounts from how many n-grams have counts 1 to 4."""
    if not n1 or not n2:
        return 0.5, 0.75, 0.9
    y = n1 / (n1 + 2 * n2)
    d = [1 - 2 * y * n2 / n1, 2 - 3 * y * n3 / n2, 3 - 4 * y * n4 / n3 if n3 else 1.5]
    return tuple(min(max(x, 0.05), i - 0.05) for i, x in enumerate(d, 1))


def _discounted(c: np.ndarray, d: tuple[float, float, float]) -> np.ndarray:
    return c - np.array([0.0, *d])[np.minimum(c, 3).astype(np.int64)]


@dataclass
class QualityModel:
    """``table``: name of the table of n-grams, dealt by shard into ``parts``.  A row has a shard's n-grams
    of one length with their count (of bigrams and words the continuation count) and, as contexts, their
    total and how many n-grams of count 1, 2, and more follow them.  What is missing is 0.
    ``discounts`` by length; ``seen``: sum of the words' counts; ``unknown``: probability of a new word."""

    table: str
    parts: int
    discounts: tuple[tuple[float, float, float], ...]
    seen: int
    unknown: float

    def drop(self, spark: SparkSession) -> None:
        drop(spark, self.table)


VALUES = ("count", "total", "n1", "n2", "n3")
#: A row with a block is what the shard says to it, in ``count``.
_MODEL = {"length": pa.int32(), "shard": pa.int32(), "block": pa.int64(), "keys": pa.binary(), **{v: pa.binary() for v in VALUES}, "stats": pa.list_(pa.int64())}
_TOLD = {"block": pa.int64(), "shard": pa.int32(), "keys": pa.binary(), **{v: pa.binary() for v in VALUES}}
#: What is asked of n-grams, by length, and its place among the answers.
_ASKED = {3: VALUES[:1], 2: VALUES, 1: VALUES}
_SQL = {pa.int32(): "int", pa.int64(): "long", pa.binary(): "binary", pa.list_(pa.int64()): "array<long>"}


def _schema(names: dict[str, pa.DataType]) -> str:
    return ", ".join(f"{n} {_SQL[t]}" for n, t in names.items())


def _bytes(docs: DataFrame) -> int:
    return docs.agg(F.sum(F.octet_length("text").cast("long"))).first()[0] or 0


def _blocks(rows: DataFrame, parts: int) -> str:
    """The table of blocks of (text, carried columns) rows: bounds of documents, distinct words, words, carried."""
    kinds = [t.dataType.simpleString() for t in rows.schema[1:]]

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            held, first, n = [], 0, 0
            for at, words, bounds in column_words(batch.column(0)):
                held.append((words, np.diff(bounds)))
                n += len(words)
                last = at + len(bounds) - 1
                if n < BLOCK_WORDS and last < len(batch):
                    continue
                words, sizes = (np.concatenate(x) for x in zip(*held, strict=True))
                distinct, _, places, _ = _distinct(words)
                packed = [pa.array([x], pa.binary()) for x in (_from_counts(_narrow(sizes)), _from_keys(distinct), _from_counts(_narrow(places)))]
                carried = [c.slice(first, last - first) for c in batch.columns[1:]]
                lists = [pa.ListArray.from_arrays(pa.array([0, len(c)], pa.int32()), c) for c in carried]
                block = int.from_bytes(os.urandom(8), "little", signed=True)
                yield pa.RecordBatch.from_arrays([pa.array([block], pa.int64()), *packed, *lists], names=["block", "sizes", "distinct", "places", *[f"c{i}" for i in range(len(carried))]])
                held, first, n = [], last, 0

    held = "".join(f", c{i} array<{k}>" for i, k in enumerate(kinds))
    return dealt(rows.mapInArrow(cut, f"block long, sizes binary, distinct binary, places binary{held}"), "blocks", parts, "block")


def _opened(block: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """A block's distinct words, the place of each word among them, and the documents' bounds."""
    sizes, distinct, places = (block.column(c)[0].as_py() for c in ("sizes", "distinct", "places"))
    return _to_keys(distinct), _to_counts(places), np.concatenate([[0], np.cumsum(_to_counts(sizes), dtype=np.int64)])


def _told(words: np.ndarray, bounds: np.ndarray, said: list[np.ndarray]) -> tuple[np.ndarray, list[np.ndarray]]:
    """A block's sorted trigrams and their counts; with what was said of these, its bigrams and their
    VALUES; with what was said of those too, its words and theirs."""
    u, v = _before(words, bounds)
    keys, first, _, count = _distinct(_key(u, v, words))
    grams, values = (u[first], v[first], words[first]), [count]
    for own in said:
        keys, first, at, _ = _distinct(np.concatenate([_key(*grams[:-1]), _key(*grams[1:])]))
        begin, end = at.reshape(2, -1)
        values = [np.bincount(i, x, len(keys)).astype(np.int64) for i, x in ((end, own > 0), (begin, values[0]), *[(begin, own == n) for n in (1, 2, 3)])]
        grams = tuple(np.concatenate([a, b])[first] for a, b in zip(grams, grams[1:], strict=False))
    return keys, values


def _merged(length: int):
    """What a shard makes of all it was told: its row of the model and what it says to the blocks."""

    def run(told: pa.Table) -> pa.Table:
        told = told.sort_by("block")
        shard, blocks = told.column("shard")[0].as_py(), told.column("block").to_pylist()
        lists, ends = _to_lists(told.column("keys").to_pylist())
        keys, _, at, _ = _distinct(lists)
        parts = [_joined([_to_counts(x) for x in told.column(v).to_pylist() if x], np.int64) for v in VALUES]
        values = [np.bincount(at, p, len(keys)).astype(np.int64) if len(p) else np.zeros(len(keys), np.int64) for p in parts]
        count = values[0]
        stats = [*[int((count == i).sum()) for i in range(1, 5)], int((count > 0).sum()), int(count.sum())]
        rows = [(length, shard, None, _from_keys(keys), *[_from_counts(_narrow(v)) for v in values], stats)]
        if length > 1:
            has = np.flatnonzero(parts[0])[::-1]
            first = np.full(len(keys), -1)
            first[at[has]] = has  # the last that is set, which is the first of them
            gram = np.flatnonzero(first >= 0)
            own = np.zeros(len(at), np.uint8)
            own[first[gram]] = np.minimum(count[gram], 3)
            rows += [(length, shard, b, None, _from_counts(own[i:j]), None, None, None, None, None) for b, i, j in zip(blocks, ends, ends[1:], strict=False)]
        return _rows(_MODEL, rows)

    return run


def train(trusted: DataFrame) -> QualityModel:
    """Fits on all (doc_id, text) rows.  The model's table stays until ``drop``."""
    spark = trusted.sparkSession
    bounded_batches(spark)
    texts = documents(trusted, "text").where("text is not null")
    size = _bytes(texts)
    parts = min(1 << SHARD_BITS, max(8, 1 << (size // PART_BYTES).bit_length()))
    bigram_turns = max(1, min(BIGRAM_TURNS, size // TURN_BYTES))

    def tell(length: int, turn: int, turns: int):
        def run(block: pa.Table, said: pa.Table | None) -> pa.Table:
            distinct, places, bounds = _opened(block)
            heard = [] if said is None else [said.filter(pc.equal(said.column("length"), n)).sort_by("shard").column("count").to_pylist() for n in range(3, length, -1)]
            keys, values = _told(distinct[places], bounds, [_joined(map(_to_counts, x), np.uint8) for x in heard])
            values = [_narrow(x) for x in values]
            edges, name = _shards(keys), block.column("block")[0].as_py()
            spare = [None] * (len(VALUES) - len(values))
            lists = _from_lists(keys, edges)
            rows = [(name, s, lists[s], *[_from_counts(x[edges[s] : edges[s + 1]]) for x in values], *spare) for s in range(turn, 1 << SHARD_BITS, turns) if edges[s] < edges[s + 1]]
            return _rows(_TOLD, rows)

        return run if length < 3 else lambda block: run(block, None)

    with freed_shuffles(spark):
        name, table = _blocks(texts, parts), None
        blocks = spark.table(name)
        for length in (3, 2, 1):
            turns = bigram_turns if length == 2 else 1
            for turn in range(turns):
                if length == 3:
                    told = blocks.groupBy("block").applyInArrow(tell(length, turn, turns), _schema(_TOLD))
                else:
                    said = spark.table(table).where(F.col("block").isNotNull() & (F.col("length") > length)).select("block", "length", "shard", "count")
                    told = blocks.groupBy("block").cogroup(said.repartition(parts, "block").groupBy("block")).applyInArrow(tell(length, turn, turns), _schema(_TOLD))
                merged = told.repartition(parts, "shard").groupBy("shard").applyInArrow(_merged(length), _schema(_MODEL))
                table = dealt(merged, "ngrams", parts, "shard", table)
        drop(spark, name)
        stats = spark.table(table).where("block is null").groupBy("length").agg(*[F.sum(F.col("stats")[i]).alias(f"s{i}") for i in range(6)]).collect()
    by = {r.length: list(r)[1:] for r in stats}
    (n1, n2, _, _, kinds, seen) = by.get(1, [0] * 6)
    discounts = tuple(_discounts(*by.get(n, [0] * 6)[:4]) for n in (1, 2, 3))
    d = discounts[0]
    unknown = (d[0] * n1 + d[1] * n2 + d[2] * (kinds - n1 - n2)) / seen / (kinds + 1) if seen else 1.0
    return QualityModel(table, parts, discounts, seen, unknown)


def _block_keys(distinct: np.ndarray, places: np.ndarray, bounds: np.ndarray) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """The distinct trigrams, bigrams and words a block needs, each sorted, and where uvw, uv, vw, v and w
    of each word are among them.  uv and v are the vw and w of the word before, or begin a document."""
    words = distinct[places]
    u, v = _before(words, bounds)
    begin = np.array([_BEGIN])
    three, _, uvw, _ = _distinct(_key(u, v, words))
    two, _, vw, _ = _distinct(np.concatenate([_key(begin, begin), _key(v, words)]))
    one, _, w, _ = _distinct(np.concatenate([_key(begin), _key(distinct)]))
    opens = bounds[:-1][bounds[:-1] < bounds[1:]]
    opening, uv, vw = vw[0], vw[:-1].copy(), vw[1:]
    uv[opens] = opening
    first, w = w[0], w[1:][places]
    v = np.concatenate([[first], w[:-1]])[: len(w)]
    v[opens] = first
    return [three, two, one], [uvw, uv, vw, v, w]


def _ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names = {"block": pa.int64(), "shard": pa.int32(), **{f"k{n}": pa.binary() for n in _ASKED}}
    for batch in batches:
        for i in range(len(batch)):
            row = pa.Table.from_batches([batch.slice(i, 1)])
            keys, _ = _block_keys(*_opened(row))
            edges, block = [_shards(k) for k in keys], row.column("block")[0].as_py()
            lists = [_from_lists(k, e) for k, e in zip(keys, edges, strict=True)]
            rows = [(block, s, *x) for s, x in enumerate(zip(*lists, strict=True)) if any(x)]
            yield from _rows(names, rows).to_batches()


def _answer(model: pa.Table, asked: pa.Table) -> pa.Table:
    """For each block that asks, the values of its n-grams in their order."""
    own = {r["length"]: r for r in model.to_pylist()}
    answers = []
    for length, wanted in _ASKED.items():
        keys, ends = _to_lists(asked.column(f"k{length}").to_pylist())
        have = _to_keys(own[length]["keys"]) if length in own else keys[:0]
        at = np.searchsorted(have, keys)
        hit = np.flatnonzero(at < len(have))
        hit = hit[have[at[hit]] == keys[hit]]
        for value in wanted:
            known = _to_counts(own[length][value]) if len(hit) else np.empty(0, np.uint8)
            got = np.zeros(len(keys), known.dtype)
            got[hit] = known[at[hit]]
            answers.append([_from_counts(got[i:j]) for i, j in zip(ends, ends[1:], strict=False)])
    lists = pa.array([list(a) for a in zip(*answers, strict=True)], pa.list_(pa.binary()))
    return pa.table({"block": asked.column("block"), "shard": asked.column("shard"), "answers": lists})


def perplexity(docs: DataFrame, model: QualityModel, *carry: str) -> DataFrame:
    """The ``carry`` columns, n_words and perplexity (null without words) of every whole text."""
    spark = docs.sparkSession
    bounded_batches(spark)
    # rows of blocks are large: they are read one by one
    spark.conf.set("spark.sql.parquet.enableNestedColumnVectorizedReader", "false")
    rows = docs.select(F.col("text"), *[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(carry)])
    turns = max(1, min(SCORING_TURNS, _bytes(rows) // TURN_BYTES))
    (d1, d2, d3), seen, unknown = model.discounts, max(model.seen, 1), model.unknown

    def score(block: pa.Table, said: pa.Table) -> pa.Table:
        distinct, places, bounds = _opened(block)
        _, (uvw, uv, vw, v, w) = _block_keys(distinct, places, bounds)
        got = said.sort_by("shard").column("answers").to_pylist()
        (c3, *two), (c2, *one) = ([_joined([_to_counts(g[i]) for g in got], np.float64) for i in at] for at in ((0, 2, 3, 4, 5), (1, 7, 8, 9, 10)))
        c1 = _joined([_to_counts(g[6]) for g in got], np.float64)

        def step(count, gram, context, at, d, p):
            total, n1, n2, n3 = context
            weight = np.where(total > 0, d[0] * n1 + d[1] * n2 + d[2] * n3, 1.0)
            return (_discounted(count, d)[gram] + weight[at] * p) / np.maximum(total, 1.0)[at]

        p = (_discounted(c1, d1) / seen + unknown)[w]
        p = step(c2, vw, one, v, d2, p)
        p = step(c3, uvw, two, uv, d3, p)
        sums, n = np.concatenate([[0.0], np.cumsum(np.log(p))]), np.diff(bounds)
        with np.errstate(divide="ignore", invalid="ignore"):
            value = np.exp(-(sums[bounds[1:]] - sums[bounds[:-1]]) / n)
        carried = [block.column(f"c{i}").combine_chunks().flatten() for i in range(len(carry))]
        return pa.Table.from_arrays([*carried, pa.array(n), pa.array(value, mask=n == 0)], names=[*carry, "n_words", "perplexity"])

    kept = "".join(f"`{c}` {docs.schema[c].dataType.simpleString()}, " for c in carry)
    own = spark.table(model.table).where("block is null").select("shard", "length", "keys", *VALUES)
    out = []
    with freed_shuffles(spark):
        for turn in range(turns):
            some = rows.where(F.pmod(F.xxhash64(*rows.columns), F.lit(turns)) == turn) if turns > 1 else rows
            name = _blocks(some, model.parts)
            blocks = spark.table(name)
            asked = blocks.select("block", "sizes", "distinct", "places").mapInArrow(_ask, "block long, shard int, " + ", ".join(f"k{n} binary" for n in _ASKED))
            answers = own.groupBy("shard").cogroup(asked.repartition(model.parts, "shard").groupBy("shard")).applyInArrow(_answer, "block long, shard int, answers array<binary>")
            scored = blocks.groupBy("block").cogroup(answers.repartition(model.parts, "block").groupBy("block")).applyInArrow(score, f"{kept}n_words long, perplexity double")
            out.append(materialize(scored, "perplexity"))
            drop(spark, name)
    return spark.read.schema(out[0].schema).parquet(*[p for o in out for p in o.inputFiles()]) if any(o.inputFiles() for o in out) else out[0]


def classify(docs: DataFrame, labels: DataFrame, *, quantile: float = QUANTILE, slack: float = SLACK) -> DataFrame:
    """doc_id, lang, n_words, perplexity, threshold, kept for every row.

    ``labels`` (doc_id, quality): documents of quality 1 are trusted.  A language with too few
    trusted documents, and a null one, uses the threshold over all languages; without any trusted
    document nothing is dropped.  Texts without words (null, empty, blank) have a null perplexity
    and are not kept.  Repeated rows are judged each; an empty table gives no rows; other columns
    are ignored."""
    narrow = documents(docs, "doc_id", "text", "lang")
    good = broadcast_if_small(labels.where("quality = 1").select("doc_id").distinct())
    trusted = narrow.join(good, "doc_id", "left_semi")
    aside = F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(CALIBRATION_FOLD)) == 0, F.lit(False))
    model = train(trusted.where(~aside))
    try:
        scored = perplexity(narrow, model, "doc_id", "lang")
    finally:
        model.drop(docs.sparkSession)
    held = scored.where(aside & F.col("perplexity").isNotNull()).join(good, "doc_id", "left_semi")
    of_lang = held.where("lang is not null").groupBy("lang").agg(F.count("*").alias("n"), (F.percentile_approx("perplexity", F.lit(quantile), F.lit(10_000)) * slack).alias("own")).where(F.col("n") >= LEAST_CALIBRATION).select("lang", "own")
    overall = held.agg(F.percentile_approx("perplexity", F.lit(quantile), F.lit(10_000))).first()[0]
    joined = scored.join(broadcast_if_small(of_lang), "lang", "left")
    threshold = F.coalesce("own", F.lit(float("inf") if overall is None else overall * slack))
    return joined.select("doc_id", "lang", "n_words", "perplexity", threshold.alias("threshold"), F.coalesce(F.col("perplexity") <= threshold, F.lit(False)).alias("kept"))
