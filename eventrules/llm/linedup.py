"""Corpus-wide line de-duplication with edits, in DataFrame expressions alone.

A line goes when an earlier line of the corpus (by doc_id, then position) equals it or is within
``edits`` edits of it.  Equal lines are found by a hash aggregation.  For the others a line is cut
into edits + 1 segments: whichever line is near must hold one of them unchanged, at nearly the same
place.  Segment keys and the keys of the substrings where a segment of a line of each possible
length may lie meet in one aggregation, which leaves the few keys that join different lines.  There,
lines are first tried against the earliest line under their key, then those still unresolved
against all that share a key.  Pairs whose two-character sequences differ in too many places are
given up after a few bit operations; the others are decided by a bit-parallel automaton over the
2 * edits + 1 diagonals, after the common head and tail have been cut off.

Rows go by a number of their own: they may repeat a doc_id, or have none.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from eventrules.llm.common import broadcast_if_small, join_hot, materialize, numbered

_BLANKS = r" \t\n\u000b\u000c\r"
_PROBE_STEPS = 12  # characters after which a hopeless pair is given up
SHARE_PAIRS = 1 << 18  # pairs under one key that one share of it compares, at least


ADDED = ("n_lines", "n_removed", "n_near")


@dataclass(frozen=True)
class LineRule:
    """``edits``: allowed edit distance; ``least``: code points from which a line is judged."""

    edits: int = 2
    least: int = 24


def _combinations(rule: LineRule, probe: bool) -> str:
    """SQL: array<struct<i, shorter, shift, probe>> of a line's segments, or of the substrings where a
    segment of a line of each possible length may lie.  A match shifts a segment by at most the
    edits to its left, and leaves at most the edits to its right for the difference in length."""
    k, rows = rule.edits, []
    for i in range(k + 1):
        if not probe:
            rows.append((i, 0, 0))
        else:
            rows += [(i, d, s) for d in range(k + 1) for s in range(max(-i, d - (k - i)), min(i, d + (k - i)) + 1)]
    return ", ".join(f"named_struct('i', {i}, 'shorter', {d}, 'shift', {s}, 'probe', {str(probe).lower()})" for i, d, s in rows)


def _keyed(rows: DataFrame, rule: LineRule, least: int, *carry: str) -> DataFrame:
    """``carry``, probe and key of ``rows`` (u: code points of four bytes each, n: their number, c: a
    combination)."""
    m = rule.edits + 1
    cut = rows.select(*carry, "u", "n", F.col("c.i").alias("i"), F.col("c.shift").alias("shift"), F.col("c.probe").alias("probe"), (F.col("n") - F.col("c.shorter")).alias("length"))
    cut = cut.where(F.col("length") >= least).withColumn("each", F.expr(f"cast(length div {m} as int)")).withColumn("longer", F.expr(f"{m} - length % {m}"))
    cut = cut.withColumn("start", F.expr("i * each + greatest(0, i - longer) + shift")).withColumn("size", F.expr("each + if(i >= longer, 1, 0)"))
    cut = cut.where("start >= 0 and start + size <= n")
    return cut.select(*carry, "probe", F.expr("xxhash64(i, length, substring(u, 4 * start + 1, 4 * size))").alias("key"))


def within_edits(a: str, b: str, edits: int) -> str:
    """SQL: whether two strings are within ``edits`` edits."""
    k, width = edits, 2 * edits + 1
    powers = ", ".join(str(1 << p) for p in range(20, -1, -1))
    head = f"aggregate(array({powers}), 0, (h, p) -> if(h + p <= least(length(q.a), length(q.b)) and substring(q.a, h + 1, p) = substring(q.b, h + 1, p), h + p, h))"
    tail = f"aggregate(array({powers}), 0, (h, p) -> if(h + p <= least(length(q.a), length(q.b)) and substring(q.a, length(q.a) - h - p + 1, p) = substring(q.b, length(q.b) - h - p + 1, p), h + p, h))"
    bound = lambda value, name, body: f"element_at(transform(array({value}), {name} -> {body}), 1)"
    match = " + ".join(f"if(j + {d} between 1 and length(r.a) and substring(r.a, j + {d}, 1) = substring(r.b, j, 1), {1 << (d + k)}, 0)" for d in range(-k, k + 1))
    first = ", ".join(f"'r{e}', {sum(1 << (d + k) for d in range(e + 1))}" for e in range(k + 1))
    full = (1 << width) - 1
    new = ["(s.r0 & x)"]
    for e in range(1, k + 1):
        new.append(f"(((s.r{e} & x) | s.r{e - 1} | shiftright(s.r{e - 1}, 1) | shiftleft({new[-1]}, 1)) & {full})")
    step = bound(match, "x", "named_struct(" + ", ".join(f"'r{e}', {v}" for e, v in enumerate(new)) + ")")
    run = lambda upto: f"aggregate(sequence(1, {upto}), named_struct({first}), (s, j) -> {step}, s -> s.r{k})"
    # an automaton without a state after the first characters never gets one again
    whole = f"(shiftright({run('length(r.b)')}, length(r.a) - length(r.b) + {k}) & 1) = 1"
    decide = f"if(length(r.b) = 0 or length(r.a) = 0, greatest(length(r.a), length(r.b)) <= {k}, if(length(r.b) > {_PROBE_STEPS} and {run(_PROBE_STEPS)} = 0, false, {whole}))"
    no_tail = bound(tail, "h", "named_struct('a', substring(q.a, 1, length(q.a) - h), 'b', substring(q.b, 1, length(q.b) - h))")
    no_head = bound(head, "h", "named_struct('a', substring(q.a, h + 1), 'b', substring(q.b, h + 1))")
    cut = bound(f"named_struct('a', {a}, 'b', {b})", "q", bound(no_head, "q", bound(no_tail, "r", decide)))
    return f"(abs(length({a}) - length({b})) <= {k} and {cut})"


def _bigrams(line: str) -> str:
    """SQL: a word in which each two-character sequence of a line flips one of 64 bits.  An edit
    touches at most two sequences of the old line and two of the new one: four bits."""
    bits = "aggregate(sequence(1, length(u) - 4, 4), 0L, (h, i) -> h ^ shiftleft(1L, cast(xxhash64(substring(u, i, 8)) & 63 as int)))"
    return f"element_at(transform(array(encode({line}, 'UTF-32')), u -> if(length(u) < 8, 0L, {bits})), 1)"


def _lines(docs: DataFrame, row: str, rule: LineRule) -> DataFrame:
    """ord (doc_id and position as one number), row, at, line, n, k1, k2 of every judged line."""
    # a row without a doc_id comes after all that have one, by its number
    by = F.coalesce(F.col("doc_id").cast("decimal(22,0)"), F.expr("cast(9223372036854775808 as decimal(22,0))") + F.col(f"`{row}`").cast("decimal(20,0)"))
    rows = docs.select(by.cast("decimal(22,0)").alias("_by"), F.col(f"`{row}`").alias("_row"), F.posexplode(F.split(F.col("text"), "\n", -1)).alias("at", "line"))
    rows = rows.withColumn("n", F.length("line")).where((F.col("n") >= rule.least) & F.expr(f"length(btrim(line, '{_BLANKS}')) > 0"))
    order = F.col("_by") * F.lit(1 << 32).cast("decimal(10,0)") + F.col("at").cast("decimal(10,0)")
    return rows.select(order.cast("decimal(38,0)").alias("ord"), F.col("_row").alias("row"), "at", "line", "n", F.xxhash64("line").alias("k1"), F.xxhash64(F.lit(1), "line").alias("k2"))


def near_lines(lines: DataFrame, rule: LineRule) -> DataFrame:
    """k1, k2 of the lines that have an earlier different line within the edits."""
    coded = lines.select("ord", "k1", "k2", "line", "n", F.encode("line", "UTF-32").alias("u"))
    both = f"array({_combinations(rule, False)}, {_combinations(rule, True)})"
    keyed = _keyed(coded.withColumn("c", F.explode(F.expr(both))), rule, rule.least, "ord", "k1", "k2", "line")
    met = keyed.groupBy("key").agg(F.min("k1").alias("lo"), F.max("k1").alias("hi"), F.bit_or(F.when(F.col("probe"), 2).otherwise(1)).alias("sides"))
    keys = materialize(met.where("lo < hi and sides = 3").select("key"), "segment-keys")
    cand = materialize(keyed.join(broadcast_if_small(keys), "key").groupBy("key", "probe", "k1", "k2").agg(F.min("ord").alias("ord"), F.first("line").alias("line")), "segment-lines")
    texts = cand.groupBy("k1", "k2").agg(F.first("line").alias("line"))
    texts = materialize(texts.select("k1", "k2", "line", F.expr(_bigrams("line")).alias("bits")), "segment-texts")
    cand = cand.drop("line")
    near_enough = lambda a, b: f"bit_count(bits_{a} ^ bits_{b}) <= {4 * rule.edits} and {within_edits(f'line_{a}', f'line_{b}', rule.edits)}"

    # first against the earliest line under each key
    heads = cand.groupBy("key", "probe").agg(F.min(F.struct("ord", "k1", "k2")).alias("head")).select("key", (~F.col("probe")).alias("probe"), F.col("head.ord").alias("early_ord"), F.col("head.k1").alias("e1"), F.col("head.k2").alias("e2"))
    tried = cand.join(heads, ["key", "probe"]).where("early_ord < ord and not (k1 = e1 and k2 = e2)").select("k1", "k2", "e1", "e2").distinct()
    tried = materialize(tried, "head-pairs")
    early = texts.select(F.col("k1").alias("e1"), F.col("k2").alias("e2"), F.col("line").alias("line_b"), F.col("bits").alias("bits_b"))
    late = texts.withColumnsRenamed({"line": "line_a", "bits": "bits_a"})
    near = tried.join(late, ["k1", "k2"]).join(early, ["e1", "e2"]).where(near_enough("a", "b"))
    near = materialize(near.select("k1", "k2").distinct(), "near-lines")

    # then the lines still unresolved against all that share a key.  They are compared where they
    # meet: a pair leaves the join only if it is near.  A key with many pairs is a grid of shares:
    # its cut lines are dealt over the rows, its probing lines over the columns, so that of n
    # lines each is copied about the root of n times
    resolved = near.withColumn("open", F.lit(False))
    rows = cand.join(broadcast_if_small(resolved), ["k1", "k2"], "left").withColumn("open", F.coalesce("open", F.lit(True)))
    rows = materialize(rows, "segment-rows")
    stats = rows.groupBy("key").agg(F.count_if(~F.col("probe")).alias("cut"), F.count_if("probe").alias("probed"), F.count_if("open").alias("n_open"), F.min("k1").alias("lo"), F.max("k1").alias("hi")).where("cut > 0 and probed > 0 and n_open > 0 and lo < hi")
    # a share compares side * side pairs; its side grows as the root of the lines under the key
    stats = stats.withColumn("side", F.expr(f"greatest(sqrt({SHARE_PAIRS}), sqrt(cut + probed))"))
    stats = stats.select("key", *[F.expr(f"cast(ceil({c} / side) as int)").alias(f"{c}_shares") for c in ("cut", "probed")])
    live = rows.join(stats, "key").join(texts, ["k1", "k2"])
    share = lambda c: F.pmod(F.xxhash64("k2", "k1"), F.col(f"{c}_shares")).cast("int").alias(f"{c}_share")
    every = lambda c: F.explode(F.sequence(F.lit(0), F.col(f"{c}_shares") - 1)).alias(f"{c}_share")
    named = lambda mark: [F.col(c).alias(f"{c}_{mark}") for c in ("k1", "k2", "ord", "open", "line", "bits")]
    cut = live.where(~F.col("probe")).select("key", share("cut"), every("probed"), *named("a"))
    probed = live.where("probe").select("key", share("probed"), every("cut"), *named("b"))
    met = cut.join(probed, ["key", "cut_share", "probed_share"]).where(f"not (k1_a = k1_b and k2_a = k2_b) and if(ord_a < ord_b, open_b, open_a) and {near_enough('a', 'b')}")
    later = [F.when(F.col("ord_a") < F.col("ord_b"), F.col(f"{k}_b")).otherwise(F.col(f"{k}_a")).alias(k) for k in ("k1", "k2")]
    return near.unionByName(met.select(*later)).distinct()


def duplicate_lines(docs: DataFrame, row: str, rule: LineRule = LineRule()) -> DataFrame:
    """row, at (position from 0), near: the line occurrences that go.  ``row`` names the column of row
    numbers of ``docs``, a stored table."""
    lines = _lines(docs, row, rule)
    near = near_lines(lines, rule).withColumn("near", F.lit(True))
    hashed = materialize(lines.select("row", "at", "ord", "k1", "k2"), "line-keys")
    first = hashed.groupBy("k1", "k2").agg(F.min("ord").alias("first"), F.count("*").alias("copies"))
    verdict = materialize(first.join(near, ["k1", "k2"], "left").where("copies > 1 or near").select("k1", "k2", "first", "copies", F.coalesce("near", F.lit(False)).alias("near")), "line-verdicts")
    marked = join_hot(hashed, verdict, ["k1", "k2"], "copies", hashed.count())
    return marked.where("near or ord <> first").select("row", "at", "near")


def clean(docs: DataFrame, rule: LineRule = LineRule()) -> DataFrame:
    """``docs`` with duplicate lines removed from ``text``, and columns n_lines, n_removed and
    n_near added.

    Lines under ``rule.least`` code points or without a word always stay.  Null text stays null,
    with 0 lines.  Every row is cleaned by its own text; rows that repeat a doc_id count as one
    document: an equal line at the same position is the same line and stays in each.  Rows without
    a doc_id come after all others.  An empty table gives no rows; all other columns are carried
    along, but for ones of the added names."""
    stored, row = numbered(docs, "line-docs")
    gone = duplicate_lines(stored, row, rule).groupBy("row").agg(F.collect_set("at").alias("_gone"), F.count_if("near").alias("_near"))
    gone = materialize(gone.withColumnRenamed("row", row), "gone-lines")
    joined = stored.join(broadcast_if_small(gone, 48 + 4 * F.size("_gone")), row, "left")
    left = "transform(array_except(sequence(0, size(l) - 1), _gone), i -> l[i])"
    kept = F.expr(f"if(_gone is null, text, element_at(transform(array(split(text, '\\n', -1)), l -> array_join({left}, '\\n')), 1))")
    return joined.select(
        *[F.col(f"`{c}`") if c != "text" else kept.alias("text") for c in docs.columns if c not in ADDED],
        F.coalesce(F.size(F.split("text", "\n", -1)), F.lit(0)).cast("long").alias("n_lines"),
        F.coalesce(F.size("_gone"), F.lit(0)).cast("long").alias("n_removed"),
        F.coalesce("_near", F.lit(0)).cast("long").alias("n_near"),
    )


def digest(cleaned: DataFrame) -> DataFrame:
    return cleaned.select("doc_id", "n_lines", "n_removed", "n_near", F.length(F.coalesce("text", F.lit(""))).cast("long").alias("n_chars_kept"), F.sha2(F.coalesce("text", F.lit("")), 256).alias("clean_sha256"))
