"""Quality rules judged by host, in DataFrame expressions alone.

Every document is measured against a few rules.  Failures are counted per host; a host's failure
rate is shrunk towards the corpus by a beta prior whose two parameters come from the moments of the
rates of all hosts, so that a host with three pages is not condemned by two of them.  A host fails a
rule when its shrunk rate is above a limit; there, documents that break that rule themselves go.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from eventrules.llm.common import broadcast_if_small, documents, materialize

_BLANKS = r" \t\n\u000b\u000c\r"
SYMBOLS = "#*$%&|<>"


@dataclass(frozen=True)
class Rules:
    """Rule names with SQL over the measures; ``limit``: shrunk failure rate beyond which a host fails."""

    rules: tuple[tuple[str, str], ...] = (
        ("symbols", "n_symbols > 0.2 * n_words"),
        ("dup_lines", "n_dup_lines > 0.3 * n_lines"),
        ("word_length", "n_words > 0 and (word_chars < 2.5 * n_words or word_chars > 14 * n_words)"),
        ("repeats", "100 * n_repeat_words > 50 * n_words"),
        ("short", "n_words < 50"),
    )
    limit: float = 0.5


def _repeats(mark: str = "xxhash64(s.w[i], s.w[i + 1], s.w[i + 2])") -> str:
    """SQL: words of ``w`` in three-word windows that occur twice or more.

    Windows are 64-bit keys, a hash with the position in the low bits: sorting brings equal windows
    together, and the words themselves decide.  Where windows of one hash differ, the words are
    sorted instead, as an unlike one may lie between two equal ones."""
    position = lambda x: f"cast({x} & (shiftleft(1L, s.b) - 1) as int)"
    same = " and ".join(f"s.w[{position('x')} + {j}] = s.w[{position('y')} + {j}]" for j in range(3))
    keys = f"sort_array(transform(sequence(0, size(s.w) - 3), i -> shiftleft({mark}, s.b) | cast(i as bigint)))"
    near = f"""filter(zip_with(slice(o, 1, greatest(size(o) - 1, 0)), slice(o, 2, greatest(size(o) - 1, 0)), (x, y) ->
        if(shiftrightunsigned(x, s.b) <> shiftrightunsigned(y, s.b), null, if({same}, array({position('x')}, {position('y')}), array(-1)))), q -> q is not null)"""
    exact = """element_at(transform(array(sort_array(transform(sequence(0, size(s.w) - 3), i ->
        named_struct('a', s.w[i], 'b', s.w[i + 1], 'c', s.w[i + 2], 'i', i)))), o ->
        filter(zip_with(slice(o, 1, greatest(size(o) - 1, 0)), slice(o, 2, greatest(size(o) - 1, 0)), (x, y) ->
            if(x.a = y.a and x.b = y.b and x.c = y.c, array(x.i, y.i), null)), q -> q is not null)), 1)"""
    found = f"element_at(transform(array({keys}), o -> {near}), 1)"
    covered = lambda f: f"size(array_distinct(flatten(transform(array_distinct(flatten({f})), p -> array(p, p + 1, p + 2)))))"
    return f"""element_at(transform(array(named_struct('w', w, 'b', cast(ceil(log2(size(w) + 1)) as int))), s ->
        element_at(transform(array({found}), f -> if(array_contains(flatten(f), -1), {covered(exact)}, {covered('f')})), 1)), 1)"""


def measure(docs: DataFrame, *carry: str, repeats: str | None = None) -> DataFrame:
    """The ``carry`` columns and each text's n_words, word_chars, n_symbols, n_lines, n_dup_lines,
    n_repeat_words (all long).  Null text counts as empty: all zero; rows are measured each; an
    empty table gives no rows.  ``repeats``: other SQL for n_repeat_words."""
    rows = docs.select(*[F.col(f"`{c}`") for c in carry], F.coalesce("text", F.lit("")).alias("_t"))
    split = rows.select(
        *[F.col(f"`{c}`") for c in carry], "_t",
        F.expr(rf"if(length(btrim(_t, '{_BLANKS}')) = 0, cast(array() as array<string>), split(btrim(_t, '{_BLANKS}'), '[\\x20\\x09-\\x0D]+', -1))").alias("w"),
        F.expr(rf"filter(split(_t, '\n', -1), l -> length(btrim(l, '{_BLANKS}')) > 0)").alias("l"),
    )
    return split.select(
        *[F.col(f"`{c}`") for c in carry],
        F.expr("cast(size(w) as bigint)").alias("n_words"),
        F.expr(f"cast(length(translate(_t, '{_BLANKS}', '')) as bigint)").alias("word_chars"),
        F.expr(f"cast(length(_t) - length(translate(_t, '{SYMBOLS}', '')) as bigint)").alias("n_symbols"),
        F.expr("cast(size(l) as bigint)").alias("n_lines"),
        F.expr("cast(size(l) - size(array_distinct(l)) as bigint)").alias("n_dup_lines"),
        F.expr(f"cast(if(size(w) < 3, 0, {repeats or _repeats()}) as bigint)").alias("n_repeat_words"),
    )


def host_verdicts(measured: DataFrame, host: str, rules: Rules = Rules()) -> DataFrame:
    """host, n, and for every rule its failures, shrunk rate and whether the host fails it."""
    names = [n for n, _ in rules.rules]
    counted = measured.groupBy(F.col(f"`{host}`").alias("host")).agg(F.count("*").alias("n"), *[F.sum(F.expr(f"cast({test} as int)")).alias(f"f_{name}") for name, test in rules.rules])
    moments = counted.agg(*[x for n in names for x in (F.avg(F.col(f"f_{n}") / F.col("n")).alias(f"m_{n}"), F.var_samp(F.col(f"f_{n}") / F.col("n")).alias(f"v_{n}"))]).first()
    out = counted
    for n in names:
        mean, variance = moments[f"m_{n}"] or 0.0, moments[f"v_{n}"] or 0.0
        mean = min(max(mean, 1e-4), 1 - 1e-4)
        weight = min(max(mean * (1 - mean) / variance - 1 if variance > 0 else 1000.0, 2.0), 1000.0)
        rate = (F.col(f"f_{n}") + F.lit(mean * weight)) / (F.col("n") + F.lit(weight))
        out = out.withColumn(f"rate_{n}", rate).withColumn(f"bad_{n}", rate > rules.limit)
    return out


def judge(docs: DataFrame, host: str = "source", rules: Rules = Rules()) -> DataFrame:
    """One row per document: doc_id, the measures, base_failed, host_failed, kept.

    ``base_failed``: under 50 words, or more than half of the words in repeated windows.  Null
    hosts are one host; null, empty and blank texts fail; repeated rows count each; an empty table
    gives no rows; other columns are ignored."""
    measured = materialize(measure(documents(docs, "doc_id", "text", host).withColumnRenamed(host, "host"), "doc_id", "host"), "measures")
    names = [n for n, _ in rules.rules]
    verdicts = host_verdicts(measured, "host", rules).where(" or ".join(f"bad_{n}" for n in names)).select(F.col("host").alias("bad_host"), *[f"bad_{n}" for n in names])
    joined = measured.join(broadcast_if_small(verdicts), F.col("host").eqNullSafe(F.col("bad_host")), "left")
    broken = F.expr(" or ".join(f"coalesce(bad_{name}, false) and ({test})" for name, test in rules.rules))
    base = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    return joined.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", base.alias("base_failed"), broken.alias("host_failed"), (~base & ~broken).alias("kept"))
