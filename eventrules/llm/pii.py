"""Personal data, in DataFrame expressions alone.

A regular expression per kind proposes spans, a validator confirms them (octet range, digit count,
Luhn sum, mod-97), and words near a span move its score.  Offsets come from the lengths of the
pieces between matches, so no step leaves the JVM.

The patterns are the base patterns written so that they run in linear time: possessive repeats
where the next item cannot match what is repeated, and a look behind that starts a match at the
head of its run only, which is where the leftmost match of the base pattern starts.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from eventrules.llm.common import documents

_MAILBOX = "[A-Za-z0-9._%+-]"


@dataclass(frozen=True)
class Kind:
    """``hint``: a character without which the pattern cannot match; ``valid``: SQL over ``m``, the
    match; ``score`` before context; ``near``: words before the span that raise it."""

    name: str
    pattern: str
    hint: str
    valid: str
    score: float
    near: str


_DIGITS = "regexp_replace(m, '[^0-9]', '')"
_LUHN = """aggregate(sequence(1, length(d)), 0, (a, i) -> a + if((length(d) - i) % 2 = 0,
    cast(substring(d, i, 1) as int),
    2 * cast(substring(d, i, 1) as int) - if(substring(d, i, 1) >= '5', 9, 0))) % 10 = 0"""
_MOD97 = """aggregate(sequence(1, length(d)), 0, (a, i) -> if(substring(d, i, 1) between '0' and '9',
    (a * 10 + cast(substring(d, i, 1) as int)) % 97,
    (a * 100 + ascii(substring(d, i, 1)) - 55) % 97)) = 1"""


def _with(value: str, test: str) -> str:
    return f"exists(array({value}), d -> {test})"


BASE = (
    Kind("email", rf"(?:\G|(?<!{_MAILBOX})){_MAILBOX}++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++", "@", "true", 0.7, "mail|contact|write|from"),
    Kind("ip", r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++", ".", "forall(split(m, '[.]'), p -> length(ltrim('0', p)) <= 3 and cast(if(length(ltrim('0', p)) <= 3, concat('0', ltrim('0', p)), '999') as int) <= 255)", 0.5, "ip|host|server|address|addr"),
    Kind("card", r"(?<![0-9])(?<![0-9][ -])[0-9](?:[ -]?[0-9]){13,18}+(?![ -]?[0-9])", "", _with(_DIGITS, _LUHN), 0.6, "card|visa|master|credit|pay"),
    Kind("phone", r"\+[0-9][ ().0-9-]+[0-9]", "+", f"length({_DIGITS}) between 10 and 15", 0.5, "tel|phone|call|fax|mobile"),
)
MORE = (
    Kind("iban", r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]){11,30}+(?![A-Za-z0-9])", "", _with("(select_iban)", _MOD97), 0.7, "iban|bank|account|konto"),
)
_IBAN = "concat(substring(replace(m, ' ', ''), 5), substring(replace(m, ' ', ''), 1, 4))"
NEAR = 40  # characters between a span and the last one of its kind that are read for context
NEAR_BONUS = 0.25


def _quoted(pattern: str) -> str:
    return "'" + pattern.replace("\\", "\\\\").replace("'", "\\'") + "'"


STEP = 128  # matches whose offsets are summed in one go


def _placed(gaps: str, matches: str) -> str:
    """SQL: array<struct<start, value, gap>> of matches and the texts before them.

    Appending to an array copies it, so offsets are summed over runs of STEP matches, and then
    inside each run: a text with n matches costs about n * STEP, not the square of n."""
    length = "length(x.gap) + length(x.m)"
    runs = f"transform(sequence(0, cast((size(z) - 1) div {STEP} as int)), b -> slice(z, b * {STEP} + 1, {STEP}))"
    heads = f"""aggregate(rs, named_struct('at', 0L, 'out', cast(array() as array<bigint>)), (a, r) -> named_struct(
        'at', a.at + aggregate(r, 0L, (n, x) -> n + {length}), 'out', array_append(a.out, a.at)), a -> a.out)"""
    inner = f"""aggregate(p.r, named_struct('at', p.at, 'out', cast(array() as array<struct<start:bigint,value:string,gap:string>>)),
        (a, x) -> named_struct('at', a.at + {length}, 'out', array_append(a.out, named_struct('start', a.at + length(x.gap), 'value', x.m, 'gap', x.gap))),
        a -> a.out)"""
    paired = f"zip_with(slice({gaps}, 1, size({matches})), {matches}, (gap, m) -> named_struct('gap', gap, 'm', m))"
    return f"""element_at(transform(array({paired}), z -> element_at(transform(array({runs}), rs ->
        flatten(transform(zip_with(rs, {heads}, (r, at) -> named_struct('r', r, 'at', at)), p -> {inner}))), 1)), 1)"""


def _spans(kind: Kind, rank: int) -> str:
    """SQL: array<struct<start, rank, stop, kind, value, score>> of one kind's confirmed matches."""
    pattern, valid = _quoted(kind.pattern), kind.valid.replace("(select_iban)", _IBAN)
    empty = "cast(array() as array<struct<start:bigint,rank:int,stop:bigint,kind:string,value:string,score:double>>)"
    near = f"if(lower(right(s.gap, {NEAR})) rlike '{kind.near}', {NEAR_BONUS}D, 0D)"
    found = f"regexp_extract_all(t, {pattern}, 0)"
    if kind.hint:
        found = f"if(instr(t, '{kind.hint}') = 0, cast(array() as array<string>), {found})"
    # matches and the texts before them -> offsets; then validation, then context
    checked = f"filter({_placed(f'split(t, {pattern}, -1)', 'ms')}, s -> exists(array(s.value), m -> {valid}))"
    scored = f"transform({checked}, s -> named_struct('start', s.start, 'rank', {rank}, 'stop', s.start + length(s.value), 'kind', '{kind.name}', 'value', s.value, 'score', {kind.score}D + {near}))"
    return f"element_at(transform(array({found}), ms -> if(size(ms) = 0, {empty}, {scored})), 1)"


def find(docs: DataFrame) -> DataFrame:
    """doc_id and spans array<struct<start, rank, stop, kind, value, score>>, by start and rank.

    Offsets are code points, ``stop`` exclusive.  Null and empty texts have no spans; repeated rows
    are scanned each; an empty table gives no rows; other columns are ignored."""
    text = documents(docs, "doc_id", "text").select("doc_id", F.coalesce("text", F.lit("")).alias("t"))
    parts = ", ".join(_spans(k, i) for i, k in enumerate((*BASE, *MORE)))
    return text.select("doc_id", F.expr(f"array_sort(concat({parts}))").alias("spans"))


def _named(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s.kind, s.start.cast("string"), s.stop.cast("string"))), ",")


def _is(kind: str):
    return lambda s: s.kind == kind


def digest(found: DataFrame) -> DataFrame:
    """Counts, digests and the highest score of ``find``'s rows."""
    base = F.filter("spans", lambda s: s["rank"] < len(BASE))
    return found.select(
        "doc_id",
        *[F.size(F.filter("spans", _is(k.name))).cast("long").alias(f"n_{k.name}") for k in BASE],
        F.sha2(_named(base), 256).alias("base_sha256"),
        _named(F.col("spans")).alias("spans"),
        F.coalesce(F.array_max(F.transform("spans", lambda s: s.score)), F.lit(0.0)).alias("top_score"),
    )


def mask(docs: DataFrame, least_score: float = 0.0) -> DataFrame:
    """``docs`` with every span of at least ``least_score`` replaced by its kind in brackets; of spans
    that overlap, the last is replaced and the others stay.  Null texts stay null, every row is
    masked by its own text, an empty table stays empty, all columns stay."""
    parts = ", ".join(_spans(k, i) for i, k in enumerate((*BASE, *MORE)))
    spans = f"reverse(array_sort(filter(concat({parts}), s -> s.score >= {least_score}D)))"
    # from the last span to the first; runs of STEP spans, as appending copies
    chosen = f"""aggregate(transform(sequence(0, cast((size(ss) - 1) div {STEP} as int)), b -> slice(ss, b * {STEP} + 1, {STEP})),
        named_struct('low', 9223372036854775807L, 'out', cast(array() as array<array<struct<start:bigint,stop:bigint,kind:string>>>)),
        (a, r) -> element_at(transform(array(aggregate(r, named_struct('low', a.low, 'out', cast(array() as array<struct<start:bigint,stop:bigint,kind:string>>)),
            (c, s) -> if(s.stop > c.low, c, named_struct('low', s.start, 'out', array_append(c.out, named_struct('start', s.start, 'stop', s.stop, 'kind', s.kind)))))), c ->
            named_struct('low', c.low, 'out', array_append(a.out, c.out))), 1),
        a -> reverse(flatten(a.out)))"""
    # code points of four bytes: a piece is cut out without a walk from the head of the text
    piece = "decode(substring(u, cast(4 * {0} + 1 as int), cast(4 * ({1} - {0}) as int)), 'UTF-32')"
    joined = f"""concat(array_join(zip_with(cs, concat(array(0L), transform(slice(cs, 1, size(cs) - 1), s -> s.stop)), (s, low) ->
        concat({piece.format("low", "s.start")}, '[', s.kind, ']')), ''), {piece.format("element_at(cs, -1).stop", "cast(length(u) div 4 as bigint)")})"""
    built = f"element_at(transform(array(encode(t, 'UTF-32')), u -> element_at(transform(array({chosen}), cs -> {joined}), 1)), 1)"
    masked = f"element_at(transform(array({spans}), ss -> if(size(ss) = 0, t, {built})), 1)"
    return docs.withColumn("text", F.expr(f"element_at(transform(array(text), t -> if(t is null, t, {masked})), 1)"))
