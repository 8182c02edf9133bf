"""Secret scanning with corpus-wide ownership.

Patterns propose spans in every whole text.  The hash of each candidate value is counted over the
corpus by distinct owners: a value that several of them carry is a copied example, however often;
one that stays with its owner is a live credential, however many copies it has and
however short it is.  Only one character over and over (xxxxxx) is weak: a blank to be filled.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from eventrules.llm.common import bounded_batches, broadcast_if_small, join_hot, materialize

# The base patterns, in the order in which spans of one start are listed.
BASE = ("assign", "access", "hex")
_ASSIGN = re.compile(r"""(?ai:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
_ACCESS = re.compile(r"AKIA[A-Z0-9]{16,}")
_HEX = re.compile(r"[0-9a-f]{24,}")
_MORE = (
    ("github", "gh", re.compile(r"\bgh[pousr]_[A-Za-z0-9]{36,}")),
    ("slack", "xox", re.compile(r"\bxox[abprs]-[A-Za-z0-9-]{20,}")),
    ("pem", "-----BEGIN", re.compile(r"-----BEGIN [A-Z ]*PRIVATE KEY-----[A-Za-z0-9+/=\s]+-----END [A-Z ]*PRIVATE KEY-----")),
)
KINDS = (*BASE, *[k for k, _, _ in _MORE])
_WORDS = (b"passw", b"secret", b"token", b"apikey", b"api_key")

#: A value carried by this many owners is an example.
EXAMPLE_OWNERS = 3
REDACTED = "<secret>"


def find(text: str) -> list[tuple[int, int, str, str]]:
    """(start, end, kind, value) by start, then kind; offsets in code points, end exclusive."""
    found = []
    low = text.encode("utf-8", "replace").lower()
    if any(w in low for w in _WORDS):
        found += [(m.start(), m.end(), "assign", m[1]) for m in _ASSIGN.finditer(text) if len(m[1]) >= 6]
    if "AKIA" in text:
        found += [(m.start(), m.end(), "access", m[0]) for m in _ACCESS.finditer(text)]
    found += [(m.start(), m.end(), "hex", m[0]) for m in _HEX.finditer(text)]
    for kind, hint, pattern in _MORE:
        if hint in text:
            found += [(m.start(), m.end(), kind, m[0]) for m in pattern.finditer(text)]
    return sorted(found, key=lambda x: (x[0], KINDS.index(x[2]), x[1]))


def candidates(docs: DataFrame, *carry: str) -> DataFrame:
    """The ``carry`` columns and spans array<struct<start, stop, kind, mark, varied>> of every row;
    ``mark`` is a 128-bit hash of the value.  Null and empty texts have no spans; rows are scanned
    each; an empty table gives no rows."""
    bounded_batches(docs.sparkSession)
    span = pa.struct([("start", pa.int64()), ("stop", pa.int64()), ("kind", pa.string()), ("mark", pa.string()), ("varied", pa.bool_())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            spans = [
                [{"start": s, "stop": e, "kind": k, "mark": hashlib.blake2b(v.encode("utf-8", "replace"), digest_size=16).hexdigest(), "varied": len(set(v)) > 1} for s, e, k, v in find(t or "")]
                for t in batch.column(0).to_pylist()
            ]
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array(spans, pa.list_(span))], names=[*batch.schema.names[1:], "spans"])

    kept = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in carry)
    return docs.select(F.col("text").alias("_text"), *[F.col(f"`{c}`") for c in carry]).mapInArrow(run, f"{kept}, spans array<struct<start:long,stop:long,kind:string,mark:string,varied:boolean>>")


_SPANS = "array<struct<start:long,stop:long,kind:string,verdict:string>>"


def _judged(made: DataFrame, row: str, owner: str) -> DataFrame:
    """(row, spans with ``verdict``) of the rows of ``made``, a stored table, that have spans.

    Values are counted over distinct owners.  A value that many rows carry is judged where its key
    is broadcast, see ``join_hot``."""
    flat = made.select(F.col(row).alias("row"), F.col(owner).alias("owner"), F.posexplode("spans").alias("at", "span")).select("row", "owner", "at", "span.*")
    spread = materialize(flat.groupBy("mark", "owner").agg(F.count("*").alias("n")).groupBy("mark").agg(F.count("owner").alias("owners"), F.sum("n").alias("copies")), "secret-marks")
    examples = spread.where(F.col("owners") >= EXAMPLE_OWNERS).select("mark", "copies", F.lit(True).alias("example"))
    judged = join_hot(flat, examples, ["mark"], "copies", spread.agg(F.sum("copies")).first()[0] or 0)
    verdict = F.when(F.col("example"), "example").when(F.col("varied"), "live").otherwise("weak")
    per_row = judged.groupBy("row").agg(F.array_sort(F.collect_list(F.struct("at", "start", "stop", "kind", verdict.alias("verdict")))).alias("judged"))
    return per_row.select(F.col("row").alias(row), F.transform("judged", lambda s: F.struct(s.start.alias("start"), s.stop.alias("stop"), s.kind.alias("kind"), s.verdict.alias("verdict"))).alias("spans"))


def scan(docs: DataFrame, *, owner: str = "source") -> DataFrame:
    """One row per row of ``docs``: doc_id, spans (with ``verdict``: example, live or weak).

    Values are counted over the distinct non-null ``owner`` values of all rows.
    Null and empty texts have no spans; a null owner counts for none; rows that repeat a doc_id, or
    have none, are scanned each by their own text; an empty table gives no rows; other columns are
    ignored."""
    rows = docs.select("doc_id", "text", F.col(f"`{owner}`").alias("owner"))
    made = materialize(candidates(rows, "doc_id", "owner").withColumn("row", F.monotonically_increasing_id()), "secrets")
    found = made.select("row", "doc_id").join(_judged(made, "row", "owner"), "row", "left")
    return found.select("doc_id", F.coalesce("spans", F.expr(f"cast(array() as {_SPANS})")).alias("spans"))


def _is(kind: str):
    return lambda s: s.kind == kind


def digest(found: DataFrame) -> DataFrame:
    """Counts and digests of ``scan``'s rows."""
    named = lambda spans: F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s.kind, s.start.cast("string"), s.stop.cast("string"))), ",")
    count = lambda f: F.size(F.filter("spans", f)).cast("long")
    return found.select(
        "doc_id",
        *[count(_is(k)).alias(f"n_{k}") for k in BASE],
        F.sha2(named(F.filter("spans", lambda s: s.kind.isin(*BASE))), 256).alias("base_sha256"),
        named(F.col("spans")).alias("spans"),
        count(lambda s: s.verdict == "live").alias("n_live"),
        count(lambda s: s.verdict == "example").alias("n_example"),
    )


def _cut_out(text: str, spans: list[dict]) -> str:
    """``text`` with its live spans replaced, overlapping ones as one."""
    out, at = [], 0
    for s in sorted((s for s in spans if s["verdict"] == "live"), key=lambda s: (s["start"], s["stop"])):
        if s["start"] >= at:
            out += [text[at : s["start"]], REDACTED]
        at = max(at, s["stop"])
    return "".join([*out, text[at:]])


def redact(docs: DataFrame, *, owner: str = "source") -> DataFrame:
    """``docs`` with every live secret replaced; text lengths in ``n_chars`` follow.

    Overlapping spans are replaced as one.  Every row is changed by its own spans only, whatever
    its doc_id: repeated and missing ones are treated like any other.  Null texts stay null, an
    empty table stays empty, and all rows and columns stay."""
    # names of its own, so that none of the table's clashes
    names = [f"c{i}" for i in range(len(docs.columns))]
    plain = docs.select(*[F.col(f"`{c}`").alias(n) for c, n in zip(docs.columns, names, strict=True)])
    text, of = (names[docs.columns.index(c)] for c in ("text", owner))
    made = materialize(candidates(plain.withColumn("text", F.col(text)), *names).withColumn("row", F.monotonically_increasing_id()), "secrets")
    live = _judged(made.where("size(spans) > 0"), "row", of).where(F.exists("spans", lambda s: s.verdict == "live"))
    found = made.drop("spans").where("size(spans) > 0").join(live, "row")
    size = names[docs.columns.index("n_chars")] if "n_chars" in docs.columns else None
    schema = found.select(*names).schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [_cut_out(t, s) for t, s in zip(batch.column(text).to_pylist(), batch.column("spans").to_pylist(), strict=True)]
            columns = {n: batch.column(n) for n in names} | {text: pa.array(texts, pa.string())}
            if size:
                columns[size] = pa.array([len(t) for t in texts], pa.int64()).cast(columns[size].type)
            yield pa.RecordBatch.from_arrays(list(columns.values()), names=names)

    changed = found.select(*names, "spans").mapInArrow(run, schema)
    same = made.join(broadcast_if_small(live.select("row")), "row", "left_anti").select(*names)
    return same.unionByName(changed).select(*[F.col(n).alias(c) for c, n in zip(docs.columns, names, strict=True)])
