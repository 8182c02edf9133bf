"""The pipeline stage by stage against plain Python on the smallest table."""

import os
import sys
from collections import defaultdict

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from test_llm_operators import SF_TINY, WORD, base_secrets, brute_components, brute_lines, docs_of  # noqa: E402

import corpus_pipeline  # noqa: E402
from eventrules.llm import bpe  # noqa: E402
from eventrules.llm.common import materialize  # noqa: E402


def test_near_copies_of_four_fifths_go(spark):
    texts = []
    for page in range(20):
        one = [f"p{page}w{i}" for i in range(300)]
        two = list(one)
        for at in range(20, 20 + 6 * 40, 40):  # six words, 30 of 296 shingles: similarity 0.816
            two[at] = f"p{page}x{at}"
        texts += [" ".join(one), " ".join(two)]
    assert len({c for _, c in brute_components(texts, 80).values()}) == 20 and len({c for _, c in brute_components(texts).values()}) == 40
    kept = corpus_pipeline.near_dedup(spark, docs_of(spark, texts), SF_TINY)
    assert sorted(r.doc_id for r in kept.collect()) == list(range(0, 40, 2))


def test_stages(spark):
    docs = spark.read.parquet(f"{SF_TINY}/documents.parquet")
    columns, kept = docs.columns, []
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before = {r.doc_id: r for r in docs.collect()}
        docs = materialize(stage(spark, docs, SF_TINY), name)
        after = {r.doc_id: r for r in docs.collect()}
        assert docs.columns == columns and set(after) <= set(before) and len(after) == docs.count()
        ids = sorted(before)
        texts = [before[i].text for i in ids]
        if name == "language_id":
            assert {i: r.text for i, r in after.items()} == {i: before[i].text for i in after}
            assert all(any(c.isalpha() for c in before[i].text or "") for i in after) and len(after) > 0.95 * len(before)
        elif name == "line_dedup":
            gone = brute_lines(texts)
            want = {i: "\n".join(x for at, x in enumerate(t.split("\n")) if at not in gone[n]) for n, (i, t) in enumerate(zip(ids, texts, strict=True))}
            assert {i: r.text for i, r in after.items()} == {i: t for i, t in want.items() if WORD.search(t) or t == before[i].text}
        elif name == "near_dedup":
            roots = brute_components(texts)
            assert set(after) == {ids[n] for n, (_, c) in roots.items() if n == c}
        elif name == "secret_scan":
            assert set(after) == set(before)
            changed = {i for i in ids if after[i].text != before[i].text}
            assert all(base_secrets(before[i].text) for i in changed) and all("<secret>" in after[i].text for i in changed)
        kept.append(len(after))
    pieces = defaultdict(int)
    for p in corpus_pipeline.STAGES[-1][1](spark, docs, SF_TINY).collect():
        pieces[p.doc_id] += p.length
    ids = bpe.ids_of()
    assert dict(pieces) == {r.doc_id: len(ids(r.text)) // 4 + 1 for r in docs.collect()}
    assert corpus_pipeline.run(spark, SF_TINY).select("doc_id").distinct().count() == kept[-1]


def test_stages_on_odd_tables(spark):
    schema = "doc_id long, text string, lang string, source string, n_chars int"
    words = " ".join(f"word{i}" for i in range(60))
    data = [
        (1, words, "en", "a", 1), (1, "another text of the same number, long enough to be a line", "en", "a", 1), (None, words, "en", "b", 1), (None, "no number here but words and token = 0f1e2d3c4b5a69788796a5b4", "en", "b", 1),
        (2, words, "en", "a", 1), (2, words, "en", "a", 1), (3, None, None, None, None), (4, "", "en", "a", 0), (5, "123 456", "en", "a", 7), (6, "\n \n", None, None, 3),
    ]
    from pyspark.sql import functions as F

    docs = spark.createDataFrame(data, schema).select("*", F.lit("!").alias("row"), F.lit("!").alias("spans"), F.lit("!").alias("first"))
    columns = list(corpus_pipeline.COLUMNS)
    want = {
        "language_id": [(1, data[0][1]), (1, data[1][1]), (2, words), (2, words), (None, words), (None, data[3][1])],
        "line_dedup": [(1, words), (1, data[1][1]), (None, data[3][1])],  # emptied documents go
        "near_dedup": [(1, words), (1, data[1][1]), (None, data[3][1])],
        "secret_scan": [(1, words), (1, data[1][1]), (None, "no number here but words and <secret>")],
    }
    key = lambda r: (r[0] is None, r[0] or 0, r[1] or "")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        # each stage alone on the odd table, and on an empty one; then one after the other
        alone = stage(spark, docs if name == "language_id" else spark.createDataFrame(data, schema), SF_TINY)
        assert alone.columns == columns and alone.count() <= len(data)
        assert stage(spark, spark.createDataFrame([], schema), SF_TINY).count() == 0
        docs = materialize(stage(spark, docs, SF_TINY), name)
        assert sorted(((r.doc_id, r.text) for r in docs.collect()), key=key) == sorted(want[name], key=key), name
    pack = corpus_pipeline.STAGES[-1][1]
    assert sum(r.length for r in pack(spark, docs, SF_TINY).collect()) == sum(len(bpe.ids_of()(r.text)) // 4 + 1 for r in docs.collect())
    assert pack(spark, spark.createDataFrame([], schema), SF_TINY).count() == 0
    raw = pack(spark, spark.createDataFrame(data, schema), SF_TINY).groupBy("doc_id").agg(F.sum("length").alias("n")).collect()
    assert {r.doc_id: r.n for r in raw if r.doc_id in (3, 4)} == {3: 1, 4: 1} and len(raw) == 7
