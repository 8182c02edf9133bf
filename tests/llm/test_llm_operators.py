"""The training-data operators against brute force, libraries and odd tables."""

import hashlib
import math
import os
import random
import re
import sys
import tracemalloc
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
SF_TINY = "/root/testdata/sf0.001"

from eventrules.llm import bpe, components, exactdup, hostrules, language, linedup, neardup, packing, pii, quality, secretscan  # noqa: E402
from eventrules.llm.wordhash import column_words  # noqa: E402

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def docs_of(spark, texts, lang="en", source="s"):
    return spark.createDataFrame([(i, t, lang, source, len(t or "")) for i, t in enumerate(texts)], SCHEMA)


@pytest.fixture(scope="module")
def sample(spark):
    return spark.read.parquet(f"{SF_TINY}/documents.parquet")


@pytest.fixture(scope="module")
def rows(sample):
    return {r.doc_id: r for r in sample.collect()}


# -- odd tables: nulls, empty and long texts, ties, repeated rows, clashing columns ---------------------
@pytest.fixture(scope="module")
def odd(spark):
    long_text = " ".join(f"word{i % 977}" for i in range(60_000)) + " " + "x" * 300_000
    data = [
        (1, None, None, None, None), (2, "", "en", "a", 0), (3, " \n\t ", None, "a", 4), (4, long_text, "en", None, 1),
        (5, "one two three four five six", "en", "a", 27), (5, "one two three four five six", "en", "a", 27), (6, "one two three four five six", "de", "b", 27),
        (7, "\n\n\n", "en", "b", 3), (8, "tiny", None, "b", 4), (None, "no id here but a text of some words", "en", "a", 9), (9, "\U0001f600 é\x00ß <|endoftext|> ſ", "fr", "c", 5),
    ]
    base = spark.createDataFrame(data, SCHEMA)
    clash = ["rep", "key", "n", "row", "t", "u", "w", "host", "owner", "spans", "n_lines", "ids", "size", "component", "at", "score", "lang_pred", "kept", "head", "norm"]
    from pyspark.sql import functions as F

    return base.select("*", *[F.lit(f"{c}!").alias(c) for c in clash])


LABELS = "doc_id long, quality int, toxic int"
PER_DOCUMENT = {
    "bpe": lambda d, s: bpe.round_trip(d),
    "neardup": lambda d, s: neardup.near_duplicates(d),
    "quality": lambda d, s: quality.classify(d, s.createDataFrame([(5, 1, 0), (6, 1, 0)], LABELS)),
    "exactdup": lambda d, s: exactdup.exact_duplicates(d),
    "pii": lambda d, s: pii.digest(pii.find(d)),
    "language": lambda d, s: language.identify(d),
    "secrets": lambda d, s: secretscan.digest(secretscan.scan(d)),
    "redact": lambda d, s: secretscan.redact(d),
    "mask": lambda d, s: pii.mask(d),
    "hostrules": lambda d, s: hostrules.judge(d),
    "linedup": lambda d, s: linedup.digest(linedup.clean(d)),
}


@pytest.mark.parametrize("name", PER_DOCUMENT)
def test_odd_tables(spark, odd, name):
    assert PER_DOCUMENT[name](odd, spark).count() == 11
    assert PER_DOCUMENT[name](odd.limit(0), spark).count() == 0


def test_packing_odd_tables(odd):
    assert packing.pack(odd.limit(0)).count() == 0
    assert packing.pack(odd).groupBy("doc_id").count().count() == 10


@pytest.fixture(scope="module")
def doubles(spark):
    """One doc_id with several texts, rows without a doc_id, rows repeated in full, clashing names."""
    from pyspark.sql import functions as F

    secret, other = "token = 0f1e2d3c4b5a69788796a5b4", "token = 9a8b7c6d5e4f30211203f4e5"
    base = " ".join(f"base{i}" for i in range(40))
    line = "a line of boilerplate that stands in many documents"
    data = [
        (1, f"{base} {secret} end\n{line}", "en", "o1", 1), (1, f"quite another text without anything to hide, {len(base)} words or so", "en", "o1", 1),
        (None, f"no id and {other} in it\n{line}", "en", "o2", 2), (None, f"{base} {secret} end\n{line}", "en", "o1", 3),
        (2, f"{base} {secret} end\n{line}", "en", "o1", 1), (2, f"{base} {secret} end\n{line}", "en", "o1", 1), (3, None, None, None, None), (3, "", None, None, 0), (4, f"x\n{line}\ny", "de", "o3", 4),
    ]
    clash = ["row", "_row", "spans", "gone", "near", "first", "component", "c0", "text_", "ord", "example", "owner", "mark"]
    return spark.createDataFrame(data, SCHEMA).select("*", *[F.lit(f"{c}!").alias(c) for c in clash]), data, clash


def test_rows_of_one_doc_id_are_redacted_by_their_own_spans(spark, doubles):
    docs, data, clash = doubles
    got = secretscan.redact(docs)
    assert got.columns == docs.columns
    want = Counter()
    for i, t, *_ in data:
        want[i, t and t.replace("token = 0f1e2d3c4b5a69788796a5b4", "<secret>").replace("token = 9a8b7c6d5e4f30211203f4e5", "<secret>")] += 1
    rows = got.collect()
    assert Counter((r.doc_id, r.text) for r in rows) == want and all(r[c] == f"{c}!" for r in rows for c in clash)
    assert {r.n_chars for r in rows if r.doc_id == 4} == {4} and secretscan.redact(docs.limit(0)).count() == 0


def test_rows_of_one_doc_id_are_cleaned_by_their_own_lines(spark, doubles):
    docs, data, clash = doubles
    line = "a line of boilerplate that stands in many documents"
    got = linedup.clean(docs).collect()
    texts = Counter((r.doc_id, r.text) for r in got)
    first = data[0][1]
    assert texts[1, first] == 1 and texts[1, data[1][1]] == 1  # the first row by doc_id keeps its lines
    assert texts[2, ""] == 2 and texts[None, ""] == 1 and texts[None, data[2][1].split("\n")[0]] == 1
    assert texts[4, "x\ny"] == 1 and texts[3, None] == 1 and texts[3, ""] == 1 and sum(texts.values()) == len(data)
    assert all(r[c] == f"{c}!" for r in got for c in clash) and first.endswith(line)


def test_rows_of_one_doc_id_are_compared_by_their_own_text(spark, doubles):
    docs, data, clash = doubles
    got = neardup.near_duplicates(docs).collect()
    by = defaultdict(list)
    for r in got:
        by[r.doc_id].append(r)
    assert sorted(r.n_shingles for r in by[1]) == sorted(len(brute_set(t)) for i, t, *_ in data if i == 1)
    linked = [r for r in got if r.component_id == 1 and r.n_shingles == len(brute_set(data[0][1]))]
    assert sorted((r.doc_id is None, r.doc_id or 0) for r in linked) == [(False, 1), (False, 2), (False, 2), (True, 0)]
    assert sum(r.first for r in linked) == 1 and all(r.kept == (r.doc_id == 1) for r in linked)
    alone = [r for r in by[None] if r.component_id is None]
    assert len(alone) == 1 and alone[0].kept and alone[0].first
    left = neardup.distinct_documents(docs)
    rows = left.collect()
    assert left.columns == docs.columns and Counter((r.doc_id, r.text) for r in rows) == Counter((i, t) for i, t, *_ in (data[0], data[1], data[2], data[6], data[7], data[8]))
    assert all(r[c] == f"{c}!" for r in rows for c in clash)


def brute_set(text):
    w = WORD.findall((text or "").lower())
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def test_a_null_only_component_keeps_one_row(spark):
    same = " ".join(f"w{i}" for i in range(30))
    docs = spark.createDataFrame([(None, same, "en", "s", 1)] * 3 + [(None, None, "en", "s", 1)] * 2, SCHEMA)
    got = neardup.near_duplicates(docs).collect()
    assert all(r.component_id is None and r.kept for r in got) and sum(r.first for r in got) == 3
    assert neardup.distinct_documents(docs).count() == 3


# -- 1: BPE --------------------------------------------------------------------------------------------
def test_bpe_is_the_library():
    from tokenizers import Tokenizer

    path = bpe.tokenizer_path()
    library, mine, quick = Tokenizer.from_file(path), bpe.encoder(path), bpe.ids_of()
    rng = random.Random(11)
    pool = "abcdeinorst  \n\t'sSdlLmvreREVM019.,#$%é ñß日本\x1c\x85​　😀Ⅷ²ſ́\r\xa0|<>"
    texts = ["".join(rng.choice(pool) for _ in range(rng.randint(0, 40))) for _ in range(1500)] + ["a" * 500, "", "x<|endoftext|>y", "<|endoftext|>" * 2, " " * 300 + "a"]
    for text in texts:
        want = library.encode(text, add_special_tokens=False).ids
        assert np.frombuffer(mine.encode_text(text), "<u4").tolist() == want == np.frombuffer(quick(text), "<u4").tolist(), repr(text)
        assert mine.decode(np.array(want, dtype=np.int64)).decode() == library.decode(want, skip_special_tokens=False)
    cut = library.encode("日本語", add_special_tokens=False).ids[:1]
    assert mine.decode(np.array(cut, dtype=np.int64)).decode() == library.decode(cut, skip_special_tokens=False)


def test_ids_of_long_texts_are_the_library_s():
    from tokenizers import Tokenizer

    rng = random.Random(3)
    text = " ".join(rng.choice(["word", "naïve", "日本", "x" * 9, "12", "don't", "\n\n"]) for _ in range(60_000))
    assert len(text) > bpe._LIBRARY_CHARS
    want = Tokenizer.from_file(bpe.tokenizer_path()).encode(text, add_special_tokens=False).ids
    assert np.frombuffer(bpe.ids_of()(text), "<u4").tolist() == want


def test_bpe_round_trip(sample, rows):
    for r in bpe.round_trip(sample).collect():
        assert r.round_trip and r.decoded_sha256 == hashlib.sha256((rows[r.doc_id].text or "").encode()).hexdigest()
    back = bpe.decode(bpe.encode(sample.limit(20)))
    assert all(r.text == rows[r.doc_id].text for r in back.collect())


# -- 2: near-duplicates --------------------------------------------------------------------------------
def near_copies(seed=3):
    rng = random.Random(seed)
    texts = []
    for family in range(6):
        base = [f"w{rng.randint(0, 5000)}" for _ in range(120)]
        for _ in range(25):
            copy = list(base)
            for _ in range(rng.randint(0, 3 + family)):
                copy[rng.randrange(len(copy))] = f"w{rng.randint(0, 5000)}"
            texts.append(" ".join(copy))
        texts += [" ".join(base)] * 3
    return [*texts, "a b c", "A B c", "a b", "", None, *[f"alone {i} in the whole wide world" for i in range(30)]]


def brute_components(texts, percent=85):
    low = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})
    sets = []
    for t in texts:
        w = WORD.findall((t or "").translate(low))
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    parent = list(range(len(texts)))

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(texts)):
        for j in range(i):
            common = len(sets[i] & sets[j])
            if common and 100 * common >= percent * (len(sets[i]) + len(sets[j]) - common):
                a, b = root(i), root(j)
                parent[max(a, b)] = min(a, b)
    return {i: (len(sets[i]), root(i)) for i in range(len(texts))}


@pytest.mark.parametrize("forest", [neardup.Forest(), neardup.Forest(crowd=5, small=2, block_bytes=4096)])
def test_near_duplicates_by_brute_force(spark, forest):
    texts = near_copies()
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in neardup.near_duplicates(docs_of(spark, texts), forest).collect()}
    assert got == brute_components(texts)


def test_near_duplicates_in_a_crowd(spark):
    # pairs amid unlinked pages of one template share short prefixes, seldom whole ones
    rng = random.Random(12)
    template, texts = [f"t{i}" for i in range(300)], []
    for page in range(50):
        own = list(template)
        for at in rng.sample(range(300), 5):
            own[at] = f"p{page}x{at}"
        near = list(own)
        for at in rng.sample(range(10, 290), 4):
            near[at] = f"q{page}x{at}"
        texts += [" ".join(own), " ".join(near)]
    want = brute_components(texts)
    assert len({c for _, c in want.values()}) > 40
    forest = neardup.Forest(trees=4, least_depth=1)
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in neardup.near_duplicates(docs_of(spark, texts), forest).collect()} == want


def test_near_duplicates_on_the_table(sample, rows):
    ids = sorted(rows)
    want = brute_components([rows[i].text for i in ids])
    got = {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in neardup.near_duplicates(sample).collect()}
    assert got == {ids[i]: (n, ids[c], c == i) for i, (n, c) in want.items()}


def test_components_of_a_chain_and_a_star(spark):
    links = [(i, i + 1) for i in range(40)] + [(100, 100 + i) for i in range(1, 30)] + [(200, 201)]
    got = {r.node: r.component for r in components.components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in range(41)) and all(got[100 + i] == 100 for i in range(30)) and got[201] == 200


def test_word_hashes_do_not_depend_on_blocks():
    texts = ["A b\tc", "", None, "x" * 70_0000 + " y", "a B c " * 200_000, "É é"]
    whole = {}
    for first, words, bounds in column_words(pa.array(texts)):
        for i in range(len(bounds) - 1):
            whole[first + i] = words[bounds[i] : bounds[i + 1]]
    assert [len(whole[i]) for i in range(6)] == [len(WORD.findall(t or "")) for t in texts]
    assert (whole[4][:3] == whole[0]).all() and whole[5][0] != whole[5][1] and len(set(whole[4].tolist())) == 3


# -- 3: quality ----------------------------------------------------------------------------------------
def kneser_ney(train, texts):
    """Interpolated modified Kneser-Ney over plain tuples."""
    words = lambda t: WORD.findall(t.lower())
    three = Counter()
    for t in train:
        w = ["<1>", "<1>", *words(t)]
        three.update(zip(w, w[1:], w[2:], strict=False))
    two, one = Counter((v, w) for _, v, w in three), Counter()
    for _, w in two:
        one[w] += 1

    def discount(table):
        n = [sum(c == i for c in table.values()) for i in range(1, 5)]
        if not n[0] or not n[1]:
            return 0.5, 0.75, 0.9
        y = n[0] / (n[0] + 2 * n[1])
        d = [1 - 2 * y * n[1] / n[0], 2 - 3 * y * n[2] / n[1], 3 - 4 * y * n[3] / n[2] if n[2] else 1.5]
        return tuple(min(max(x, 0.05), i - 0.05) for i, x in enumerate(d, 1))

    d3, d2, d1 = discount(three), discount(two), discount(one)
    pick = lambda d, c: d[min(c, 3) - 1]
    contexts = [defaultdict(list), defaultdict(list)]
    for (u, v, _), c in three.items():
        contexts[0][u, v].append(c)
    for (v, _), c in two.items():
        contexts[1][v].append(c)
    total = sum(one.values())
    spare = sum(pick(d1, c) for c in one.values()) / total / (len(one) + 1)

    def p(u, v, w):
        low = (one[w] - pick(d1, one[w])) / total + spare if w in one else spare
        for table, key, context, d in ((two, (v, w), contexts[1].get(v), d2), (three, (u, v, w), contexts[0].get((u, v)), d3)):
            if context:
                c = table.get(key, 0)
                low = (c - pick(d, c) if c else 0) / sum(context) + sum(pick(d, x) for x in context) / sum(context) * low
        return low

    out = []
    for t in texts:
        w = ["<1>", "<1>", *words(t)]
        logs = [math.log(p(*g)) for g in zip(w, w[1:], w[2:], strict=False)]
        out.append(math.exp(-sum(logs) / len(logs)) if logs else None)
    return out


def test_perplexity_is_kneser_ney(spark):
    rng = random.Random(2)
    vocabulary = [f"v{i}" for i in range(30)]
    train = [" ".join(rng.choices(vocabulary, range(30, 0, -1), k=40)) for _ in range(40)]
    texts = [*train[:3], " ".join(rng.choices(vocabulary, k=20)), "totally unknown words v1 v2", "v1"]
    model = quality.train(docs_of(spark, train))
    got = {r.doc_id: r.perplexity for r in quality.perplexity(docs_of(spark, texts), model, "doc_id").collect()}
    for i, want in enumerate(kneser_ney(train, texts)):
        assert got[i] == pytest.approx(want, rel=1e-4)


def test_quality_counts_all_trusted_text(spark):
    # over six million characters, each document with words of its own: none may score as unseen
    train = [" ".join(f"d{i}x{j % 9}" for j in range(9000)) for i in range(120)]
    assert sum(map(len, train)) > 6_000_000
    model = quality.train(docs_of(spark, train))
    got = {r.doc_id: r.perplexity for r in quality.perplexity(docs_of(spark, [*train, "never seen words"]), model, "doc_id").collect()}
    assert max(got[i] for i in range(len(train))) < 2 < got[len(train)]


def test_quality_separates_labelled_documents(spark):
    d = "/root/testdata/sf0.01"
    labels = spark.read.parquet(f"{d}/labels.parquet")
    got = quality.classify(spark.read.parquet(f"{d}/documents.parquet"), labels).join(labels, "doc_id")
    rate = {r.quality: r.rate for r in got.selectExpr("quality", "cast(kept as int) k").groupBy("quality").agg({"k": "avg"}).withColumnRenamed("avg(k)", "rate").collect()}
    assert rate[1] > 0.97 and rate[0] < 0.2


def test_quality_verdicts_by_brute_force(spark):
    from pyspark.sql import functions as F

    rng = random.Random(8)
    words = {"en": [f"e{i}" for i in range(40)], "fr": [f"f{i}" for i in range(40)]}
    draw = lambda lang, noise: " ".join(rng.choice(words[lang]) if rng.random() > noise else f"z{rng.randint(0, 10**6)}" for _ in range(rng.randint(20, 60)))
    data = [(i, draw(lang, 0.9 if i % 9 == 0 else 0.05), lang, "s", 1) for i in range(420) for lang in [None if i % 50 == 7 else ("en", "fr")[i % 3 == 0]] if lang] + [(900, draw("fr", 0), None, "s", 1), (901, " ", "fr", "s", 1), (902, None, "en", "s", 1)]
    labels = [(i, int(i % 9 != 0 and i % 4 != 0), 0) for i, *_ in data[:-3]]
    got = {r.doc_id: r for r in quality.classify(spark.createDataFrame(data, SCHEMA), spark.createDataFrame(labels, LABELS), quantile=0.9).collect()}
    good = {i for i, q, _ in labels if q}
    aside = {i for i in good if zlib.crc32(str(i).encode()) % quality.CALIBRATION_FOLD == 0}
    text = {i: t for i, t, *_ in data}
    lang = {i: x for i, _, x, *_ in data}
    value = dict(zip(text, kneser_ney([text[i] for i in sorted(good - aside)], [t or "" for t in text.values()]), strict=True))

    def least(ids):  # the smallest value at or above the quantile
        v = sorted(value[i] for i in ids if value[i] is not None)
        return v[math.ceil(0.9 * len(v)) - 1] * quality.SLACK

    own = {x: least([i for i in aside if lang[i] == x]) for x in ("en", "fr") if sum(lang[i] == x for i in aside) >= quality.LEAST_CALIBRATION}
    assert own and len(got) == len(data)
    for i, r in got.items():
        limit = own.get(lang[i], least(aside))
        assert r.threshold == pytest.approx(limit, rel=1e-3)
        if value[i] is None:
            assert r.perplexity is None and not r.kept and r.n_words == 0
        else:
            assert r.perplexity == pytest.approx(value[i], rel=1e-3) and (r.kept == (value[i] <= limit) or abs(value[i] / limit - 1) < 1e-3)
    assert 0 < sum(r.kept for r in got.values()) < len(data)


def test_quality_in_turns_leaves_only_results(spark, sample, monkeypatch):
    """In turns the verdicts are those of one turn; n-grams, blocks and questions are gone afterwards."""
    from eventrules.llm import common

    labels = spark.read.parquet(f"{SF_TINY}/labels.parquet")
    verdicts = lambda: {r.doc_id: r for r in quality.classify(sample, labels).collect()}
    want, before, tables = verdicts(), set(os.listdir(common.shared_dir(spark))), spark.catalog.listTables()
    monkeypatch.setattr(quality, "TURN_BYTES", 100_000, raising=False)
    got, left = verdicts(), set(os.listdir(common.shared_dir(spark))) - before
    assert got.keys() == want.keys() and len(left) > 1
    assert all(name.startswith("perplexity-") for name in left) and spark.catalog.listTables() == tables
    for i, r in got.items():
        assert r.kept == want[i].kept and r.n_words == want[i].n_words and r.perplexity == pytest.approx(want[i].perplexity, rel=1e-9)


def test_packed_numbers_come_back():
    rng = np.random.default_rng(3)
    for keys in (np.unique(rng.integers(0, 1 << 64, 1000, dtype=np.uint64)), np.array([0, (1 << 64) - 1], np.uint64), np.empty(0, np.uint64)):
        assert (quality._to_keys(quality._from_keys(keys)) == keys).all()
    for counts in ([], [0, 3], [255], [256, 1], [70_000], [1 << 40, 2]):
        assert quality._to_counts(quality._from_counts(quality._narrow(np.array(counts, np.int64)))).tolist() == counts


def test_lists_of_keys_come_back():
    rng = np.random.default_rng(4)
    for n, top in ((0, 9), (1, 9), (2, 1 << 63), (5000, 1 << 63), (5000, 100)):
        keys = np.unique(rng.integers(0, top, n, dtype=np.uint64)) << np.uint64(1)
        ends = quality._shards(keys)
        lists = quality._from_lists(keys, ends)
        assert lists == [quality._from_keys(keys[i:j]) for i, j in zip(ends, ends[1:], strict=False)]
        got, at = quality._to_lists(lists)
        assert (got == keys).all() and (at == ends).all() and got.dtype == np.uint64
    assert len(quality._to_lists([])[0]) == 0


def test_keys_are_ordered_as_plain_numbers(monkeypatch):
    rng = np.random.default_rng(5)
    few, hashed = rng.integers(0, 60, 3000, dtype=np.uint64), rng.integers(0, 1 << 64, 3000, dtype=np.uint64)
    for keys in (few, hashed, np.append(hashed, hashed + np.uint64(1)), hashed[:0], hashed[:1]):  # close keys tie in the leading bits
        distinct, places, at, count = quality._distinct(keys)
        want = np.unique(keys, return_counts=True)
        assert (distinct == want[0]).all() and (count == want[1]).all() and (keys[places] == distinct).all() and (distinct[at] == keys).all()
    monkeypatch.setattr(np, "argsort", None)  # hashes never need the slower sort
    assert (quality._distinct(np.repeat(hashed, 2))[0] == np.unique(hashed)).all()


# -- 4: exact duplicates -------------------------------------------------------------------------------
def test_exact_duplicates(spark):
    texts = ["a b", "ab", "a  b", "c", None, "", " ", "A b", "x" * 50 + " y", "x" * 50 + "y"] + ["many"] * 300
    drop = dict.fromkeys(map(ord, " \t\n\x0b\x0c\r"))
    groups = defaultdict(list)
    for i, t in enumerate(texts):
        groups[(t or "").translate(drop)].append(i)
    want = {}
    for norm, ids in groups.items():
        keep = min(ids, key=lambda i: (-len(texts[i] or ""), i))
        for i in ids:
            want[i] = (keep, len(ids), i == keep, hashlib.sha256(norm.encode()).hexdigest())
    got = {r.doc_id: (r.keep_id, r.group_size, r.kept, r.text_sha256) for r in exactdup.exact_duplicates(docs_of(spark, texts).repartition(5)).collect()}
    assert got == want


# -- 5: personal data ----------------------------------------------------------------------------------
BASE_PII = (
    ("email", re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), lambda m: True),
    ("ip", re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), lambda m: all(int(x) <= 255 for x in m.split("."))),
    ("card", re.compile(r"[0-9]([\x20-]?[0-9])+"), lambda m: 14 <= len(re.sub(r"\D", "", m)) <= 19 and luhn(re.sub(r"\D", "", m))),
    ("phone", re.compile(r"\+[0-9][\x20().0-9-]+[0-9]"), lambda m: 10 <= len(re.sub(r"\D", "", m)) <= 15),
)


def luhn(d):
    return sum(int(x) if i % 2 == 0 else (2 * int(x) - 9 if x >= "5" else 2 * int(x)) for i, x in enumerate(reversed(d))) % 10 == 0


def base_pii(text):
    spans = [(m.start(), k, n, m.end()) for k, (n, p, ok) in enumerate(BASE_PII) for m in p.finditer(text or "") if ok(m[0])]
    return ",".join(f"{n}:{s}:{e}" for s, _, n, e in sorted(spans))


def test_personal_data_by_brute_force(spark, sample, rows):
    rng = random.Random(4)
    bits = ["a@b.c", "a@b.c_d@e.f", "x@y", "@", "1.2.3.4", "300.1.1.1", "1.2.3.4.5.6.7.8", "0001.2.3.4", "4111 1111 1111 1111", "4111111111111111", "4111-1111-1111-1112", " ", "+1 (310) 555-4510", "+1", "é", "5", "-", ".", "😀", "GB82 WEST 1234 5698 7654 32", "GB82WEST12345698765433", "1" * 40, "+", "\n"]
    texts = ["".join(rng.choice(bits) for _ in range(rng.randint(0, 9))) for _ in range(1500)] + ["1" * 5000, "a." * 3000 + "@", "a@" + "b." * 3000, "+1" + "2" * 5000]
    for df, text_of in ((docs_of(spark, texts), dict(enumerate(texts))), (sample, {i: r.text for i, r in rows.items()})):
        for r in pii.digest(pii.find(df)).collect():
            want = base_pii(text_of[r.doc_id])
            assert r.base_sha256 == hashlib.sha256(want.encode()).hexdigest(), (text_of[r.doc_id], want, r.spans)
            assert [r.n_email, r.n_ip, r.n_card, r.n_phone] == [want.count(f"{k}:") for k in ("email", "ip", "card", "phone")]
    more = pii.digest(pii.find(docs_of(spark, ["pay to iban GB82 WEST 1234 5698 7654 32 now", "GB82 WEST 1234 5698 7654 33"]))).orderBy("doc_id").collect()
    assert more[0].spans == "iban:12:39" and more[1].spans == ""


def test_many_spans_in_one_text(spark):
    # far over the run length of the offset sums, with spans of several kinds and wide characters
    text = " ".join(f"é😀 mail user{i}@host{i}.example.org from 10.0.{i % 256}.1" for i in range(1500))
    r = pii.digest(pii.find(docs_of(spark, [text]))).first()
    assert r.n_email == r.n_ip == 1500 and r.base_sha256 == hashlib.sha256(base_pii(text).encode()).hexdigest()
    masked = pii.mask(docs_of(spark, [text])).first().text
    assert masked == " ".join(["é😀 mail [email] from [ip]"] * 1500)


def test_masking(spark):
    got = pii.mask(docs_of(spark, ["mail a@b.co or 10.0.0.1", None])).orderBy("doc_id").collect()
    assert [r.text for r in got] == ["mail [email] or [ip]", None]


# -- 6: language ---------------------------------------------------------------------------------------
def test_language_held_out_accuracy(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = language.identify(docs).join(docs.select("doc_id", "lang"), "doc_id").collect()
    held = [r for r in got if r.held_out and r.lang is not None and r.lang_pred != "und"]
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) for r in got)
    assert held and sum(r.lang == r.lang_pred for r in held) / len(held) > 0.97
    assert all(0 <= r.score <= 1 for r in got)


def naive_bayes(train, text):
    """Multinomial naive Bayes over the same buckets, document by document: (language, probability)."""
    def grams(t):
        letters = [c.lower() if c.isalpha() and len(c.lower()) == 1 else c if c.isalpha() else " " for c in t]
        for n in language.ORDERS:
            for i in range(len(letters) - n + 1):
                g = letters[i : i + n]
                if (g.count(" ") == 0) if n == 1 else (g.count(" ") < 2):
                    h = n * 0x9E3779B1 & 0xFFFFFFFF
                    for c in g:
                        h = (h ^ ord(c)) * 0x85EBCA6B & 0xFFFFFFFF
                        h ^= h >> 13
                    yield (h * 0xC2B2AE35 & 0xFFFFFFFF) >> 16

    if not any(c.isalpha() for c in text or ""):
        return "und", 0.0
    langs = sorted({x for _, x in train})
    logit = []
    for lang in langs:
        counts = Counter(g for t, x in train if x == lang for g in grams(t))
        total = sum(counts.values()) + language.SMOOTHING * language.BUCKETS
        prior = (1 + sum(x == lang for t, x in train if any(c.isalpha() for c in t))) / (len(langs) + sum(any(c.isalpha() for c in t) for t, _ in train))
        logit.append(math.log(prior) + sum(math.log((counts[g] + language.SMOOTHING) / total) for g in grams(text)))
    best = max(range(len(langs)), key=logit.__getitem__)
    return langs[best], 1 / sum(math.exp(max(x - logit[best], -700)) for x in logit)


def test_language_by_brute_force(spark, monkeypatch):
    rng = random.Random(10)
    syllables = {"aa": ["ka", "lo", "mi", "é"], "bb": ["ka", "tu", "sch", "ß"], "cc": ["lo", "tu", "ñ", "日"]}
    write = lambda x: "".join(rng.choice(syllables[x]) + rng.choice(["", "", " ", ", "]) for _ in range(rng.randint(1, 9)))
    data = [(i, write(x), x if i % 7 else None, "s", 1) for i in range(90) for x in [rng.choice(list(syllables))]] + [(200, None, "aa", "s", 1), (201, " 12 !", "bb", "s", 1), (202, "", None, "s", 1)]
    train = [(t, x) for i, t, x, *_ in data if x is not None and t is not None and zlib.crc32(str(i).encode()) % 4 != 2]
    for columns in (256, 2):  # one table, and several side by side
        monkeypatch.setattr(language, "COLUMNS", columns)
        got = {r.doc_id: r for r in language.identify(spark.createDataFrame(data, SCHEMA)).collect()}
        assert len(got) == len(data)
        for i, t, *_ in data:
            want, score = naive_bayes(train, t)
            assert got[i].held_out == (zlib.crc32(str(i).encode()) % 4 == 2)
            assert got[i].score == pytest.approx(score, abs=1e-3) and (got[i].lang_pred == want or score < 0.51), (i, t)
    model = language.train(docs_of(spark, ["kalomi é lo", "mi lo ka", "é ka"], "aa").unionByName(docs_of(spark, ["tu sch ß", "katu sch"], "bb")))
    texts = [t for _, t, *_ in data] + ["ka " * 500 + "tu sch " * 300, "é" * 700]
    whole = model.scores(texts)
    monkeypatch.setattr(language, "_CHARS", 16)  # texts meet the borders of runs, long ones come in pieces
    monkeypatch.setattr(language, "_GATHERED", 7)
    cut = model.scores(texts)
    assert (whole[0] == cut[0]).all() and whole[1] == pytest.approx(cut[1], abs=1e-6)


def test_language_scores_hold_one_run():
    """What a worker holds beside the texts is that of a run, not of a whole batch."""
    table = np.zeros((language.BUCKETS, 8), np.float32)
    model = language.LanguageModel(tuple("abcdefgh"), (table,), np.zeros(8, np.float32), language.COLUMNS)
    texts = ["some words and more " * 200] * 500
    model.scores(texts[:1])
    tracemalloc.start()
    try:
        model.scores(texts)
        assert tracemalloc.get_traced_memory()[1] < 20 << 20
    finally:
        tracemalloc.stop()


def test_language_without_letters(spark):
    train = docs_of(spark, ["the cat and the dog"] * 8)
    model = language.train(train)
    got = [r.lang_pred for r in language.predict(docs_of(spark, ["123 !?", None, "", "the dog", "a"]), model, "doc_id").orderBy("doc_id").collect()]
    assert got == ["und", "und", "und", "en", "en"]


# -- 7: secrets ----------------------------------------------------------------------------------------
def base_secrets(text):
    assign = re.compile(r"""((?ai:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
    spans = [(m.start(), 0, "assign", m.end()) for m in assign.finditer(text or "") if len(m[2]) >= 6]
    spans += [(m.start(), 1, "access", m.end()) for m in re.finditer(r"AKIA[A-Z0-9]+", text or "") if len(m[0]) >= 20]
    spans += [(m.start(), 2, "hex", m.end()) for m in re.finditer(r"[0-9a-f]+", text or "") if len(m[0]) >= 24]
    return ",".join(f"{n}:{s}:{e}" for s, _, n, e in sorted(spans))


def test_secrets_by_brute_force(spark, sample, rows):
    rng = random.Random(6)
    bits = ["password", "TOKEN", "api_key", "apikey", "ſecret", "toKen", "=", ": ", " = '", '"', "abc123", "zz", "AKIA", "ABCDEFGHIJKLMNOP", "0123456789abcdef", "é", " ", "\n", "ghp_" + "a1" * 18]
    texts = ["".join(rng.choice(bits) for _ in range(rng.randint(0, 10))) for _ in range(1500)]
    for df, text_of in ((docs_of(spark, texts), dict(enumerate(texts))), (sample, {i: r.text for i, r in rows.items()})):
        for r in secretscan.digest(secretscan.scan(df)).collect():
            want = base_secrets(text_of[r.doc_id])
            assert r.base_sha256 == hashlib.sha256(want.encode()).hexdigest(), (text_of[r.doc_id], want)
            assert [r.n_assign, r.n_access, r.n_hex] == [want.count(f"{k}:") for k in ("assign", "access", "hex")]


def test_ownership_separates_examples_from_live_secrets(spark):
    data = [(i, "token = 0f1e2d3c4b5a69788796a5b4", "en", f"o{i}", 1) for i in range(4)] + [(9, "token = 9a8b7c6d5e4f30211203f4e5 end", "en", "o1", 1), (10, "password=aaaaaaaa", "en", "o1", 1)]
    docs = spark.createDataFrame(data, SCHEMA)
    got = {r.doc_id: {s.verdict for s in r.spans} for r in secretscan.scan(docs).collect()}
    assert got[0] == {"example"} and got[9] == {"live"} and got[10] == {"weak"}
    text = {r.doc_id: r.text for r in secretscan.redact(docs).collect()}
    assert text[9] == "<secret> end" and text[0] == data[0][1] and text[10] == data[5][1]


def test_copies_of_one_owner_are_no_examples(spark):
    docs = docs_of(spark, [f"page {i} token = 0f1e2d3c4b5a69788796a5b4" for i in range(40)], source="one")
    assert {s.verdict for r in secretscan.scan(docs).collect() for s in r.spans} == {"live"}
    assert {r.text for r in secretscan.redact(docs).collect()} == {f"page {i} <secret>" for i in range(40)}


def test_short_secrets_of_one_owner_are_redacted(spark):
    values = ["abc123", "aab123c", "letmein1", "hunter22", "aaaaab", "11112222"]
    docs = docs_of(spark, [f"password={v} end" for v in values] + ["key AKIA" + "A" * 16 + " end"])
    assert {r.text for r in secretscan.redact(docs).collect()} == {"<secret> end", "key <secret> end"}


# -- 8: host rules -------------------------------------------------------------------------------------
def measures_of(text):
    w = WORD.findall(text or "")
    at = defaultdict(list)
    for i in range(len(w) - 2):
        at[tuple(w[i : i + 3])].append(i)
    covered = {i + j for found in at.values() if len(found) > 1 for i in found for j in range(3)}
    lines = [x for x in (text or "").split("\n") if WORD.search(x)]
    return len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in text or ""), len(lines) - len(set(lines)), len(covered)


def test_host_rules_by_brute_force(spark, sample, rows):
    rng = random.Random(7)
    texts = ["".join(rng.choice(["a", "b", "é", " ", "  ", "\n", "a b a\n", "#", "|", "\t", "\x0b", "a b c "]) for _ in range(rng.randint(0, 120))) for _ in range(400)]
    for df, text_of in ((docs_of(spark, texts), dict(enumerate(texts))), (sample, {i: r.text for i, r in rows.items()})):
        for r in hostrules.judge(df).collect():
            want = measures_of(text_of[r.doc_id])
            assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == want, repr(text_of[r.doc_id])
            assert r.base_failed == (want[0] < 50 or 100 * want[4] > 50 * want[0])
            assert r.kept == (not r.base_failed and not r.host_failed)


def test_repeated_windows_with_colliding_hashes(spark):
    texts = ["a b c x y z a b c", "aa b c a bb c aa b c d", "a b c", "q w e q w e q w e", "one two six one two ten one two six"]
    colliding = hostrules._repeats("cast(length(concat(s.w[i], s.w[i + 1], s.w[i + 2])) as bigint)")
    got = {r.doc_id: r.n_repeat_words for r in hostrules.measure(docs_of(spark, texts), "doc_id", repeats=colliding).collect()}
    assert got == {i: measures_of(t)[4] for i, t in enumerate(texts)}


def test_small_hosts_are_shrunk(spark):
    good, bad = " ".join(f"word{i}" for i in range(80)), " ".join(f"## || {i}" for i in range(80))
    data = [(i, good, "en", f"h{i % 20}", 1) for i in range(400)] + [(1000 + i, bad, "en", "spam", 1) for i in range(60)] + [(2000, bad, "en", "new", 1)]
    got = {r.doc_id: r.kept for r in hostrules.judge(spark.createDataFrame(data, SCHEMA)).collect()}
    assert not got[1000] and got[2000] and all(got[i] for i in range(400))


# -- 9: packing ----------------------------------------------------------------------------------------
def test_packing_is_complete_and_tight(sample, rows):
    ids = bpe.ids_of()
    pieces = packing.pack(sample, with_ids=True).collect()
    by_doc, by_sequence = defaultdict(list), defaultdict(list)
    for p in pieces:
        by_doc[p.doc_id].append(p)
        by_sequence[p.sequence_id].append(p)
        packed = np.array(p.ids, dtype="<u4").tobytes()
        assert p.ids_crc32 == zlib.crc32(packed) and p.length == len(p.ids) > 0
    for i, r in rows.items():
        parts = sorted(by_doc[i], key=lambda p: p.start)
        whole = ids(r.text or "") + b"\0\0\0\0"
        assert b"".join(np.array(p.ids, dtype="<u4").tobytes() for p in parts) == whole
        assert all(p.doc_tokens == len(whole) // 4 for p in parts) and [p.start for p in parts] == [sum(q.length for q in parts[:k]) for k in range(len(parts))]
    padding = tokens = 0
    for parts in by_sequence.values():
        parts.sort(key=lambda p: p.offset)
        assert [p.offset for p in parts] == [sum(q.length for q in parts[:k]) for k in range(len(parts))]
        total = sum(p.length for p in parts)
        assert total <= 1024
        tokens += total
        padding += 0 if total & (total - 1) == 0 else 1024 - total
    assert padding <= 0.01 * tokens


def test_step_groups_are_balanced_over_tasks(spark):
    rng = random.Random(5)
    texts = [" ".join(["word"] * rng.randint(0, 1500)) for _ in range(1500)]
    pieces = packing.pack(docs_of(spark, texts).repartition(5), pool=32, step_tokens=8192).cache()
    report = {r.tier: r for r in packing.step_report(pieces).collect()}
    sequences = {r.tier: r.sequences for r in packing.padding_report(pieces).collect()}
    assert set(report) <= set(packing.TIERS) and len(report) > 1
    for tier, r in report.items():
        assert r.groups == max(1, math.ceil(sequences[tier] * tier / 8192)) or r.groups == sequences[tier]
        assert r.most_n - r.least_n <= 1
    assert pieces.groupBy("sequence_id").agg({"step_group": "count", "tier": "max"}).count() == sum(sequences.values())
    shorter = pieces.where("tier < 1024").groupBy("sequence_id", "tier").agg({"length": "sum"}).where("`sum(length)` <> tier")
    assert shorter.count() == 0  # a sequence of a shorter tier is full


def test_packing_streams_over_many_small_documents(spark):
    rng = random.Random(1)
    texts = [" ".join(["word"] * rng.randint(0, 700)) for _ in range(3000)]
    pieces = packing.pack(docs_of(spark, texts).repartition(2), pool=64)
    report = packing.padding_report(pieces).agg({"padding": "sum", "tokens": "sum"}).first()
    assert report[0] + report[1] >= 0 and pieces.groupBy("sequence_id").agg({"length": "sum"}).where("`sum(length)` > 1024").count() == 0
    assert min(report) <= 3 * 1024


# -- 10: line duplicates -------------------------------------------------------------------------------
def edit_distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        row, last = [i], row
        for j, y in enumerate(b, 1):
            row.append(min(last[j] + 1, row[-1] + 1, last[j - 1] + (x != y)))
    return row[-1]


def brute_lines(texts, edits=2, least=24):
    seen, gone = [], defaultdict(set)
    for i, t in enumerate(texts):
        for at, line in enumerate((t or "").split("\n")):
            if len(line) >= least and WORD.search(line):
                if any(abs(len(line) - len(s)) <= edits and (s == line or edit_distance(s, line) <= edits) for s in seen):
                    gone[i].add(at)
                seen.append(line)
    return gone


def test_line_duplicates_by_brute_force(spark, monkeypatch):
    rng = random.Random(9)
    alphabet = "abcdefgh é"
    bases = ["".join(rng.choice(alphabet) for _ in range(rng.randint(24, 60))) for _ in range(12)]
    texts = []
    for _ in range(120):
        lines = []
        for _ in range(rng.randint(0, 4)):
            line = list(rng.choice(bases))
            for _ in range(rng.randint(0, 4)):
                at = rng.randrange(len(line))
                kind = rng.randrange(3)
                if kind == 0:
                    line[at] = rng.choice(alphabet)
                elif kind == 1:
                    line.insert(at, rng.choice(alphabet))
                else:
                    del line[at]
            lines.append("".join(line))
        texts.append("\n".join(lines))
    gone = brute_lines(texts)
    want = {i: "\n".join(x for at, x in enumerate(t.split("\n")) if at not in gone[i]) for i, t in enumerate(texts)}
    for pairs in (linedup.SHARE_PAIRS, 3):
        monkeypatch.setattr(linedup, "SHARE_PAIRS", pairs)
        got = {r.doc_id: r.text for r in linedup.clean(docs_of(spark, texts)).collect()}
        assert got == want


def test_many_lines_under_one_segment(spark):
    rng = random.Random(13)
    head = "commonheadcommonhea"
    lines = [head + "".join(rng.choice("abcdefghijklmnopqrstuvwxyz ") for _ in range(32)) for _ in range(2500)]
    near = [x[:30] + "#" + x[31:] for x in lines[::50]]
    got = linedup.clean(docs_of(spark, ["\n".join(lines), "\n".join(near)])).orderBy("doc_id").collect()
    assert got[0].n_removed == 0 and got[1].n_removed == got[1].n_near == len(near)


def test_edit_automaton(spark):
    rng = random.Random(12)
    pairs = []
    for _ in range(800):
        a = "".join(rng.choice("ab") for _ in range(rng.randint(0, 30)))
        b = list(a)
        for _ in range(rng.randint(0, 4)):
            at = rng.randint(0, len(b))
            b[at : at + rng.randint(0, 1)] = rng.choice(["", "a", "b", "é"])
        pairs.append((a, "".join(b)))
    df = spark.createDataFrame(pairs, "a string, b string")
    for edits in (0, 1, 2, 3):
        for r in df.selectExpr("a", "b", f"{linedup.within_edits('a', 'b', edits)} AS near").collect():
            assert r.near == (edit_distance(r.a, r.b) <= edits), (r.a, r.b, edits)
