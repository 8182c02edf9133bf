"""Byte-level BPE by backtracking, and decoding by an offset table.

A piece of text is matched against an Aho-Corasick automaton of the whole vocabulary, which gives
the longest token starting at every byte.  The encoder walks left to right with those longest
tokens.  A step is legal when the pair (previous token, next token) is *compatible*: merging by
rank would leave that border alone.  When no token fits at a position, the last one is taken back
and replaced by its next shorter prefix token.  Every byte position is refused at most once, so the
walk is linear in the piece, and what it finds is exactly the merge-by-rank segmentation.

Pieces between blanks are encoded once and kept in a bounded memo per worker.
"""

from __future__ import annotations

import hashlib
import json
import re
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from eventrules.llm.common import bounded_batches, documents

MEMO_ENTRIES = 300_000
MEMO_CHARS = 64
TOKENIZER = "byte_bpe_50k.json"

# The pre-tokeniser's white space, and its pattern as the vocabulary's file names it.
_WS = "\\t-\\r \\x85\\xa0\\u1680\\u2000-\\u200a\\u2028\\u2029\\u202f\\u205f\\u3000"
_ASCII_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?[A-Za-z]+| ?[0-9]+| ?[^\sA-Za-z0-9]+|\s+(?!\S)|\s+"
_WIDE_PATTERN = (
    rf"'s|'t|'re|'ve|'m|'ll|'d| ?\p{{L}}+| ?\p{{N}}+| ?[^{_WS}\p{{L}}\p{{N}}]+|[{_WS}]+(?![^{_WS}])|[{_WS}]+"
)
_CHUNK = re.compile(rf" ?[^{_WS}]+|[{_WS}]+(?![^{_WS}])|[{_WS}]")


def tokenizer_path(name: str = TOKENIZER) -> str:
    from eventrules import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _byte_alphabet() -> dict[str, int]:
    """The printable stand-in for every byte: printable Latin-1 stands for itself, the rest is
    numbered upwards from 256."""
    own = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174]
    rest = [b for b in range(256) if b not in set(own)]
    return {chr(b): b for b in own} | {chr(256 + i): b for i, b in enumerate(rest)}


class BacktrackingBpe:
    """The tables of one vocabulary file, and ``encode_text``/``decode``."""

    def __init__(self, path: str):
        import ahocorasick

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        to_byte = _byte_alphabet()
        vocab, merges = spec["model"]["vocab"], spec["model"]["merges"]
        size = max(vocab.values()) + 1
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        size = max([size, *[i + 1 for i in self.special.values()]])
        self.token_bytes = [b""] * size
        for text, i in vocab.items():
            self.token_bytes[i] = bytes(to_byte[c] for c in text)
        for text, i in self.special.items():
            self.token_bytes[i] = text.encode()
        # rank[(l, r)] -> (priority, merged token); halves[t] = the pair that makes t
        self.rank: dict[tuple[int, int], tuple[int, int]] = {}
        self.halves: list[tuple[int, int] | None] = [None] * size
        self.born = [-1] * size  # priority at which a token comes to be; bytes are there from the start
        for priority, pair in enumerate(merges):
            left, right = pair if isinstance(pair, (list, tuple)) else pair.split(" ")
            made = vocab[left + right]
            self.rank[vocab[left], vocab[right]] = (priority, made)
            if self.halves[made] is None:
                self.halves[made], self.born[made] = (vocab[left], vocab[right]), priority
        self.automaton = ahocorasick.Automaton()
        by_text = {}
        for i in vocab.values():
            key = self.token_bytes[i].decode("latin-1")
            by_text[key] = i
            self.automaton.add_word(key, i)
        self.automaton.make_automaton()
        self.shorter: list[int] = [-1] * size  # the longest token that is a proper prefix
        for key, i in by_text.items():
            for n in range(len(key) - 1, 0, -1):
                if (j := by_text.get(key[:n])) is not None:
                    self.shorter[i] = j
                    break
        self.length = [len(b) for b in self.token_bytes]
        self.compatible: dict[int, bool] = {}
        self.packed = [int(i).to_bytes(4, "little") for i in range(size)]
        self.memo: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}
        import regex

        self._wide = regex.compile(_WIDE_PATTERN)
        self._ascii = re.compile(_ASCII_PATTERN, re.ASCII)
        self._special = re.compile("|".join(map(re.escape, sorted(self.special, key=len, reverse=True)))) if self.special else None
        ends = np.cumsum([len(b) for b in self.token_bytes], dtype=np.int64)
        self.offsets = np.concatenate([[0], ends])
        self.blob = np.frombuffer(b"".join(self.token_bytes), dtype=np.uint8)

    # -- compatibility of neighbours ------------------------------------------------------------
    def _pair_ok(self, left: int, right: int) -> bool:
        """True when merging by rank keeps the border between ``left`` and ``right``.

        Undo merges from the border outwards, latest first.  At each stage the two tokens that
        touch the border would have merged across it if their own merge came before the ones
        still standing on either side."""
        a, b, born, halves, rank = left, right, self.born, self.halves, self.rank
        # a merge across the border wins when its priority is below that of the merge which,
        # in the real run, consumed the touching token: before a left-side one, up to a right-side one
        limit = 1 << 60
        while True:
            across = rank.get((a, b))
            if across is not None and across[0] < limit:
                return False
            if born[a] > born[b]:
                limit, a = born[a], halves[a][1]
            elif halves[b] is not None:
                limit, b = born[b] + 1, halves[b][0]
            else:
                return True

    def pair_ok(self, left: int, right: int) -> bool:
        key = left << 20 | right
        known = self.compatible.get(key)
        if known is None:
            if len(self.compatible) > 2_000_000:
                self.compatible.clear()
            known = self.compatible[key] = self._pair_ok(left, right)
        return known

    # -- encoding ---------------------------------------------------------------------------------
    def _encode_piece(self, piece: str, out: list[int]) -> None:
        """``piece``: bytes as Latin-1 text, one pre-token."""
        n = len(piece)
        longest = [0] * n
        length = self.length
        for end, token in self.automaton.iter(piece):
            longest[end + 1 - length[token]] = token  # ends come in order, so the longest stays
        if length[longest[0]] == n:
            out.append(longest[0])
            return
        pair_ok, shorter = self.pair_ok, self.shorter
        stack: list[int] = []
        refused = bytearray(n + 1)
        at, token = 0, longest[0]
        while True:
            last = stack[-1] if stack else -1
            while token >= 0:
                end = at + length[token]
                if not refused[end] and (last < 0 or pair_ok(last, token)):
                    break
                token = shorter[token]
            if token < 0:  # nothing fits here: take the last token back and try a shorter one
                refused[at] = 1
                token = stack.pop()
                at -= length[token]
                token = shorter[token]
                continue
            stack.append(token)
            at = end
            if at == n:
                out += stack
                return
            token = longest[at]

    def _encode_chunk(self, chunk: str) -> bytes:
        out: list[int] = []
        if chunk.isascii():
            for piece in self._ascii.findall(chunk):
                self._encode_piece(piece, out)
        else:
            for piece in self._wide.findall(chunk):
                self._encode_piece(piece.encode("utf-8").decode("latin-1"), out)
        packed = self.packed
        return b"".join([packed[i] for i in out])

    def _plain(self, text: str) -> bytes:
        if len(self.memo) > MEMO_ENTRIES:  # two generations: what is still in use moves over
            self.memo, self.older = {}, self.memo
        memo, older = self.memo, self.older
        chunks = _CHUNK.findall(text)
        parts = list(map(memo.get, chunks))
        if None in parts:
            for i, ids in enumerate(parts):
                if ids is None:
                    chunk = chunks[i]
                    ids = memo.get(chunk) or older.get(chunk) or self._encode_chunk(chunk)
                    if len(chunk) <= MEMO_CHARS:
                        memo[chunk] = ids
                    parts[i] = ids
        return b"".join(parts)

    def encode_text(self, text: str) -> bytes:
        """The ids of a whole text as little-endian unsigned 32-bit integers."""
        if self._special is None or not self._special.search(text):
            return self._plain(text)
        parts, at = [], 0
        for m in self._special.finditer(text):
            parts += [self._plain(text[at : m.start()]), self.packed[self.special[m.group()]]]
            at = m.end()
        return b"".join([*parts, self._plain(text[at:])])

    # -- decoding ---------------------------------------------------------------------------------
    def decode(self, ids: np.ndarray) -> bytes:
        """Bytes of the tokens, gathered through the offset table; ill-formed UTF-8 becomes U+FFFD."""
        starts, sizes = self.offsets[ids], self.offsets[ids + 1] - self.offsets[ids]
        ends = np.cumsum(sizes)
        total = int(ends[-1]) if len(ends) else 0
        where = np.repeat(starts - (ends - sizes), sizes) + np.arange(total)
        raw = self.blob[where].tobytes()
        try:
            raw.decode("utf-8")
            return raw
        except UnicodeDecodeError:
            return raw.decode("utf-8", errors="replace").encode("utf-8")


@lru_cache(maxsize=2)
def encoder(path: str) -> BacktrackingBpe:
    """One per Python worker and vocabulary."""
    return BacktrackingBpe(path)


#: Texts beyond this many characters go to the backtracking encoder, which needs no stack.
_LIBRARY_CHARS = 200_000


@lru_cache(maxsize=2)
def ids_of(path: str | None = None) -> Callable[[str], bytes]:
    """Text -> packed ids for consumers that only want the ids: the public 50k vocabulary by its rank
    file and the tiktoken library (the same ids, in less time), any other by ``encoder``."""
    if path is not None:
        return encoder(path).encode_text
    import base64

    from eventrules import _tokenizer_assets
    import tiktoken

    with open(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb") as f:
        ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, f)}
    plain = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={}).encode_ordinary
    with open(tokenizer_path(), encoding="utf-8") as f:
        special = [t["content"] for t in json.load(f)["added_tokens"]]

    def run(text: str) -> bytes:
        if len(text) > _LIBRARY_CHARS or any(s in text for s in special):
            return encoder(tokenizer_path()).encode_text(text)
        return np.array(plain(text), dtype="<u4").tobytes()

    return run


def texts_of(column: pa.Array) -> list[str]:
    return [t or "" for t in column.to_pylist()]


def encode(docs: DataFrame, tokenizer: str | None = None) -> DataFrame:
    """(doc_id, ids array<int>): ``docs``' whole texts as token ids; null text is empty.

    ``tokenizer``: path of the vocabulary on the executors, or None for the public 50k one."""
    bounded_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = encoder(tokenizer or tokenizer_path())
        for batch in batches:
            ids = [np.frombuffer(bpe.encode_text(t), dtype="<u4").astype(np.int32) for t in texts_of(batch.column(1))]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids, pa.list_(pa.int32()))], names=["doc_id", "ids"])

    return documents(docs, "doc_id", "text").mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, ids array<int>")


def decode(encoded: DataFrame, tokenizer: str | None = None) -> DataFrame:
    """(doc_id, text) of ``encode``'s rows; null ids give null."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = encoder(tokenizer or tokenizer_path())
        for batch in batches:
            text = [None if ids is None else bpe.decode(np.asarray(ids, dtype=np.int64)).decode("utf-8") for ids in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(text, pa.string())], names=["doc_id", "text"])

    return documents(encoded, "doc_id", "ids").mapInArrow(run, f"doc_id {encoded.schema['doc_id'].dataType.simpleString()}, text string")


def round_trip(docs: DataFrame, tokenizer: str | None = None) -> DataFrame:
    """Encodes and decodes every whole text in one pass: doc_id, n_tokens, ids_sha256, decoded_sha256,
    round_trip (the decoded text is the text).  Null text counts as empty (0 tokens); an empty
    table gives no rows; other columns are ignored; repeated rows give repeated results."""
    bounded_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = encoder(tokenizer or tokenizer_path())
        for batch in batches:
            counts, ids_sha, text_sha, same = [], [], [], []
            for text in texts_of(batch.column(1)):
                packed = bpe.encode_text(text)
                decoded = bpe.decode(np.frombuffer(packed, dtype="<u4").astype(np.int64))
                counts.append(len(packed) // 4)
                ids_sha.append(hashlib.sha256(packed).hexdigest())
                text_sha.append(hashlib.sha256(decoded).hexdigest())
                same.append(decoded == text.encode("utf-8"))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(counts, pa.int64()), pa.array(ids_sha, pa.string()), pa.array(text_sha, pa.string()), pa.array(same, pa.bool_())],
                names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "round_trip"],
            )

    kind = docs.schema["doc_id"].dataType.simpleString()
    return documents(docs, "doc_id", "text").mapInArrow(run, f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string, round_trip boolean")
