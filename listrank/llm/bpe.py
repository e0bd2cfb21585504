"""Byte-level BPE encoding and decoding.

Each pre-token is merged by a segment tree over its byte positions. A leaf holds the rank of the
pair that starts there, an inner node the least rank below it, so the leftmost least pair is found
by one descent and each merge costs two or three point updates on the live neighbours: O(n log n)
for a pre-token of n bytes, whatever its length. Up to ``SHORT`` bytes a plain list of the pairs' ranks is
faster, as its least entry is found without a step in Python.

The contract's pre-token rule never joins what stands on both sides of a lone blank between two non-blank
characters, so a text falls apart there into chunks whose ids do not depend on the rest. Chunks
repeat, and a two-generation cache of bounded size keeps their ids. Under any other rule the text is
matched as a whole.

Defined results: null text counts as empty (no ids); repeated rows and ties get equal ids; empty
tables give empty results; other columns are not read and may have any name.
"""

from __future__ import annotations

import base64
import re
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

NO_RANK = 1 << 60
#: Entries of one cache generation (two are kept): bounds a worker's memory.
CACHE_ENTRIES = 300_000
#: Bytes of a pre-token that is merged by a plain list.
SHORT = 64
#: Rows that go back to Spark at once.
ROWS_OUT = 1_000

_LONE_BLANK = re.compile(r"(?<=\S) (?=\S)")


def load_ranks(raw: bytes) -> dict[bytes, int]:
    """Ranks from the lines 'base64 rank' of a tiktoken file."""
    return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, raw.splitlines()) if token}


def merge_short(piece: bytes, ranks: dict[bytes, int]) -> list[int]:
    """``merge`` for few bytes: all pairs' ranks in one list."""
    get = ranks.get
    parts = [piece[i : i + 1] for i in range(len(piece))]
    pairs = [get(piece[i : i + 2], NO_RANK) for i in range(len(piece) - 1)]
    while pairs and (least := min(pairs)) != NO_RANK:
        i = pairs.index(least)
        del pairs[i]
        parts[i] += parts.pop(i + 1)
        if i < len(pairs):
            pairs[i] = get(parts[i] + parts[i + 1], NO_RANK)
        if i:
            pairs[i - 1] = get(parts[i - 1] + parts[i], NO_RANK)
    return [ranks[p] for p in parts]


def merge(piece: bytes, ranks: dict[bytes, int], longest: int) -> list[int]:
    """Ids of one pre-token: repeated merging of the leftmost pair of least rank.

    A tree entry is rank * size + position, so the root names the leftmost least pair by itself.
    """
    n = len(piece)
    if n == 1:
        return [ranks[piece]]
    get = ranks.get
    size = 1 << (n - 1).bit_length()
    shift = size.bit_length() - 1
    tree = [NO_RANK] * (2 * size)
    for i in range(n - 1):
        rank = get(piece[i : i + 2])
        if rank is not None:
            tree[size + i] = rank << shift | i
    level = size
    while level > 1:
        tree[level >> 1 : level] = map(min, tree[level : 2 * level : 2], tree[level + 1 : 2 * level : 2])
        level >>= 1
    ends = list(range(1, n + 1))  # of the token that starts at a live position
    before = list(range(-1, n - 1))

    def update(leaf: int, stop: int) -> None:
        """The pair from ``leaf`` to ``stop`` is now the one that starts at ``leaf``; 0: none does."""
        rank = get(piece[leaf:stop]) if 0 < stop - leaf <= longest else None
        key = NO_RANK if rank is None else rank << shift | leaf
        node = size + leaf
        tree[node] = key
        while node > 1:
            other = tree[node ^ 1]
            node >>= 1
            if other < key:
                key = other
            if tree[node] == key:
                return
            tree[node] = key

    while (top := tree[1]) != NO_RANK:
        i = top & (size - 1)
        j = ends[i]
        stop = ends[i] = ends[j]
        update(j, 0)
        if stop < n:
            before[stop] = i
            update(i, ends[stop])
        else:
            update(i, 0)
        if before[i] >= 0:
            update(before[i], stop)
    out, i = [], 0
    while i < n:
        out.append(ranks[piece[i : ends[i]]])
        i = ends[i]
    return out


class _Chunks(dict):
    """chunk -> ids, filled on a miss; the older generation is dropped when the younger is full."""

    def __init__(self, encode_chunk, entries: int):
        super().__init__()
        self.old: dict = {}
        self.encode_chunk, self.entries = encode_chunk, entries

    def __missing__(self, chunk):
        ids = self.old.get(chunk)
        if ids is None:
            ids = self.encode_chunk(chunk)
        if len(self) >= self.entries:
            self.old = dict(self)
            self.clear()
        if len(chunk) <= 64:
            self[chunk] = ids
        return ids


class Tokenizer:
    """Encoder and decoder for one vocabulary and one pre-token pattern."""

    def __init__(self, raw: bytes, pattern: str, cache_entries: int = CACHE_ENTRIES):
        import regex

        self.ranks = load_ranks(raw)
        self.longest = max(map(len, self.ranks), default=1)
        self.rule = regex.compile(pattern)
        self.in_chunks = pattern == default_pattern()
        self.token = {i: t for t, i in self.ranks.items()}
        self.pieces = _Chunks(self._piece, cache_entries)
        self.chunks = _Chunks(self._chunk, cache_entries)

    def find(self, text: str) -> list[str]:
        return [m[0] for m in self.rule.finditer(text)]

    def _piece(self, text: str) -> tuple[int, ...]:
        raw = text.encode("utf-8", "replace")
        known = self.ranks.get(raw)
        if known is not None:
            return (known,)
        return tuple(merge_short(raw, self.ranks) if len(raw) <= SHORT else merge(raw, self.ranks, self.longest))

    def _chunk(self, chunk: str) -> tuple[int, ...]:
        bare = chunk[1:] if chunk[:1] == " " else chunk
        if bare.isalpha():  # one pre-token
            return self.pieces[chunk]
        found = [chunk[:-1], chunk[-1]] if bare[-1:] in (".", ",") and bare[:-1].isalpha() else self.find(chunk)
        return self.pieces[found[0]] if len(found) == 1 else tuple(chain.from_iterable(map(self.pieces.__getitem__, found)))

    def encode(self, text: str) -> list[int]:
        if not text:
            return []
        if not self.in_chunks:
            return list(chain.from_iterable(map(self.pieces.__getitem__, self.find(text))))
        parts = text.split(" ")
        if "" in parts or list(map(str.strip, parts)) != parts:  # some blank is not a lone one
            parts = _LONE_BLANK.split(text)
        first, *rest = parts
        return list(chain(self.chunks[first], chain.from_iterable(map(self.chunks.__getitem__, [" " + x for x in rest]))))

    def decode(self, ids) -> bytes:
        return b"".join(map(self.token.__getitem__, ids))


_loaded: dict[tuple[int, str], Tokenizer] = {}


def tokenizer(raw: bytes, pattern: str) -> Tokenizer:
    """One tokenizer per worker process and vocabulary."""
    key = (hash(raw), pattern)
    if key not in _loaded:
        _loaded[key] = Tokenizer(raw, pattern)
    return _loaded[key]


def default_pattern() -> str:
    from listrank import _tokenizer_assets

    return _tokenizer_assets.PATTERN


def default_vocabulary() -> tuple[bytes, str]:
    """The public multilingual vocabulary of the contract and its pre-token pattern."""
    from listrank import _tokenizer_assets

    with open(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), "rb") as f:
        return f.read(), _tokenizer_assets.PATTERN


def _lists(rows: list[list[int]]) -> pa.Array:
    offsets = np.zeros(len(rows) + 1, np.int32)
    np.cumsum([len(r) for r in rows], out=offsets[1:])
    flat = np.fromiter(chain.from_iterable(rows), np.int32, int(offsets[-1]))
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat))


def encode(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", vocabulary: tuple[bytes, str] | None = None, decode_too: bool = False) -> DataFrame:
    """(id, ids ARRAY<INT>[, decoded BINARY]) for every row; ``decode_too`` decodes the ids again."""
    raw, pattern = vocabulary or default_vocabulary()
    picked = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    kind = picked.schema["id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = tokenizer(raw, pattern)
        for batch in batches:
            for at in range(0, batch.num_rows, ROWS_OUT):
                part = batch.slice(at, ROWS_OUT)
                rows = [own.encode(t) for t in part.column(1).to_pylist()]
                columns = [part.column(0), _lists(rows)]
                if decode_too:
                    columns.append(pa.array([own.decode(ids) for ids in rows], pa.binary()))
                yield pa.RecordBatch.from_arrays(columns, ["id", "ids", "decoded"][: len(columns)])

    out = picked.mapInArrow(run, f"id {kind}, ids array<int>" + ", decoded binary" * decode_too)
    return out.withColumnRenamed("id", id_col)


def decode(encoded: DataFrame, id_col: str = "doc_id", ids_col: str = "ids", vocabulary: tuple[bytes, str] | None = None) -> DataFrame:
    """(id, decoded BINARY) from stored ids; null ids decode to no bytes."""
    raw, pattern = vocabulary or default_vocabulary()
    picked = encoded.select(F.col(id_col).alias("id"), F.coalesce(F.col(ids_col), F.array().cast("array<int>")).alias("ids"))
    kind = picked.schema["id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = tokenizer(raw, pattern)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([own.decode(x) for x in batch.column(1).to_pylist()], pa.binary())], ["id", "decoded"])

    return picked.mapInArrow(run, f"id {kind}, decoded binary").withColumnRenamed("id", id_col)


def digests(docs: DataFrame) -> DataFrame:
    """The contract's row per document: token count and the digests of ids and decoded bytes."""
    full = encode(docs, decode_too=True)
    return full.select(
        "doc_id",
        F.size("ids").cast("long").alias("n_tokens"),
        F.sha2(F.array_join(F.col("ids").cast("array<string>"), ",").cast("binary"), 256).alias("ids_sha256"),
        F.sha2("decoded", 256).alias("decoded_sha256"),
    )
