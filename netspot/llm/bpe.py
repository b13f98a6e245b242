"""Byte-level BPE with two tiers: a minimal perfect hash for whole pre-tokens, a heap over linked bytes for the rest.

The hash is built once on the driver by hash and displace: keys fall into small buckets, and each bucket gets
the first displacement that sends its keys to free slots; slots number exactly as many as keys. A slot's stored
bytes are compared, so strangers are told apart. A bucket of one key names its slot outright. A pre-token that is no vocabulary entry is merged: its bytes
form a linked list, a heap holds the ranks of neighbouring pairs, the lowest rank (then the leftmost place) is
merged and stale entries are skipped; n bytes cost n log n. Results of pre-tokens are remembered in each worker
up to a bound. What is broadcast is the vocabulary, whose size does not depend on the data.

Nulls and empty texts have no tokens. Special tokens are never produced. Very long texts and pre-tokens are encoded whole; equal
ranks do not occur, and of equal pairs the leftmost is merged first. Repeated rows are encoded each, an empty table gives an empty
result. ``encode_rows`` keeps extra columns of any name.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import ArrayType, BooleanType, IntegerType, LongType, StructField, StructType

from netspot.llm.common import texts_of
from netspot.shipping import ship

REMEMBER = 300_000  # pre-tokens a worker remembers before the older ones go
LONGEST = 128  # characters of a pre-token worth remembering


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (x.split() for x in f if x.strip())}


class PerfectHash:
    """Minimal perfect hash of byte strings to values (hash and displace, about two keys a bucket)."""

    def __init__(self, values: dict[bytes, int]):
        keys = list(values)
        n = self.n = max(1, len(keys))
        self.n_buckets = n // 2 + 1
        buckets: list[list[bytes]] = [[] for _ in range(self.n_buckets)]
        for k in keys:
            buckets[zlib.crc32(k) % self.n_buckets].append(k)
        self.shift = [0] * self.n_buckets
        self.keys: list[bytes | None] = [None] * n
        self.values = [0] * n
        order = sorted(range(self.n_buckets), key=lambda b: -len(buckets[b]))
        for b in order:
            if len(buckets[b]) < 2:
                break
            pairs = [self._pair(k) for k in buckets[b]]
            d = 0
            while True:
                slots = [self._slot(p, d) for p in pairs]
                if len(set(slots)) == len(slots) and all(self.keys[s] is None for s in slots):
                    break
                d += 1
            self.shift[b] = d
            for k, s in zip(buckets[b], slots, strict=True):
                self.keys[s], self.values[s] = k, values[k]
        free = (i for i, k in enumerate(self.keys) if k is None)
        for b in order:
            if len(buckets[b]) == 1:
                s = next(free)
                self.shift[b] = -1 - s
                self.keys[s], self.values[s] = buckets[b][0], values[buckets[b][0]]

    @staticmethod
    def _pair(key: bytes) -> int:
        return int.from_bytes(hashlib.blake2b(key, digest_size=8).digest(), "little")

    def _slot(self, pair: int, d: int) -> int:
        mixed = ((pair ^ (d * 0x9E3779B97F4A7C15)) * 0xBF58476D1CE4E5B9) & 0xFFFFFFFFFFFFFFFF
        return (mixed ^ (mixed >> 31)) % self.n

    def get(self, key: bytes) -> int | None:
        d = self.shift[zlib.crc32(key) % self.n_buckets]
        s = -1 - d if d < 0 else self._slot(self._pair(key), d)
        return self.values[s] if self.keys[s] == key else None


def merge(piece: bytes, rank_of) -> list[bytes]:
    """The parts into which a piece that is no entry itself is merged; rank_of gives an entry's id or None.

    Parts are linked by their ends: the next part starts where one ends. A part that was taken up has end 0."""
    n = len(piece)
    end, before = list(range(1, n + 1)), list(range(-1, n))
    heap = [(r, i, i + 2) for i in range(n - 1) if (r := rank_of(piece[i : i + 2])) is not None]
    heapq.heapify(heap)
    while heap:
        _, i, stop = heapq.heappop(heap)
        j = end[i]
        if not j or j >= n or end[j] != stop:
            continue  # one of the two is no longer what it was
        end[i], end[j] = stop, 0
        before[stop] = i
        if stop < n and (r := rank_of(piece[i : end[stop]])) is not None:
            heapq.heappush(heap, (r, i, end[stop]))
        k = before[i]
        if k >= 0 and (r := rank_of(piece[k:stop])) is not None:
            heapq.heappush(heap, (r, k, stop))
    out, i = [], 0
    while i < n:
        out.append(piece[i : end[i]])
        i = end[i]
    return out


class Coder(dict):
    """Encodes whole texts; as a dict it remembers the packed ids of pre-tokens, the older half of them apart."""

    def __init__(self, table: PerfectHash, pattern: str):
        super().__init__()
        self.table, self.find = table, regex.compile(pattern).findall
        self.entries = dict(zip(table.values, table.keys, strict=True))
        self.ranks = dict(zip(table.keys, table.values, strict=True))  # of parts, while merging
        self.packed = {k: struct.pack("<I", v) for k, v in self.ranks.items()}
        self.older: dict[str, bytes] = {}

    def __missing__(self, token: str) -> bytes:
        packed = self.older.get(token)
        if packed is None:
            piece = token.encode()
            whole = self.table.get(piece)
            packed = struct.pack("<I", whole) if whole is not None else b"".join([self.packed[p] for p in merge(piece, self.ranks.get)])
        if len(token) <= LONGEST:
            if len(self) >= REMEMBER:
                self.older = dict(self)
                self.clear()
            self[token] = packed
        return packed

    def encode(self, text: str) -> bytes:
        """Ids as little-endian unsigned 32-bit integers."""
        return b"".join(map(self.__getitem__, self.find(text)))

    def decode(self, packed: bytes) -> bytes:
        return b"".join(map(self.entries.__getitem__, np.frombuffer(packed, "<u4").tolist()))


def share_vocabulary(spark: SparkSession, ranks_path: str, pattern: str) -> Broadcast:
    """Builds the hash on the driver, which alone reads the file, and broadcasts it: its size is the vocabulary's, not the data's."""
    return ship(spark).sparkContext.broadcast((PerfectHash(load_ranks(ranks_path)), pattern))


_CODERS: dict[int, tuple] = {}


def _coder(shared: Broadcast) -> Coder:
    value = shared.value
    if id(value) not in _CODERS:
        _CODERS.clear()
        _CODERS[id(value)] = (value, Coder(*value))
    return _CODERS[id(value)][1]


def encode_texts(docs: DataFrame, vocabulary: Broadcast, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id and ``ids`` (packed little-endian unsigned 32-bit integers)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = _coder(vocabulary)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(id_col), pa.array([coder.encode(t) for t in texts_of(b, text_col)], pa.binary())], ["doc_id", "ids"])

    return docs.select(id_col, text_col).mapInArrow(run, "doc_id long, ids binary")


def digest_tokens(encoded: DataFrame, vocabulary: Broadcast) -> DataFrame:
    """Counts the ids, decodes them, and gives digests of both."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = _coder(vocabulary)
        for b in batches:
            ids = b.column("ids").to_pylist()
            sha = [[hashlib.sha256(x).hexdigest() for x in xs] for xs in (ids, map(coder.decode, ids))]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array([len(x) // 4 for x in ids], pa.int64()), pa.array(sha[0], pa.string()), pa.array(sha[1], pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return encoded.mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def encode_rows(docs: DataFrame, vocabulary: Broadcast, text_col: str = "text") -> DataFrame:
    """All columns of ``docs``, then token_ids (array), n_tokens and round_trip (decoding gives the text's bytes back).

    A column that has one of these names is kept under another, with "_" before it; all three together, of these types, are an earlier
    result and replaced. Null texts give an empty array."""
    added = {"token_ids": "array<int>", "n_tokens": "bigint", "round_trip": "boolean"}
    if set(added.items()) <= set(docs.dtypes):  # what an earlier call added
        docs = docs.drop(*added)
    names = list(docs.columns)
    for i, c in enumerate(names):
        if c in added:
            while c in added or c in names:
                c = "_" + c
            names[i] = c
    kept = docs.toDF(*names)
    text_col = names[docs.columns.index(text_col)]
    schema = StructType([*kept.schema.fields, StructField("token_ids", ArrayType(IntegerType())), StructField("n_tokens", LongType()), StructField("round_trip", BooleanType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = _coder(vocabulary)
        for b in batches:
            texts = texts_of(b, text_col)
            packed = [coder.encode(t) for t in texts]
            lengths = np.array([0, *(len(p) // 4 for p in packed)], np.int64)
            ids = pa.ListArray.from_arrays(pa.array(np.cumsum(lengths), pa.int32()), pa.array(np.frombuffer(b"".join(packed), "<i4")))
            same = [coder.decode(p) == t.encode() for p, t in zip(packed, texts, strict=True)]
            yield pa.RecordBatch.from_arrays([*b.columns, ids, pa.array(lengths[1:]), pa.array(same, pa.bool_())], [*b.schema.names, "token_ids", "n_tokens", "round_trip"])

    return kept.mapInArrow(run, schema)
