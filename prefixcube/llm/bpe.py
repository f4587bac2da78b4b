"""Byte-level BPE over length-bucketed, padded numpy matrices.

Each bucket holds the distinct pieces of one power-of-two width.  In a round
every row merges its leftmost pair of minimum rank; pair ranks come from an
open-addressing hash table; rows without a mergeable pair leave the matrix and
columns beyond the longest row are cut off.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import arrow_schema, struct

NONE = np.int32(2**31 - 1)
#: Bytes of the widest matrix row; longer pieces go through the same merge order on a heap.
WIDEST = 256
#: Distinct pieces that one worker remembers before it starts afresh.
REMEMBERED = 300_000
#: Largest vocabulary file that is broadcast, in bytes.
VOCABULARY_LIMIT = 64 << 20


class PairTable:
    """(left id, right id) -> merged id, by open addressing with linear probing."""

    def __init__(self, left: np.ndarray, right: np.ndarray, merged: np.ndarray):
        self.bits = max(4, int(len(left) * 2).bit_length())
        self.keys = np.full(1 << self.bits, -1, np.int64)
        self.values = np.full(1 << self.bits, NONE, np.int32)
        key = left.astype(np.int64) << 32 | right
        slot, todo = self._slot(key), np.arange(len(key))
        while len(todo):
            free = self.keys[slot[todo]] == -1
            claim, first = np.unique(slot[todo[free]], return_index=True)
            placed = todo[free][first]
            self.keys[claim], self.values[claim] = key[placed], merged[placed]
            todo = np.setdiff1d(todo, placed, assume_unique=True)
            taken = self.keys[slot[todo]] != key[todo]
            slot[todo[taken]] = (slot[todo[taken]] + 1) & (len(self.keys) - 1)

    def _slot(self, key: np.ndarray) -> np.ndarray:
        return (key.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(64 - self.bits)).astype(np.int64)

    def __getitem__(self, pair: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
        """Merged ids, NONE where a pair does not merge (ids below 0 never do)."""
        key = pair[0].astype(np.int64) << 32 | pair[1]
        out = np.full(key.shape, NONE, np.int32)
        todo = np.flatnonzero((pair[0] >= 0) & (pair[1] >= 0))
        slot = self._slot(key.ravel()[todo])
        flat, want = out.ravel(), key.ravel()[todo]
        while len(todo):
            found = self.keys[slot]
            hit = found == want
            flat[todo[hit]] = self.values[slot[hit]]
            on = ~hit & (found != -1)
            todo, want, slot = todo[on], want[on], (slot[on] + 1) & (len(self.keys) - 1)
        return flat.reshape(key.shape)


class Codec:
    """Encodes and decodes with a file of base64 tokens and ranks."""

    def __init__(self, ranks_file: bytes, pattern: str):
        self.ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, ranks_file.splitlines()) if a}
        self.tokens = [b""] * (max(self.ranks.values()) + 1)
        for token, rank in self.ranks.items():
            self.tokens[rank] = token
        self.pattern = regex.compile(pattern)
        self.byte_ids = np.array([self.ranks[bytes([b])] for b in range(256)], np.int32)
        get, found = self.ranks.get, []
        for token, rank in self.ranks.items():
            for cut in range(1, len(token)):
                if (a := get(token[:cut])) is not None and (b := get(token[cut:])) is not None:
                    found.append((a, b, rank))
        pairs = np.array(found, np.int32).reshape(-1, 3)
        self.pairs = PairTable(pairs[:, 0], pairs[:, 1], pairs[:, 2])
        self.known: dict[str, bytes] = {}

    def _bucket(self, pieces: list[bytes], width: int) -> list[np.ndarray]:
        n = len(pieces)
        ids = np.full((n, width + 1), -1, np.int32)
        length = np.fromiter(map(len, pieces), np.int64, n)
        inside = np.arange(width + 1) < length[:, None]
        ids[inside] = self.byte_ids[np.frombuffer(b"".join(pieces), np.uint8)]
        ranks = self.pairs[ids[:, :-1], ids[:, 1:]]
        out: list[np.ndarray] = [None] * n
        row = np.arange(n)
        while len(row):
            at = ranks.argmin(1)
            best = ranks[np.arange(len(row)), at]
            live = best != NONE
            if not live.all():
                for i in np.flatnonzero(~live):
                    out[row[i]] = ids[i, : length[i]].copy()
                row, ids, ranks, length, at, best = row[live], ids[live], ranks[live], length[live], at[live], best[live]
                if not len(row):
                    break
                used = int(length.max())
                ids, ranks = ids[:, : used + 1], ranks[:, :used]
            r, columns = np.arange(len(row)), np.arange(ids.shape[1])
            source = np.minimum(columns + (columns > at[:, None]), ids.shape[1] - 1)
            ids = np.take_along_axis(ids, source, 1)
            ids[r, at] = best
            length = length - 1
            ids[r, length] = -1
            ranks = np.take_along_axis(ranks, source[:, :-1].clip(max=ranks.shape[1] - 1), 1)
            ranks[r, length - 1] = NONE
            ranks[r, at] = self.pairs[ids[r, at], ids[r, at + 1]]
            before = np.flatnonzero(at > 0)
            ranks[before, at[before] - 1] = self.pairs[ids[before, at[before] - 1], ids[before, at[before]]]
        return out

    def _long(self, piece: bytes) -> np.ndarray:
        """The same order of merges for one long piece, with linked neighbours and a heap."""
        ids = self.byte_ids[np.frombuffer(piece, np.uint8)].tolist()
        n, tokens, get = len(ids), self.tokens, self.ranks.get
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        heap = [(r, i, ids[i], ids[i + 1]) for i in range(n - 1) if (r := get(tokens[ids[i]] + tokens[ids[i + 1]])) is not None]
        heapq.heapify(heap)
        while heap:
            rank, i, a, b = heapq.heappop(heap)
            j = after[i]
            if ids[i] != a or j >= n or ids[j] != b:
                continue
            ids[i], ids[j] = rank, -1
            after[i] = k = after[j]
            if k < n:
                before[k] = i
                if (r := get(tokens[rank] + tokens[ids[k]])) is not None:
                    heapq.heappush(heap, (r, i, rank, ids[k]))
            if (h := before[i]) >= 0 and (r := get(tokens[ids[h]] + tokens[rank])) is not None:
                heapq.heappush(heap, (r, h, ids[h], rank))
        return np.array([x for x in ids if x >= 0], np.int32)

    def learn(self, pieces: Iterable[str]) -> None:
        """Encode distinct pieces and remember their ids as packed 32-bit integers."""
        buckets: dict[int, list[tuple[str, bytes]]] = {}
        for piece in pieces:
            raw = piece.encode()
            if (rank := self.ranks.get(raw)) is not None:
                self.known[piece] = rank.to_bytes(4, "little")
            elif len(raw) > WIDEST:
                self.known[piece] = self._long(raw).astype("<u4").tobytes()
            else:
                buckets.setdefault(max(2, 1 << (len(raw) - 1).bit_length()), []).append((piece, raw))
        for width, members in buckets.items():
            for (piece, _), ids in zip(members, self._bucket([raw for _, raw in members], width), strict=True):
                self.known[piece] = ids.astype("<u4").tobytes()

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids of every text, packed as little-endian unsigned 32-bit integers."""
        if len(self.known) > REMEMBERED:
            self.known.clear()
        split = list(map(self.pattern.findall, texts))
        self.learn(set().union(*split).difference(self.known))
        get = self.known.__getitem__
        return [b"".join(map(get, pieces)) for pieces in split]

    def decode(self, packed: bytes) -> bytes:
        return b"".join(map(self.tokens.__getitem__, np.frombuffer(packed, "<u4").tolist()))


_codecs: dict[tuple[int, str], Codec] = {}


def _codec(blob: bytes, pattern: str) -> Codec:
    key = (hash(blob), pattern)
    if key not in _codecs:
        _codecs[key] = Codec(blob, pattern)
    return _codecs[key]


def _blocks(column: pa.Array, chars: int = 1 << 20) -> Iterator[tuple[int, list[str]]]:
    """Runs of whole texts of about ``chars`` code points (nulls are empty)."""
    first, block, size = 0, [], 0
    for i, x in enumerate(column):
        block.append(text := x.as_py() or "")
        size += len(text)
        if size >= chars:
            yield first, block
            first, block, size = i + 1, [], 0
    if block:
        yield first, block


class BytePairTokenizer:
    """DataFrame operators of one vocabulary file (``path``) and split ``pattern``.

    Null and empty texts give no ids.  Rows, ties and extra columns pass
    through unchanged, repeated rows are encoded each; a column named as an
    output column is replaced.
    """

    def __init__(self, path: str, pattern: str):
        with open(path, "rb") as f:
            self.blob = f.read()
        if len(self.blob) > VOCABULARY_LIMIT:
            raise ValueError(f"vocabulary of {len(self.blob)} bytes is beyond the {VOCABULARY_LIMIT} that are broadcast")
        self.pattern = pattern

    def _mapped(self, df: DataFrame, added: T.StructType, source: str, work) -> DataFrame:
        shared, pattern = df.sparkSession.sparkContext.broadcast(self.blob), self.pattern
        kept = df.drop(*[f.name for f in added if f.name != source]) if source not in added.names else df
        out = T.StructType([f for f in kept.schema.fields if f.name not in added.names] + added.fields)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            codec, schema = _codec(shared.value, pattern), arrow_schema(out)
            for batch in batches:
                made = work(codec, batch.column(source))
                columns = [made[f.name] if f.name in made else batch.column(f.name) for f in out.fields]
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) if isinstance(c, list) else c.cast(f.type) for c, f in zip(columns, schema, strict=True)], schema=schema)

        return kept.mapInArrow(run, out)

    def encode(self, df: DataFrame, text: str = "text", ids: str = "token_ids") -> DataFrame:
        """Adds ``ids`` array<int>, without special tokens."""

        def work(codec: Codec, column: pa.Array) -> dict:
            packed = [p for _, block in _blocks(column) for p in codec.encode(block)]
            offsets = np.cumsum([0, *(len(p) // 4 for p in packed)])
            return {ids: pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(np.frombuffer(b"".join(packed), "<u4").astype(np.int32)))}

        return self._mapped(df, T.StructType([T.StructField(ids, T.ArrayType(T.IntegerType()))]), text, work)

    def decode(self, df: DataFrame, ids: str = "token_ids", text: str = "decoded") -> DataFrame:
        """Adds ``text`` binary, the bytes of the ids."""

        def work(codec: Codec, column: pa.Array) -> dict:
            return {text: [codec.decode(np.array(x.as_py() or [], "<u4").tobytes()) for x in column]}

        return self._mapped(df, T.StructType([T.StructField(text, T.BinaryType())]), ids, work)

    def round_trip(self, df: DataFrame, text: str = "text") -> DataFrame:
        """Adds n_tokens and the digests of ids and of the bytes decoded from them, without moving either."""

        def work(codec: Codec, column: pa.Array) -> dict:
            n, first, second = [], [], []
            for _, block in _blocks(column):
                for packed in codec.encode(block):
                    n.append(len(packed) // 4)
                    first.append(hashlib.sha256(packed).hexdigest())
                    second.append(hashlib.sha256(codec.decode(packed)).hexdigest())
            return {"n_tokens": n, "ids_sha256": first, "decoded_sha256": second}

        kept = df.drop("n_tokens", "ids_sha256", "decoded_sha256")
        return self._mapped(kept, struct("n_tokens long, ids_sha256 string, decoded_sha256 string"), text, work)


def round_trip_digests(documents: DataFrame, path: str, pattern: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of every document."""
    tokenizer = BytePairTokenizer(path, pattern)
    return tokenizer.round_trip(documents.select("doc_id", F.col("text"))).drop("text")
