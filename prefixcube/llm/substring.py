"""Exact removal of repeated word windows, found level by level.

A window of ``width`` words is repeated if its word sequence also starts
somewhere else.  Levels double in length up to ``width`` (9, 18, 35).  The
lowest level looks at anchors only: a window's anchor is its leftmost 9-word
piece of smallest fingerprint, so equal windows have equal anchors at the same
place, and about one word in fourteen is an anchor.  Pieces that occur once are
dropped; repeated ones alone are extended to twice their length, to the right
or, near the end of their windows, to the left; at full length all windows of
the surviving places are counted with 96-bit fingerprints.  Nothing is lost: a
piece of a repeated window is repeated itself.

Equal texts are one node: their windows are all repeated, and only one of them
takes part in the last level.  Texts that differ are told apart by 128 bits.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import arrow_schema, rows, staged, struct, with_text_key
from .textkernel import Chunk, chunks

LEAST = 8


def level_lengths(width: int) -> list[int]:
    """Window lengths from the lowest level to ``width``; none is more than twice the one before."""
    if width < 1:
        raise ValueError("a window has at least one word")
    lengths = [width]
    while (lengths[0] + 1) // 2 >= LEAST:
        lengths.insert(0, (lengths[0] + 1) // 2)
    return lengths


def sliding(values: np.ndarray, n: int, pick: np.ufunc) -> np.ndarray:
    """pick over values[i : i + n] for every i with n values left, by doubling."""
    size, out = 1, values
    while size * 2 <= n:
        out = pick(out[: len(out) - size], out[size:])
        size *= 2
    return pick(out[: len(values) - n + 1], out[n - size : n - size + len(values) - n + 1]) if size < n else out


def anchors(c: Chunk, width: int, base: int) -> np.ndarray:
    """Word indexes where a base-length piece is the smallest of some window of its row."""
    n, span = len(c.words), width - base + 1
    if n < width:
        return np.empty(0, np.int64)
    piece = c.word_hash.of(np.arange(n - base + 1), np.arange(base, n + 1))
    least = sliding(piece, span, np.minimum)  # one for each window start
    start = np.arange(len(least))
    inside = start + width <= c.bounds[c.word_row[start] + 1]
    chosen = np.where(inside, least, 0)
    # the largest window minimum over all windows that hold a piece is the piece itself if it is an anchor
    padded = np.concatenate([np.zeros(span - 1, np.uint64), chosen, np.zeros(span - 1, np.uint64)])
    most = sliding(padded, span, np.maximum)[: len(piece)]
    return np.flatnonzero((most == piece) & (most > 0))


#: Rows of one value that meet in one task, as long as fewer than 2**16 values have more.
HOT = 1 << 12


def repeated_only(table: DataFrame, column: str) -> DataFrame:
    """The rows of ``table`` (with key and place) whose value of ``column`` occurs twice or more.

    A value with more rows than a limit is dealt over several tasks.  The limit
    is ``HOT`` or 2**-16 of all repeated rows, if that is more, so fewer than
    2**16 such values are broadcast.
    """
    twice = staged(table.groupBy(column).agg(F.count("*").alias("n")).where("n > 1"))
    limit = max(HOT, (twice.agg(F.sum("n").alias("n")).first()["n"] or 0) >> 16)
    salts = F.ceil(F.col("n") / limit)
    hot = twice.where(F.col("n") > limit).select(column, salts.alias("salts"))
    if not hot.isEmpty():
        salt = F.coalesce(F.pmod(F.xxhash64("key", "place"), F.col("salts")), F.lit(0))
        table = table.join(F.broadcast(hot), column, "left").withColumn("salt", salt).drop("salts")
        return table.join(twice.select(column, F.explode(F.sequence(F.lit(0).cast("long"), salts - 1)).alias("salt")), [column, "salt"], "left_semi").drop("salt")
    return table.join(twice, column, "left_semi")


def _candidates(texts: DataFrame, width: int) -> DataFrame:
    """key, places: per text the surviving (word index * 2 + direction) before the last level."""
    lengths = level_lengths(width)
    base, middle = lengths[0], lengths[1:-1]
    names = [f"{side}{i}" for i in range(len(middle)) for side in ("right", "left")]
    fields = struct(", ".join(["key long", "place int", "piece long", *(f"{n} long" for n in names)]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys = batch.column("key").to_numpy()
            for c in chunks(batch.column("text")):
                at = anchors(c, width, base)
                row = c.word_row[at]
                lo, hi = c.bounds[row], c.bounds[row + 1]
                made = {"key": keys[c.first + row], "place": at - lo, "piece": c.word_hash.of(at, at + base).view(np.int64)}
                for i, n in enumerate(middle):
                    for side, start in (("right", at), ("left", at + base - n)):
                        fits = (start >= lo) & (start + n <= hi)
                        s = np.where(fits, start, 0)
                        value = c.word_hash.of(s, np.minimum(s + n, len(c.words))).view(np.int64)
                        made[f"{side}{i}"] = pa.array(value, mask=~fits)
                yield from rows(fields, made)

    # hashed again for the second use: that takes less than the anchors' room on disk
    alive = repeated_only(texts.mapInArrow(run, fields), "piece")
    sides = F.array(*[F.struct(F.lit(d).alias("side"), *[F.col(f"{s}{i}").alias(f"level{i}") for i in range(len(middle))]) for d, s in ((0, "right"), (1, "left"))]) if middle else F.array(F.struct(F.lit(0).alias("side")))
    alive = alive.select("key", "place", F.inline(sides))
    for i in range(len(middle)):
        alive = repeated_only(staged(alive.where(F.col(f"level{i}").isNotNull())), f"level{i}").drop(f"level{i}")
    return alive.groupBy("key").agg(F.collect_set(F.col("place") * 2 + F.col("side")).alias("places"))


#: Windows that a task gathers before it hands them on, and windows of one bucket.
GATHER, BUCKET = 1 << 18, 1 << 17
#: Bits of the map of texts with candidates, as 2**20 words of 64: its size does not depend on the input.
MAP_WORDS = 1 << 20

_PACKED = "bucket long, a binary, b binary, keys binary, sizes binary, starts binary"


def _by_key(key: np.ndarray, start: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct keys, how many starts each has, and the starts, of entries in order of their keys."""
    first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.empty(0, np.int64)
    return key[first], np.diff(np.append(first, len(key))).astype("<u4"), start.astype("<u4")


def _twins(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Does (a, b) occur again; is it the first of its kind in sorted order."""
    order = np.lexsort((b, a))
    same = np.zeros(len(a) + 1, bool)
    same[1:-1] = (a[order][1:] == a[order][:-1]) & (b[order][1:] == b[order][:-1])
    twin, first = np.empty(len(a), bool), np.empty(len(a), bool)
    twin[order], first[order] = same[:-1] | same[1:], ~same[:-1]
    return twin, first


def _packed(parts: list[tuple[np.ndarray, ...]], buckets: int, fields: T.StructType) -> Iterator[pa.RecordBatch]:
    """Rows of _PACKED for the gathered (key, start, a, b).

    A window found twice here is settled here: its places travel without
    fingerprints, and one fingerprint without a place tells other tasks of it.
    So a window, however frequent, sends one fingerprint for each gathering.
    """
    key, start, a, b = (np.concatenate(x) for x in zip(*parts, strict=True))
    if not len(key):
        return
    twin, first = _twins(a, b)
    of = ((a >> np.uint64(32)) * np.uint64(buckets) >> np.uint64(32)).astype(np.int64)
    place = np.where(twin, key.astype(np.int64) % buckets, of)
    empty = b""
    out: dict[str, list] = {n: [] for n in ("bucket", "a", "b", "keys", "sizes", "starts")}

    def add(bucket: int, *columns: bytes) -> None:
        for n, v in zip(out, (bucket, *columns), strict=True):
            out[n].append(v)

    order = np.lexsort((key, twin, place))
    edge = np.flatnonzero(np.concatenate([[True], np.diff(place[order]) != 0, [True]]))
    for i, j in zip(edge, edge[1:], strict=False):
        own = order[i:j]
        for settled in (False, True):
            part = own[twin[own] == settled]
            if len(part):
                add(int(place[part[0]]), empty if settled else a[part].tobytes(), empty if settled else b[part].tobytes(), *(x.tobytes() for x in _by_key(key[part], start[part])))
    witness = np.flatnonzero(twin & first)
    witness = witness[np.argsort(of[witness], kind="stable")]
    edge = np.flatnonzero(np.concatenate([[True], np.diff(of[witness]) != 0, [True]])) if len(witness) else []
    for i, j in zip(edge, edge[1:], strict=False):
        part = witness[i:j]
        add(int(of[part[0]]), a[part].tobytes(), b[part].tobytes(), empty, empty, empty)
    yield from rows(fields, out, 64)


def _joined(table: pa.Table, name: str, kind: str) -> np.ndarray:
    return np.frombuffer(b"".join(x.as_buffer() for x in table[name]), kind)


def _settle(table: pa.Table, buckets: int, fields: T.StructType) -> pa.Table:
    """The repeated windows of one bucket, packed by the buckets of their texts."""
    twin, _ = _twins(_joined(table, "a", "<u8"), _joined(table, "b", "<u4"))
    at, found = 0, []
    for row_a, keys, sizes, starts in zip(*(table[n] for n in ("a", "keys", "sizes", "starts")), strict=True):
        n = row_a.as_buffer().size // 8
        keys = np.repeat(np.frombuffer(keys.as_buffer(), "<i8"), np.frombuffer(sizes.as_buffer(), "<u4"))
        starts = np.frombuffer(starts.as_buffer(), "<u4")
        use = twin[at : at + len(keys)] if n else np.ones(len(keys), bool)
        at += n
        found.append((keys[use], starts[use]))
    key, start = (np.concatenate(x) for x in zip(*found, strict=True))
    own = key % buckets
    order = np.lexsort((start, key, own))
    edge = np.flatnonzero(np.concatenate([[True], np.diff(own[order]) != 0, [True]])) if len(key) else []
    out: dict[str, list] = {n: [] for n in fields.names}
    for i, j in zip(edge, edge[1:], strict=False):
        part = order[i:j]
        for name, value in zip(fields.names, (int(own[part[0]]), *(x.tobytes() for x in _by_key(key[part], start[part]))), strict=True):
            out[name].append(value)
    return pa.Table.from_batches(rows(fields, out), arrow_schema(fields))


def _unpack(table: pa.Table, schema: pa.Schema) -> pa.Table:
    """(key, starts) of the texts of one bucket."""
    key, start = np.repeat(_joined(table, "keys", "<i8"), _joined(table, "sizes", "<u4")), _joined(table, "starts", "<u4")
    order = np.argsort(key, kind="stable")
    keys, sizes, starts = _by_key(key[order], start[order])
    lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(sizes)]), pa.int32()), pa.array(starts.astype(np.int32)))
    return pa.Table.from_arrays([pa.array(keys), lists], schema=schema)


def repeated_windows(documents: DataFrame, width: int = 35, text: str = "text") -> tuple[DataFrame, DataFrame, DataFrame]:
    """(documents that may hold repeats, those that hold none, per text ``starts`` of repeated windows and ``copies``).

    Both parts of the documents have a column ``key``.  Which documents may
    hold repeats is read from a bit map of fixed size; a false positive is
    harmless, and the others' texts are not moved.
    """
    docs = with_text_key(documents, text, "key")
    texts = docs.where(F.col(text).isNotNull()).select("key", F.col(text).alias("text"))
    copies = docs.where(F.col(text).isNotNull()).groupBy("key").agg(F.count("*").alias("copies"), F.min("doc_id").alias("first"))
    found = staged(_candidates(texts, width).join(copies, "key"))
    lengths = level_lengths(width)
    base, last = lengths[0], lengths[-2] if len(lengths) > 1 else width
    places = found.agg(F.sum(F.size("places")).alias("n")).first()["n"] or 0
    packed = struct(_PACKED)
    # neighbouring places share most of their windows: about three windows are left for each
    buckets = max(1, places * 3 // BUCKET)
    text_buckets = max(1, buckets // 16)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts, size = [], 0
        for batch in batches:
            keys, places = batch.column("key").to_numpy(), batch.column("places")
            for c in chunks(batch.column("text")):
                part = places.slice(c.first, len(c))
                value, count = part.flatten().to_numpy(), part.value_lengths().to_numpy()
                row = np.repeat(np.arange(len(c)), count)
                lo, left = c.bounds[row], value % 2 == 1
                at = lo + value // 2
                # starts of the windows whose anchor, extended to this side, survived
                begin = np.where(left, at - (width - base), at - (width - last))
                end = np.where(left, at - (width - last), at + 1)
                mark = np.zeros(len(c.words) + 1, np.int32)
                np.add.at(mark, np.maximum(begin, lo), 1)
                np.add.at(mark, np.maximum(end, lo), -1)
                start = np.flatnonzero(np.cumsum(mark[:-1]) > 0)
                start = start[start + width <= c.bounds[c.word_row[start] + 1]] if len(start) else start
                own = c.word_row[start]
                parts.append((keys[c.first + own], start - c.bounds[own], c.word_hash.of(start, start + width), (c.second_hash.of(start, start + width) >> np.uint64(32)).astype("<u4")))
                size += len(start)
                if size >= GATHER:
                    yield from _packed(parts, buckets, packed)
                    parts, size = [], 0
        if size:
            yield from _packed(parts, buckets, packed)

    word = F.shiftrightunsigned(F.col("key"), 44)
    bit = F.expr("shiftleft(1L, cast(key & 63 as int))")
    marks = found.groupBy(word.alias("word")).agg(F.bit_or(bit).alias("bits"))
    marked = docs.withColumn("word", word).join(F.broadcast(marks), "word", "left").withColumn("may", F.coalesce(F.col("bits").bitwiseAND(bit) != 0, F.lit(False))).drop("word", "bits")
    may, clear = marked.where("may").drop("may"), marked.where("not may").drop("may")
    once = may.join(found, "key").where(F.col("doc_id").eqNullSafe(F.col("first")))
    windows = once.select("key", F.col(text).alias("text"), "places").mapInArrow(run, packed)
    by_text, settled = struct("bucket long, keys binary, sizes binary, starts binary"), struct("key long, starts array<int>")
    schema = arrow_schema(settled)
    starts = windows.groupBy("bucket").applyInArrow(lambda table: _settle(table, text_buckets, by_text), by_text)
    starts = starts.groupBy("bucket").applyInArrow(lambda table: _unpack(table, schema), settled)
    info = found.select("key", "copies").join(starts, "key", "left")
    return may, clear, info


def without_repeats(documents: DataFrame, width: int = 35, text: str = "text", digest: bool = False) -> DataFrame:
    """doc_id, n_words, n_removed and the kept words (``kept``, or ``kept_sha256`` if ``digest``).

    A null text has no words.  Repeated rows are documents of their own.
    """
    may, clear, info = repeated_windows(documents.select(F.col("doc_id").cast("long"), text), width, text)
    output = "kept_sha256 string" if digest else "kept string"
    fields = struct(f"doc_id long, n_words long, n_removed long, {output}")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        types = arrow_schema(fields)
        for batch in batches:
            starts, copies = batch.column("starts"), batch.column("copies").to_pylist()
            for c in chunks(batch.column(text)):
                n, m, kept = np.diff(c.bounds), np.zeros(len(c), np.int64), []
                raw = c.data.tobytes()
                for i in range(len(c)):
                    lo, hi = int(c.bounds[i]), int(c.bounds[i + 1])
                    found, gone = starts[c.first + i], np.zeros(hi - lo + 1, np.int64)
                    if (copies[c.first + i] or 0) > 1 and hi - lo >= width:
                        gone[0], gone[hi - lo] = 1, -1
                    elif found.is_valid:
                        s = found.values.to_numpy()
                        np.add.at(gone, s, 1)
                        np.add.at(gone, s + width, -1)
                    cover = np.cumsum(gone[:-1]) > 0
                    m[i] = cover.sum()
                    at = np.flatnonzero(~cover) + lo
                    words = b" ".join([raw[a:b] for a, b in zip(c.starts[at].tolist(), c.stops[at].tolist(), strict=True)])
                    kept.append(hashlib.sha256(words).hexdigest() if digest else words.decode())
                part = batch.slice(c.first, len(c))
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(n, pa.int64()), pa.array(m), pa.array(kept, types[3].type)], schema=types)

    names = ["doc_id", text, "starts", "copies"]
    clear = clear.withColumns({"starts": F.lit(None).cast("array<int>"), "copies": F.lit(None).cast("long")})
    return may.join(info, "key", "left").select(names).mapInArrow(run, fields).unionByName(clear.select(names).mapInArrow(run, fields))


def kept_digests(documents: DataFrame) -> DataFrame:
    """``without_repeats`` at 35 words, with digests of what is kept; one row for each row, none for an empty table."""
    return without_repeats(documents, 35, digest=True)
