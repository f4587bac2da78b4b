"""Bigram scores from a log-frequency Bloom filter.

Bigram counts of the training documents are quantised to level
1 + floor(log2 count).  The filter holds every bigram once for each level up to
its own, so its count is read back by probing level after level until one is
missing.  P(w | v) = (c(vw) + m P(w)) / (c(v) + m) with the base's P(w).  Counts
of words are exact for all words: the frequent ones, at most 2**22 whatever the
corpus, are broadcast, and a document's others are joined to it.

The filter is built in buckets of about ``BUCKET`` bigrams and grows with the
corpus.  Whole buckets are grouped into shards of at most ``SHARD_BYTES``; each
shard is broadcast in a pass of its own, and a document's score is the sum over
the passes, since every bigram lies in one bucket.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fold, rows, staged, struct
from .textkernel import U64, Chunk, chunks, mix, row_sums

END = U64(0x2545F4914F6CDD1D)
#: Words that are broadcast have at least this share of all tokens, so there are at most 2**22; the others are joined.
FREQUENT = 2.0**-22
BUCKET = 1 << 19
PROBES, BITS_PER_ENTRY = 7, 12
SHARD_BYTES = 128 << 20
SMOOTHING = 4.0
#: Distinct keys that a counting task gathers before it hands them on.
GATHER = 1 << 20


def tokens(c: Chunk) -> tuple[np.ndarray, np.ndarray]:
    """Fingerprints of all tokens with an end after each row's words, and the bounds of rows."""
    n = np.arange(len(c) + 1)
    out = np.full(len(c.words) + len(c), END, U64)
    out[np.arange(len(c.words)) + c.word_row] = c.words
    return out, c.bounds + n


def bigrams(token: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(token before, key of the pair) at every token; before the first stands an end."""
    before = np.empty_like(token)
    before[1:] = token[:-1]
    before[bounds[:-1]] = END
    return before, mix(mix(before + U64(0x9E3779B97F4A7C15)) ^ token)


def _gathered(batches: Iterator[pa.RecordBatch], of) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(key, count) of all keys that ``of(chunk)`` gives, summed before they are handed on."""

    def merged(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
        key, count = (np.concatenate(x) for x in zip(*parts, strict=True))
        order = np.argsort(key, kind="stable")
        key, count = key[order], count[order]
        first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.empty(0, np.int64)
        return key[first], np.add.reduceat(count, first) if len(first) else count

    parts, size = [], 0
    for batch in batches:
        for c in chunks(batch.column("text"), lower=True):
            key = of(c)
            parts.append((key, np.ones(len(key), np.int64)))
            size += len(key)
            if size >= GATHER:
                parts = [merged(parts)]
                size = len(parts[0][0])
                if size >= GATHER // 2:
                    yield parts[0]
                    parts, size = [], 0
    if parts:
        yield merged(parts)


def word_counts(texts: DataFrame) -> DataFrame:
    """word, n: exact counts of all training tokens."""
    fields = struct("word long, n long")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for key, n in _gathered(batches, lambda c: tokens(c)[0]):
            yield from rows(fields, {"word": key.view(np.int64), "n": n}, 100_000)

    return texts.mapInArrow(run, fields).groupBy("word").agg(F.sum("n").alias("n"))


def levels(count: np.ndarray) -> np.ndarray:
    return 1 + np.floor(np.log2(np.maximum(count, 1))).astype(np.int64)


def expected(level: np.ndarray) -> np.ndarray:
    """Middle of the counts of a level: 0, 1, 2.5, 5.5, ..."""
    return np.where(level > 0, 1.5 * 2.0 ** (level - 1) - 0.5, 0.0)


def positions(key: np.ndarray, level: int, probe: int, size: np.ndarray) -> np.ndarray:
    h = mix(key ^ U64(0xD6E8FEB86659FD93 * (level * PROBES + probe + 1) & 0xFFFFFFFFFFFFFFFF))
    return (h >> U64(32)) * size >> U64(32)


def bloom(key: np.ndarray, count: np.ndarray, bits_per_entry: int) -> tuple[bytes, int]:
    """Filter of one bucket of distinct keys, and its bits."""
    level = levels(count)
    size = max(64, -(-int(level.sum()) * bits_per_entry // 8) * 8)
    bits = np.zeros(size, bool)
    for at in range(1, int(level.max(initial=0)) + 1):
        k = key[level >= at]
        for probe in range(PROBES):
            bits[positions(k, at, probe, U64(size)).astype(np.int64)] = True
    return np.packbits(bits, bitorder="little").tobytes(), size


def bucket_of(key: np.ndarray, buckets: int) -> np.ndarray:
    return ((key >> U64(32)) * U64(buckets) >> U64(32)).astype(np.int64)


def build_filter(texts: DataFrame, n_tokens: int) -> DataFrame:
    """bucket, bits, size for every bucket of bigrams.

    Counts travel packed: a row holds one task's keys and counts of a bucket.
    ``n_tokens`` bounds the distinct bigrams and so sets the number of buckets.
    """
    buckets, bits_per_entry = max(1, n_tokens // BUCKET), BITS_PER_ENTRY
    packed = struct("bucket long, keys binary, counts binary")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for key, n in _gathered(batches, lambda c: bigrams(*tokens(c))[1]):
            b = bucket_of(key, buckets)  # keys are sorted, so buckets are too
            found, first = np.unique(b, return_index=True)
            cut = [*first.tolist(), len(key)]
            n = np.minimum(n, 2**32 - 1).astype("<u4")
            yield from rows(packed, {"bucket": found, "keys": [key[i:j].tobytes() for i, j in zip(cut, cut[1:], strict=False)], "counts": [n[i:j].tobytes() for i, j in zip(cut, cut[1:], strict=False)]}, 64)

    fields = struct("bucket long, bits binary, size long")

    def build(table: pa.Table) -> pa.Table:
        key = np.concatenate([np.frombuffer(x.as_buffer(), U64) for x in table["keys"]])
        n = np.concatenate([np.frombuffer(x.as_buffer(), "<u4") for x in table["counts"]]).astype(np.int64)
        key, at = np.unique(key, return_inverse=True)
        bits, size = bloom(key, np.bincount(at, n, len(key)).astype(np.int64), bits_per_entry)
        return pa.Table.from_batches(rows(fields, {"bucket": [table["bucket"][0].as_py()], "bits": [bits], "size": [size]}))

    return texts.mapInArrow(count, packed).groupBy("bucket").applyInArrow(build, fields)


class Shard:
    """Some buckets of the filter: those from ``first`` on, one after another."""

    def __init__(self, buckets: int, first: int, sizes: list[int], bits: bytes):
        self.buckets, self.first = buckets, first
        self.sizes = np.array(sizes, U64)
        self.offsets = np.concatenate([[0], np.cumsum(self.sizes)]).astype(U64)
        self.bits = np.frombuffer(bits, np.uint8)

    def counts(self, key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(is the key's bucket here, expected count) by probing levels until one is missing."""
        bucket = bucket_of(key, self.buckets) - self.first
        here = (bucket >= 0) & (bucket < len(self.sizes))
        level = np.zeros(len(key), np.int64)
        on = np.flatnonzero(here)
        on = on[self.sizes[bucket[on]] > 0]
        at = 1
        while len(on):
            for probe in range(PROBES):
                b = bucket[on]
                place = self.offsets[b] + positions(key[on], at, probe, self.sizes[b])
                found = self.bits[(place >> U64(3)).astype(np.int64)] >> (place & U64(7)).astype(np.uint8) & 1
                on = on[found == 1]
            level[on] = at
            at += 1
        return here, expected(level)


def _shards(table: DataFrame, buckets: int) -> Iterator[Shard]:
    """The filter in shards of checked size, collected one after another; an empty filter is one empty shard."""
    sizes = {r.bucket: r.size for r in table.select("bucket", "size").collect()}
    first = 0
    while first < buckets:
        last, held = first, 0
        while last < buckets and (last == first or held + sizes.get(last, 0) // 8 <= SHARD_BYTES):
            held += sizes.get(last, 0) // 8
            last += 1
        parts = {r.bucket: bytes(r.bits) for r in table.where(F.col("bucket").between(first, last - 1)).select("bucket", "bits").toLocalIterator()}
        yield Shard(buckets, first, [sizes.get(b, 0) for b in range(first, last)], b"".join(parts.get(b, b"") for b in range(first, last)))
        first = last


class Words:
    """Counts of the frequent words."""

    def __init__(self, word: np.ndarray, n: np.ndarray, total: int, distinct: int):
        order = np.argsort(word)
        self.word, self.n, self.total, self.distinct = word[order], n[order], total, distinct

    def look(self, token: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(exact count or 0, is it known here)."""
        if not len(self.word):
            return np.zeros(len(token), np.int64), np.zeros(len(token), bool)
        at = np.minimum(np.searchsorted(self.word, token), len(self.word) - 1)
        hit = self.word[at] == token
        return np.where(hit, self.n[at], 0), hit

    def counts(self, token: np.ndarray, word: np.ndarray, n: np.ndarray) -> np.ndarray:
        """Exact counts, given those of the other words that occur; 0 for unseen ones."""
        count, hit = self.look(token)
        word, first = np.unique(word, return_index=True)
        if len(word):
            rare = np.flatnonzero(~hit)
            at = np.minimum(np.searchsorted(word, token[rare]), len(word) - 1)
            count[rare] = np.where(word[at] == token[rare], n[first[at]], 0)
        return count

    def log_base(self, count: np.ndarray) -> np.ndarray:
        return np.log10((count + 0.5) / (self.total + 0.5 * (self.distinct + 1)))


def _frequent(words: DataFrame) -> Words:
    r = words.agg(F.sum("n").alias("total"), F.count("*").alias("distinct")).first()
    total, distinct = r["total"] or 0, r["distinct"]
    top = words.where(F.col("n") >= total * FREQUENT)
    fields = struct("words binary, counts binary")

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield from rows(fields, {"words": [batch.column("word").to_numpy().tobytes()], "counts": [batch.column("n").to_numpy().tobytes()]})

    packed = list(top.mapInArrow(pack, fields).toLocalIterator())
    word = np.frombuffer(b"".join(bytes(p.words) for p in packed), U64)
    return Words(word, np.frombuffer(b"".join(bytes(p.counts) for p in packed), np.int64), total, distinct)


def scores(documents: DataFrame, training: DataFrame) -> DataFrame:
    """Adds n_tokens, n_known, train_tokens, base_score, score to doc_id and held_out.

    ``documents``: doc_id, held_out, text; ``training``: text.  A null text is
    empty and has its end alone.  Both scores use exact counts of all words: the
    rare ones, which are not broadcast, are joined.
    """
    training = training.select("text")
    counted = staged(word_counts(training))
    words = _frequent(counted)
    sc = documents.sparkSession.sparkContext
    shared = sc.broadcast(words)
    buckets = max(1, words.total // BUCKET)
    table = staged(build_filter(training, words.total))
    docs = documents.select(F.xxhash64("doc_id", "text").alias("key"), "doc_id", "held_out", "text")

    asked = struct("key long, word long")

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        frequent = shared.value
        for batch in batches:
            keys = batch.column("key").to_numpy()
            for c in chunks(batch.column("text"), lower=True):
                token, bounds = tokens(c)
                _, hit = frequent.look(token)
                row = np.repeat(np.arange(len(c)), np.diff(bounds))[~hit]
                token = token[~hit]
                order = np.lexsort((token, row))
                row, token = row[order], token[order]
                first = np.flatnonzero(np.concatenate([[True], (row[1:] != row[:-1]) | (token[1:] != token[:-1])])) if len(row) else np.empty(0, np.int64)
                yield from rows(asked, {"key": keys[c.first + row[first]], "word": token[first].view(np.int64)}, 100_000)

    # equal rows ask the same, so a set holds each answer once
    rare = docs.select("key", "text").mapInArrow(ask, asked).join(counted.where(F.col("n") < words.total * FREQUENT), "word")
    rare = rare.groupBy("key").agg(F.collect_set(F.struct("word", "n")).alias("rare")).select("key", F.col("rare.word").alias("rare_word"), F.col("rare.n").alias("rare_n"))
    docs = docs.join(rare, "key", "left")
    if (table.agg(F.sum("size")).first()[0] or 0) // 8 > SHARD_BYTES:
        docs = staged(docs)  # read by several passes

    fields = struct("key long, doc_id long, held_out boolean, n_tokens long, known long, base double, part double")

    def passed(shard: Shard) -> DataFrame:
        filter_ = sc.broadcast(shard)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            frequent, part = shared.value, filter_.value
            for batch in batches:
                for c in chunks(batch.column("text"), lower=True):
                    row = batch.slice(c.first, len(c))
                    token, bounds = tokens(c)
                    before, key = bigrams(token, bounds)
                    word, n = (row.column(x).flatten().to_numpy(zero_copy_only=False) for x in ("rare_word", "rare_n"))
                    count = frequent.counts(token, word.view(U64), n)
                    base = frequent.log_base(count)
                    here, pair = part.counts(key)
                    context = np.empty(len(token))
                    context[1:] = count[:-1]
                    context[bounds[:-1]] = count[bounds[1:] - 1]  # that of the end
                    context = np.maximum(context, pair)
                    p = (pair + SMOOTHING * 10**base) / (context + SMOOTHING)
                    yield from rows(fields, {"key": row.column("key"), "doc_id": row.column("doc_id"), "held_out": row.column("held_out"), "n_tokens": np.diff(bounds), "known": row_sums((count > 0).astype(np.int64), bounds), "base": row_sums(base, bounds), "part": row_sums(np.where(here, np.log10(p), 0.0), bounds)})

        return docs.mapInArrow(run, fields)

    passes = [passed(s) for s in _shards(table, buckets)]
    if len(passes) > 1:
        one, *others = (staged(p) for p in passes)
        sums = reduce(DataFrame.unionByName, others).select("key", "part").unionByName(one.select("key", "part")).groupBy("key").agg(F.sum("part").alias("all"), F.count("*").alias("n"))
        out = one.join(sums, "key").withColumn("part", F.col("all") * len(passes) / F.col("n")).drop("all", "n")
    else:
        out = passes[0]
    return out.select(
        "doc_id",
        "held_out",
        "n_tokens",
        F.col("known").alias("n_known"),
        F.lit(words.total).cast("long").alias("train_tokens"),
        F.col("base").alias("base_score"),
        F.col("part").alias("score"),
    )


def corpus_scores(documents: DataFrame) -> DataFrame:
    """Every document, learning from those that are not in fold 1 of 5.

    One row for each row, repeated ones included, each learned from as often as
    it is there; a null id is in fold 0, a null text is empty.  With nothing to
    learn from all counts are 0; an empty table gives none.  Other columns are
    not read.
    """
    docs = documents.select(F.col("doc_id").cast("long").alias("doc_id"), "text", (fold("doc_id", 5) == 1).alias("held_out"))
    return scores(docs, docs.where("not held_out").select("text"))
