"""Near copies by DartMinHash signatures and banding.

A document is a weighted set: its five-word shingles with their counts.  Every
element has, for each stretch of the weight axis ([0, 1), [1, 2), [2, 4), ...),
a Poisson stream of darts along the rank axis, made by hashing; a dart counts
if it lies below the element's weight.  Each dart belongs to one of k
coordinates, and the earliest dart of a coordinate is the signature there.  Two
sets agree in a coordinate with the probability of their weighted Jaccard
similarity.  About k ln k + 2k darts are thrown for a set, whatever its size;
where a coordinate stays empty, the limit rises and more are thrown.

Bands of the signature are joined through a centre of each bucket, never by all
pairs of a bucket, and every link is verified on the exact weighted sets.  For
texts of buckets that are not of one class after that, the weight that they
share with any of the others is counted.  Two sets have no more in common than
the smaller of these, which rules most of them out, and all pairs of two of
them that were edited apart from one original.  What is left gets longer
signatures, whose bands hold little but true near copies; there it meets the
centre again (the member with the largest shared part, such as the original),
then the most central member of every other class of its bucket, then whatever
is left, less the pairs whose sketches differ in more bits than those of similar
sets do.  So every pair that shares a long band is ruled out, compared, or of
one class already.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import arrow_schema, rows, staged, struct, with_text_key
from .components import components
from .rules import repeated
from .textkernel import U64, Chunk, chunks, mix

#: Bands and rows of each: a pair of similarity 0.8 shares no band with probability (1 - 0.8**5)**24 = 7e-5.
BANDS, ROWS = 24, 5
COORDINATES = BANDS * ROWS
#: Longer bands for texts of crowded buckets; a pair of similarity 0.8 shares none with probability 2e-5, one of 0.6 shares one with 0.17.
FINE_BANDS, FINE_ROWS = 240, 14
#: Words of 64 single bits of a long signature; two sets agree in a bit with probability (1 + similarity) / 2.
SKETCH = 16
WORDS, SIMILARITY = 5, 0.8
#: Sets whose long signatures are made together.
SETS = 256


def elements(c: Chunk, n: int = WORDS) -> tuple[np.ndarray, np.ndarray]:
    """(row, fingerprint) of every shingle occurrence; a shorter row with words has one shingle of them all."""
    keys, at = c.shingles(n)
    row = c.word_row[at] if len(at) else np.empty(0, np.int64)
    size = np.diff(c.bounds)
    short = np.flatnonzero((size > 0) & (size < n))
    if len(short):
        row = np.concatenate([row, short])
        keys = np.concatenate([keys, c.word_hash.of(c.bounds[short], c.bounds[short + 1])])
        order = np.argsort(row, kind="stable")
        row, keys = row[order], keys[order]
    return row, keys


def weighted(row: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, element, count) of the distinct elements of each row."""
    twice, _ = repeated(keys, row)
    if not twice.any():
        return row, keys, np.ones(len(row))
    r, k = row[twice], keys[twice]
    order = np.lexsort((k, r))
    r, k = r[order], k[order]
    first = np.flatnonzero(np.concatenate([[True], (r[1:] != r[:-1]) | (k[1:] != k[:-1])]))
    count = np.diff(np.concatenate([first, [len(r)]])).astype(float)
    row = np.concatenate([row[~twice], r[first]])
    keys = np.concatenate([keys[~twice], k[first]])
    weight = np.concatenate([np.ones((~twice).sum()), count])
    order = np.argsort(row, kind="stable")
    return row[order], keys[order], weight[order]


def _unit(x: np.ndarray) -> np.ndarray:
    """Uniform in (0, 1)."""
    return ((x >> U64(11)).astype(np.float64) + 0.5) * 2.0**-53


def signatures(row: np.ndarray, element: np.ndarray, weight: np.ndarray, n: int, k: int = COORDINATES) -> np.ndarray:
    """(n x k) ranks of the earliest darts; the rows without elements are infinite."""
    best = np.full(n * k, np.inf)
    total = np.bincount(row, weight, n)
    limit = np.zeros(n)
    held = total > 0
    limit[held] = (k * np.log(k) + 2 * k) / total[held]
    # the regions of each element: lower edge and width on the weight axis
    region_row, region_key, region_weight = [row], [mix(element)], [weight]
    low, width = [np.zeros(len(row))], [np.ones(len(row))]
    edge = 1.0
    more = np.flatnonzero(weight > edge)
    while len(more):
        region_row.append(row[more])
        region_key.append(mix(element[more] + U64(0x632BE59BD9B4E019 * len(low) & 0xFFFFFFFFFFFFFFFF)))
        region_weight.append(weight[more])
        low.append(np.full(len(more), edge))
        width.append(np.full(len(more), edge))
        edge *= 2
        more = more[weight[more] > edge]
    row, key, weight = np.concatenate(region_row), np.concatenate(region_key), np.concatenate(region_weight)
    low, width = np.concatenate(low), np.concatenate(width)
    while True:
        r, h, w, lo, wide = row, key, weight, low, width
        rank = np.zeros(len(r))
        while len(r):
            h = mix(h + U64(0x9E3779B97F4A7C15))  # the next dart of each stream
            rank = rank - np.log(_unit(h)) / wide
            on = rank < limit[r]
            r, h, w, lo, wide, rank = r[on], h[on], w[on], lo[on], wide[on], rank[on]
            place = mix(h ^ U64(0xA0761D6478BD642F))
            hit = lo + wide * _unit(place) < w
            coordinate = ((mix(place) >> U64(32)) * U64(k) >> U64(32)).astype(np.int64)
            np.minimum.at(best, r[hit] * k + coordinate[hit], rank[hit])
        empty = np.isinf(best.reshape(n, k)).any(1) & held
        if not empty.any():
            return best.reshape(n, k)
        limit[empty] *= 2
        again = empty[row]
        row, key, weight, low, width = row[again], key[again], weight[again], low[again], width[again]


def bands(signature: np.ndarray, rows_: int = ROWS) -> np.ndarray:
    """A fingerprint for each band of each signature."""
    bits = mix(np.ascontiguousarray(signature).view(U64))
    n, k = bits.shape
    parts = bits.reshape(n, k // rows_, rows_)
    out = np.zeros(parts.shape[:2], U64)
    for j in range(rows_):
        out = mix(out ^ parts[:, :, j]) + U64(j)
    return mix(out ^ mix(np.arange(1, k // rows_ + 1, dtype=U64)))


def _band_rows(nodes: np.ndarray, row: np.ndarray, element: np.ndarray, weight: np.ndarray, count: int, per_band: int, fields: T.StructType) -> Iterator[pa.RecordBatch]:
    found = np.unique(row)
    if len(found):
        k = count * per_band
        b = bands(signatures(row, element, weight, len(nodes), k)[found], per_band)
        size = np.bincount(row, weight, len(nodes))[found]
        yield from rows(fields, {"band": b.view(np.int64).ravel(), "node": np.repeat(nodes[found], count), "size": np.repeat(size, count)}, 100_000)


def _banded(texts: DataFrame) -> DataFrame:
    """band, node, size: one row for each band of each text with words; size is the set's weight."""
    fields = struct("band long, node long, size double")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            nodes = batch.column("node").to_numpy()
            for c in chunks(batch.column("text")):
                yield from _band_rows(nodes[c.first : c.first + len(c)], *weighted(*elements(c)), BANDS, ROWS, fields)

    return texts.mapInArrow(run, fields)


def _rebanded(sets: DataFrame) -> DataFrame:
    """The same with longer bands, and ``shared`` and a sketch of single bits, from sets (their items are elements of weight one)."""
    names = [f"bits{i}" for i in range(SKETCH)]
    fields = struct("band long, node long, size double, shared double, " + ", ".join(f"{n} long" for n in names))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            nodes, items, shared = batch.column("node").to_numpy(), batch.column("items"), batch.column("shared").to_numpy()
            sizes = np.array([len(x.as_buffer()) // 8 for x in items], np.int64)
            first = 0
            while first < len(nodes):
                last = max(first + 1, int(np.searchsorted(np.cumsum(sizes[first:]), 1 << 16, "right")) + first)
                last = min(last, first + SETS)  # a signature takes room whatever its set's size
                n, size = last - first, sizes[first:last]
                element = np.frombuffer(b"".join(x.as_py() for x in items[first:last]), U64)
                signature = signatures(np.repeat(np.arange(n), size), element, np.ones(len(element)), n, FINE_BANDS * FINE_ROWS)
                bit = (mix(signature[:, : 64 * SKETCH].copy().view(U64) ^ U64(0xE7037ED1A0B428DB)) & U64(1)).astype(np.uint8)
                sketch = np.packbits(bit, axis=1, bitorder="little").view(np.int64)
                each = {"node": nodes[first:last], "size": size.astype(float), "shared": shared[first:last], **{c: sketch[:, i] for i, c in enumerate(names)}}
                made = {"band": bands(signature, FINE_ROWS).view(np.int64).ravel(), **{c: np.repeat(v, FINE_BANDS) for c, v in each.items()}}
                yield from rows(fields, made, 20_000)
                first = last

    return sets.mapInArrow(run, fields)


def _agree(x: str, y: str, similarity: float) -> Column:
    """Do the sketches agree in as many bits as similar sets do, less 4.5 standard deviations (3e-6 of them do not)."""
    p, n = (1 + similarity) / 2, 64 * SKETCH
    least = n * p - 4.5 * (n * p * (1 - p)) ** 0.5
    differ = reduce(lambda a, b: a + b, [F.bit_count(F.col(f"{x}bits{i}").bitwiseXOR(F.col(f"{y}bits{i}"))) for i in range(SKETCH)])
    return differ <= n - least


def _sets(texts: DataFrame) -> DataFrame:
    """node, items: the weighted set as sorted fingerprints, one for each unit of weight."""
    fields = struct("node long, items binary")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            nodes = batch.column("node").to_numpy()
            for c in chunks(batch.column("text")):
                row, element, weight = weighted(*elements(c))
                times = weight.astype(np.int64)
                nth = np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times)
                item, row = mix(np.repeat(element, times) + U64(0x9E3779B97F4A7C15) * nth.astype(U64)), np.repeat(row, times)
                order = np.lexsort((item, row))
                item, row = item[order], row[order]
                bound = np.searchsorted(row, np.arange(len(c) + 1))
                yield from rows(fields, {"node": nodes[c.first : c.first + len(c)], "items": [item[a:b].tobytes() for a, b in zip(bound[:-1], bound[1:], strict=True)]}, 1000)

    return texts.mapInArrow(run, fields)


#: Items that a task gathers before it hands them on, and items of one bucket.
GATHER, BUCKET = 1 << 18, 1 << 18


def _unique_counts(sets: DataFrame, total: int) -> DataFrame:
    """node, unique: how many items of each set occur in no other of these sets.

    Items travel packed by buckets.  One that a task has seen twice sends no
    places, only itself, so a frequent item sends one value for each gathering.
    """
    buckets = max(1, total // BUCKET)
    packed, counted = struct("bucket long, items binary, nodes binary, common binary"), struct("node long, unique long")

    def send(parts: list[tuple[np.ndarray, np.ndarray]]) -> Iterator[pa.RecordBatch]:
        item, node = (np.concatenate(x) for x in zip(*parts, strict=True))
        order = np.argsort(item)
        item, node = item[order], node[order]
        same = np.zeros(len(item) + 1, bool)
        same[1:-1] = item[1:] == item[:-1]
        alone, first = ~(same[:-1] | same[1:]), ~same[:-1] & same[1:]
        cuts = (np.arange(1, buckets, dtype=np.float64) * (2.0**64 / buckets)).astype(U64)
        edges = [np.concatenate([[0], np.searchsorted(x, cuts), [len(x)]]) for x in (item[alone], item[first])]
        out: dict[str, list] = {n: [] for n in packed.names}
        for b in range(buckets):
            i, j, k, m = edges[0][b], edges[0][b + 1], edges[1][b], edges[1][b + 1]
            if i < j or k < m:
                for name, value in zip(packed.names, (b, item[alone][i:j].tobytes(), node[alone][i:j].tobytes(), item[first][k:m].tobytes()), strict=True):
                    out[name].append(value)
        yield from rows(packed, out, 64)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts, size = [], 0
        for batch in batches:
            for node, items in zip(batch.column("node").to_pylist(), batch.column("items"), strict=True):
                x = np.frombuffer(items.as_buffer(), U64)
                parts.append((x, np.full(len(x), node, np.int64)))
                size += len(x)
                if size >= GATHER:
                    yield from send(parts)
                    parts, size = [], 0
        if size:
            yield from send(parts)

    def count(table: pa.Table) -> pa.Table:
        item, node, common = (np.frombuffer(b"".join(x.as_buffer() for x in table[n]), kind) for n, kind in (("items", U64), ("nodes", np.int64), ("common", U64)))
        value, first, times = np.unique(item, return_index=True, return_counts=True)
        alone = first[(times == 1) & ~np.isin(value, common)]
        found, n = np.unique(node[alone], return_counts=True)
        return pa.Table.from_batches(rows(counted, {"node": found, "unique": n}), arrow_schema(counted))

    return sets.mapInArrow(run, packed).groupBy("bucket").applyInArrow(count, counted).groupBy("node").agg(F.sum("unique").alias("unique"))


def jaccard(a: bytes, b: bytes) -> float:
    """Weighted Jaccard similarity of two sets of unit items, 64 bits each."""
    x, y = np.frombuffer(a, U64), np.frombuffer(b, U64)
    common = len(np.intersect1d(x, y, assume_unique=True))
    return common / max(1, len(x) + len(y) - common)


def _compared(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """(a, b, similarity) of ``pairs``, from their whole sets."""
    fields = struct("a long, b long, similarity double")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, y = batch.column("x"), batch.column("y")
            found = [jaccard(p.as_buffer(), q.as_buffer()) for p, q in zip(x, y, strict=True)]
            yield from rows(fields, {"a": batch.column("a"), "b": batch.column("b"), "similarity": np.array(found, float)})

    left = sets.select(F.col("node").alias("b"), F.col("items").alias("y"))
    right = sets.select(F.col("node").alias("a"), F.col("items").alias("x"))
    return staged(pairs.join(left, "b").join(right, "a").mapInArrow(run, fields))


def _possible(x: str, y: str, similarity: float) -> Column:
    """Can sets x and y be similar enough, by weights (``size``) and shared weights (``shared``) alone.

    Two sets have at most the smaller shared weight in common.
    """
    common = F.least(F.col(f"{x}shared"), F.col(f"{y}shared"))
    return common >= F.lit(similarity) * (F.col(f"{x}size") + F.col(f"{y}size") - common)


def _crowded(banded: DataFrame) -> DataFrame:
    """band, node, size, shared, centre, centre_size, centre_shared of buckets with two texts or more.

    The centre is the member with the largest share of shared weight, of equal
    ones the least.
    """
    banded = staged(banded)
    central = F.struct((-F.col("shared") / F.col("size")).alias("r"), F.col("node").alias("node"), F.col("size").alias("size"), F.col("shared").alias("shared"))
    buckets = banded.groupBy("band").agg(F.min("node").alias("low"), F.max("node").alias("high"), F.min(central).alias("m")).where("low < high")
    buckets = buckets.select("band", F.col("m.node").alias("centre"), F.col("m.size").alias("centre_size"), F.col("m.shared").alias("centre_shared"))
    return staged(banded.join(buckets, "band").distinct())


def _to_centres(crowded: DataFrame, similarity: float) -> DataFrame:
    """Pairs (a < b) of a bucket's centre and its other members that can be similar enough."""
    pairs = crowded.where(F.expr("node <> centre") & _possible("", "centre_", similarity))
    return staged(pairs.select(F.least("node", "centre").alias("a"), F.greatest("node", "centre").alias("b")).distinct())


def _open_buckets(crowded: DataFrame, links: DataFrame) -> DataFrame:
    """crowded's columns, class c and ``lead`` (is it the most central member of its class here) of the buckets with more than one class."""
    classes = staged(components(links.select("a", "b")))
    placed = crowded.join(classes, "node", "left").withColumn("c", F.coalesce("component", "node")).drop("component")
    bucket, own = Window.partitionBy("band"), Window.partitionBy("band", "c")
    central = F.struct((-F.col("shared") / F.col("size")).alias("r"), F.col("node").alias("node"))
    marked = placed.select("*", F.min("c").over(bucket).alias("low_"), F.max("c").over(bucket).alias("high_"), F.min(central).over(own).alias("first_"))
    return staged(marked.where("low_ < high_").withColumn("lead", F.col("node") == F.col("first_.node")).drop("low_", "high_", "first_"))


def _keyed(documents: DataFrame) -> DataFrame:
    """doc_id, text (null: empty) and node, the key of the text."""
    return with_text_key(documents.select(F.col("doc_id").cast("long"), F.coalesce("text", F.lit("")).alias("text")), "text", "node")


def _classes(docs: DataFrame, similarity: float) -> DataFrame:
    """node, first (its least doc_id), c (its class, by the least node in it), n_links for every text of ``docs``."""
    same = staged(docs.groupBy("node").agg(F.min("doc_id").alias("first")))
    crowded = _crowded(_banded(docs.select("node", "text")).withColumn("shared", F.col("size")))

    involved = crowded.select("node").distinct().join(same, "node")
    one = docs.join(involved, "node").where(F.col("doc_id").eqNullSafe(F.col("first"))).select("node", "text")
    sets = staged(_sets(one).groupBy("node").agg(F.first("items").alias("items")))

    measured = _compared(_to_centres(crowded, similarity), sets)
    similar = F.col("similarity") >= similarity
    # texts of buckets that are not of one class yet: what they share with none of the others rules most pairs out
    again = staged(_open_buckets(crowded, measured.where(similar)).select("node", "size").distinct())
    open_sets = staged(sets.join(again.select("node"), "node", "left_semi"))
    total = again.agg(F.sum("size").alias("n")).first()["n"] or 0
    shared = again.join(_unique_counts(open_sets, int(total)), "node", "left").select("node", (F.col("size") - F.coalesce("unique", F.lit(0))).cast("double").alias("shared"), "size")
    shared = staged(shared.where(F.col("shared") >= F.lit(similarity) * F.col("size")).drop("size"))
    # the others meet again in longer bands
    crowded = _crowded(_rebanded(open_sets.join(shared, "node")))
    fresh = staged(_to_centres(crowded, similarity).join(measured, ["a", "b"], "left_anti"))
    measured = staged(measured.unionByName(_compared(fresh, sets)))
    # 1 - similarity is a metric: two texts whose similarities to their centre differ by more than the allowed distance are too far apart
    near = measured.select(F.col("a").alias("_a"), F.col("b").alias("_b"), F.col("similarity").alias("_s"))
    crowded = crowded.join(near, (F.least("node", "centre") == F.col("_a")) & (F.greatest("node", "centre") == F.col("_b")), "left")
    sketch = [f"bits{i}" for i in range(SKETCH)]
    crowded = staged(crowded.select("band", "node", "size", "shared", *sketch, F.when(F.col("node") == F.col("centre"), 1.0).otherwise(F.col("_s")).alias("to_centre")))
    for whole in (False, True):  # against the most central member of each other class, then whatever is left
        members = _open_buckets(crowded, measured.where(similar))
        mine = members if whole else members.where("lead")
        mine = mine.select("band", F.col("node").alias("x"), F.col("c").alias("cx"), F.col("size").alias("x_size"), F.col("shared").alias("x_shared"), F.col("to_centre").alias("x_to_centre"), *[F.col(c).alias(f"x_{c}") for c in sketch])
        close = F.coalesce(F.abs(F.col("x_to_centre") - F.col("to_centre")) <= 1 - similarity + 1e-9, F.lit(True))
        # a pair of two leads is met from one side only
        meet = F.expr("cx <> c and x < node" if whole else "cx <> c and (x < node or not lead)")
        pairs = mine.join(members, "band").where(meet & close & _possible("x_", "", similarity) & _agree("x_", "", similarity))
        fresh = staged(pairs.select(F.least("x", "node").alias("a"), F.greatest("x", "node").alias("b")).distinct().join(measured, ["a", "b"], "left_anti"))
        measured = staged(measured.unionByName(_compared(fresh, sets)))
    links = measured.where(similar)
    classes = staged(components(links.select("a", "b")))
    degree = links.select(F.explode(F.array("a", "b")).alias("node")).groupBy("node").agg(F.count("*").alias("n_links"))
    return same.join(classes, "node", "left").join(degree, "node", "left").select("node", "first", F.coalesce("component", "node").alias("c"), F.coalesce("n_links", F.lit(0)).alias("n_links"))


def near_copies(documents: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """doc_id, class_id (least doc_id of its class), n_links (verified links of its text) for every document.

    Equal texts, null and empty ones included, are of one class; texts without
    words that differ are not linked.  Repeated rows are documents of their own,
    a class without an id has the class_id null, and an empty table gives none.
    Other columns, whatever their names, are not read.  Texts that differ are
    told apart by 128 bits.
    """
    docs = _keyed(documents)
    nodes = _classes(docs, similarity)
    names = nodes.groupBy("c").agg(F.min("first").alias("class_id"))
    nodes = nodes.join(names, "c").select("node", "class_id", "n_links")
    return docs.select("doc_id", "node").join(nodes, "node").select("doc_id", "class_id", "n_links")


def one_of_each(documents: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """The documents, all columns, of which each class keeps one row: that of its least doc_id, rows without an id last.

    Of rows that repeat doc_id and text any one stays, whatever their other
    columns say; of texts under one doc_id that of the least key.
    """
    docs = _keyed(documents)
    kept = _classes(docs, similarity).groupBy("c").agg(F.min(F.struct(F.col("first").isNull().alias("none"), "first", "node")).alias("m"))
    # joined by id and text, so that neither many copies of a text nor many texts of an id meet in one task
    keys = ["_node", "_id", "_none"]
    kept = kept.select(F.col("m.node").alias("_node"), F.coalesce("m.first", F.lit(0)).alias("_id"), F.col("m.none").alias("_none"))
    own = documents.withColumns({"_doc": F.col("doc_id").cast("long"), "_text": F.coalesce("text", F.lit(""))})
    own = with_text_key(own, "_text", "_node").withColumns({"_id": F.coalesce("_doc", F.lit(0)), "_none": F.col("_doc").isNull()})
    return own.join(kept, keys, "left_semi").dropDuplicates(keys).select(documents.columns)
