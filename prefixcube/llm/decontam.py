"""Benchmark passages in documents, by the pigeonhole principle and Myers' distance.

With an error budget of k edits an item is cut into k + 1 pieces; wherever the
item occurs with at most k edits, one piece occurs exactly.  All pieces of a
block of items are searched at once by an automaton.  Around a hit, ever longer
runs of pieces are verified with Myers' bit-parallel edit distance, up to the
whole item: a run of j pieces may have j - 1 edits, and by the same principle
an occurrence has a piece all of whose runs stay within theirs.  Short items,
which edits would make match by chance, are searched word for word.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import reduce

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_schema, rows, struct

#: Characters of items that are broadcast in one block; more items make more blocks, each run against all documents.
BLOCK_CHARS = 4 << 20
#: Items with fewer characters match by chance when edited, so they have to occur as they are, between word boundaries.
LEAST_CHARS = 24


def normal(text: str) -> str:
    """Lower case, with every run of white space as one blank."""
    return " ".join(text.lower().split())


def whole(text: str, start: int, stop: int) -> bool:
    """Does ``text[start:stop]`` neither start nor stop inside a word?"""
    inside = (i for i in (start, stop) if 0 < i < len(text))
    return not any(text[i - 1].isalnum() and text[i].isalnum() for i in inside)


def myers(masks: dict[str, int], length: int, text: str, budget: int) -> tuple[int, int]:
    """(least edits, end) of a pattern anywhere in ``text``; (budget + 1, -1) if there is none within the budget."""
    top, full = 1 << (length - 1), (1 << length) - 1
    plus, minus, score, best, end = full, 0, length, budget + 1, -1
    get = masks.get
    for i, c in enumerate(text):
        eq = get(c, 0)
        x = eq | minus
        d = ((((eq & plus) + plus) ^ plus) | eq) & full
        up, down = (minus | ~(d | plus)) & full, plus & d
        if up & top:
            score += 1
        elif down & top:
            score -= 1
        up, down = (up << 1) & full, (down << 1) & full
        plus, minus = (down | ~(x | up)) & full, up & x
        if score < best:
            best, end = score, i + 1
    return best, end


#: (start, stop, allowed edits, masks) of a run of pieces.
Run = tuple[int, int, int, dict[str, int]]


def runs(pattern: str, cuts: list[int]) -> list[list[Run]]:
    """For each piece the runs around it that are verified, shortest first, by halving the item's pieces."""
    above: list[list[Run]] = [[] for _ in cuts[1:]]
    stack = [(0, len(cuts) - 1)]
    while stack:
        i, j = stack.pop()
        if j - i > 1:
            masks: dict[str, int] = {}
            for at, c in enumerate(pattern[cuts[i] : cuts[j]]):
                masks[c] = masks.get(c, 0) | 1 << at
            for piece in range(i, j):
                above[piece].insert(0, (cuts[i], cuts[j], j - i - 1, masks))
            half = (i + j + 1) // 2
            stack += [(i, half), (half, j)]
    return above


@dataclass
class PigeonholeMatcher:
    """``items``: (id, text); ``share``: edits allowed for each character of an item."""

    items: list[tuple[int, str]]
    share: float = 0.1
    patterns: list[tuple[int, str, int, list[list[Run]]]] = field(default_factory=list)

    def __post_init__(self) -> None:
        self.automaton = ahocorasick.Automaton()
        pieces: dict[str, list[tuple[int, int, int]]] = {}
        for item, text in self.items:
            s = normal(text)
            if not s:
                continue
            budget = max(1, int(len(s) * self.share)) if len(s) >= LEAST_CHARS else 0
            cuts = [len(s) * i // (budget + 1) for i in range(budget + 2)]
            # with no budget the one piece is the item
            for i, (a, b) in enumerate(zip(cuts, cuts[1:], strict=False)):
                pieces.setdefault(s[a:b], []).append((len(self.patterns), a, i))
            self.patterns.append((item, s, budget, runs(s, cuts)))
        for piece, places in pieces.items():
            self.automaton.add_word(piece, (len(piece), places))
        if pieces:
            self.automaton.make_automaton()

    def find(self, text: str) -> dict[int, tuple[int, int]]:
        """item id -> (least edits, end in the normalised text) of the items that occur."""
        if not self.patterns:
            return {}
        s = normal(text)
        hits: dict[int, set[tuple[int, int]]] = {}
        exact: dict[int, int] = {}
        for end, (size, places) in self.automaton.iter(s):
            for k, offset, piece in places:
                if self.patterns[k][2] == 0:
                    if whole(s, end + 1 - size, end + 1):
                        exact.setdefault(self.patterns[k][0], end + 1)
                    continue
                hits.setdefault(k, set()).add((end + 1 - size - offset, piece))
        out = {item: (0, end) for item, end in exact.items()}
        for k, places in hits.items():
            item, pattern, budget, above = self.patterns[k]
            best, done = (budget + 1, -1), -1
            for start, piece in sorted(places):
                # an occurrence that keeps this piece lies within the budget of ``start``
                if min(len(s), start + len(pattern) + budget) <= done:
                    continue
                for a, b, allowed, masks in above[piece]:
                    lo, hi = max(0, start + a - allowed), min(len(s), start + b + allowed)
                    edits, end = myers(masks, b - a, s[lo:hi], allowed)
                    if edits > allowed:
                        break
                else:  # the last run was the whole item
                    done = hi
                    if edits < best[0]:
                        best = edits, lo + end
                        if edits == 0:
                            break
            if best[0] <= budget and (item not in out or best[0] < out[item][0]):
                out[item] = best
        return out


def _blocks(benchmark: DataFrame) -> Iterator[list[tuple[int, str]]]:
    """Items in blocks of checked size, one at a time; a null id or text is no item."""
    items = benchmark.where("item_id is not null and text is not null").select("item_id", "text").distinct()
    size = items.agg(F.sum(F.length("text")).alias("n")).first()["n"] or 0
    n = size // BLOCK_CHARS + 1
    part = F.pmod(F.xxhash64("item_id", "text"), F.lit(n))
    for i in range(n):
        yield [(r.item_id, r.text) for r in items.where(part == i).orderBy("item_id", "text").collect()]


_matchers: dict[tuple[int, float], PigeonholeMatcher] = {}


def _matcher(items: list[tuple[int, str]], share: float) -> PigeonholeMatcher:
    key = (hash(tuple(items)), share)
    if key not in _matchers:
        _matchers.clear()
        _matchers[key] = PigeonholeMatcher(items, share)
    return _matchers[key]


def matches(documents: DataFrame, benchmark: DataFrame, share: float = 0.1) -> DataFrame:
    """doc_id, item_id, edits, match_end: every item in every document's whole text, once with its least edits.

    match_end counts characters of the normalised text.  Null texts hold no
    item; repeated rows are searched each; items of one id are one item.
    """
    fields = struct("doc_id long, item_id long, edits int, match_end int")
    docs = documents.select(F.col("doc_id").cast("long"), "text")
    sc = documents.sparkSession.sparkContext

    def against(block: list[tuple[int, str]]) -> DataFrame:
        shared = sc.broadcast(block)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            matcher = _matcher(shared.value, share)
            for batch in batches:
                found = []
                for doc, text in zip(batch.column("doc_id").to_pylist(), batch.column("text"), strict=True):
                    if text.is_valid:
                        found += [(doc, item, *where) for item, where in sorted(matcher.find(text.as_py()).items())]
                if found:
                    yield from rows(fields, dict(zip(fields.names, zip(*found, strict=True), strict=True)))

        return docs.mapInArrow(run, fields)

    parts = [against(b) for b in _blocks(benchmark)]
    if len(parts) == 1:
        return parts[0]
    return reduce(DataFrame.unionByName, parts).groupBy("doc_id", "item_id").agg(F.min(F.struct("edits", "match_end")).alias("m")).select("doc_id", "item_id", "m.edits", "m.match_end")


def without_items(documents: DataFrame, benchmark: DataFrame, share: float = 0.1) -> DataFrame:
    """The documents, all columns, that hold no item; each block filters where the text is."""
    sc, schema = documents.sparkSession.sparkContext, documents.schema
    for block in _blocks(benchmark):
        shared = sc.broadcast(block)

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            matcher, types = _matcher(shared.value, share), arrow_schema(schema)
            for batch in batches:
                clean = [not (t.is_valid and matcher.find(t.as_py())) for t in batch.column("text")]
                yield pa.RecordBatch.from_arrays([c.cast(f.type) for c, f in zip(batch.filter(pa.array(clean, pa.bool_())).columns, types, strict=True)], schema=types)

        documents = documents.mapInArrow(run, schema)
    return documents
