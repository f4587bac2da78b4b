"""Quality rules whose cutoffs carry an exact bound on false rejection.

Each rule rejects a document whose measure lies beyond a cutoff.  Labelled good
documents of a stratum are the holdout: for a cutoff that rejects x of n of
them, the Clopper-Pearson upper bound on the false rejection rate is compared
with the allowed rate.  The confidence is split over all rules, strata and
cutoffs tried (Bonferroni), so all chosen cutoffs hold at once.  Of the cutoffs
that pass, the one that rejects most documents is taken; a rule without any is
off in that stratum.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import rows, staged, struct
from .textkernel import U64, Chunk, chunks, mix, row_sums

_SYMBOL = np.zeros(256, bool)
_SYMBOL[list(b"#*$%&|<>")] = True
MEASURES = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_lines long, n_repeat_words long"


def repeated(keys: np.ndarray, row: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For values with rows: does the value occur again in its row; is it not the first there."""
    salted = mix(keys ^ mix(row.astype(U64) + U64(1)))
    order = np.argsort(salted, kind="stable")
    same = np.zeros(len(keys) + 1, bool)
    s = salted[order]
    same[1:-1] = s[1:] == s[:-1]
    twice, later = np.empty(len(keys), bool), np.empty(len(keys), bool)
    twice[order] = same[:-1] | same[1:]
    later[order] = same[:-1]
    return twice, later


def measure(c: Chunk) -> dict[str, np.ndarray]:
    """The measures of every row of a chunk."""
    at, n = c.offsets, len(c)
    continues = (c.data & 0xC0) == 0x80
    inside = np.zeros(len(c.data) + 1, np.int8)
    np.add.at(inside, c.starts, 1)
    np.add.at(inside, c.stops, -1)
    in_word = np.cumsum(inside[:-1], dtype=np.int8).astype(bool) if len(c.data) else np.empty(0, bool)
    keys, first = c.shingles(5)
    twice, _ = repeated(keys, c.word_row[first])
    cover = np.zeros(len(c.words) + 1, np.int64)
    np.add.at(cover, first[twice], 1)
    np.add.at(cover, first[twice] + 5, -1)
    covered = np.cumsum(cover[:-1]) > 0

    breaks = np.flatnonzero(c.data == 10)
    starts = np.unique(np.concatenate([at[:-1], breaks + 1]))  # an empty row or a \n before a row gives its start twice
    row = np.searchsorted(at, starts, "right") - 1
    starts, row = starts[row < n], row[row < n]
    keep = starts < at[row + 1]
    starts, row = starts[keep], row[keep]
    # a line stops at its \n or at the end of its row
    stops = np.minimum(np.append(breaks, len(c.data))[np.searchsorted(breaks, starts)], at[row + 1])
    worded = np.searchsorted(c.starts, stops) > np.searchsorted(c.starts, starts)
    starts, stops, row = starts[worded], stops[worded], row[worded]
    _, later = repeated(c.bytes_hash.of(starts, stops), row)
    return {
        "n_words": np.diff(c.bounds),
        "word_chars": row_sums((in_word & ~continues).astype(np.int64), at),
        "n_symbols": row_sums(_SYMBOL[c.data].astype(np.int64), at),
        "n_dup_lines": np.bincount(row[later], minlength=n),
        "n_lines": np.bincount(row, minlength=n),
        "n_repeat_words": row_sums(covered.astype(np.int64), c.bounds),
    }


def base_failed(m: dict[str, np.ndarray]) -> np.ndarray:
    return (m["n_words"] < 10) | (100 * m["n_repeat_words"] > 20 * m["n_words"])


#: Cutoffs of every rule: a fixed grid, so statistics have a fixed size at any input.
GRID = 64
RULES = ("symbols", "dup_lines", "repeats", "short_words", "long_words")


def scores(m: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
    """Each rule's measure on 0 .. GRID - 1; a document is rejected at or above a cutoff."""
    words, chars, lines = (np.maximum(1, m[k]).astype(float) for k in ("n_words", "word_chars", "n_lines"))
    shares = {
        "symbols": m["n_symbols"] / chars * 2,
        "dup_lines": m["n_dup_lines"] / lines,
        "repeats": m["n_repeat_words"] / words * 4,
        "short_words": 1 - m["word_chars"] / words / 8,
        "long_words": m["word_chars"] / words / 24,
    }
    return {k: np.clip(np.floor(v * GRID), 0, GRID - 1).astype(np.int64) for k, v in shares.items()}


#: Strata are classes of length, so there are as many at any input.
STRATA = (10, 50, 200, 1000)


def stratum(n_words: np.ndarray) -> np.ndarray:
    return np.searchsorted(STRATA, n_words, "right")


def binomial_tail(x: int, n: int, p: float) -> float:
    """P(X <= x) for X ~ Binomial(n, p): the regularised incomplete beta function at 1 - p, whatever x and n in few steps."""
    if p <= 0 or x >= n:
        return 1.0
    if p >= 1:
        return 0.0
    return incomplete_beta(n - x, x + 1, 1 - p)


def incomplete_beta(a: float, b: float, z: float) -> float:
    """I_z(a, b) by its continued fraction, on the side where that converges fast."""
    if z > (a + 1) / (a + b + 2):
        return 1 - incomplete_beta(b, a, 1 - z)
    scale = math.exp(math.lgamma(a + b) - math.lgamma(a) - math.lgamma(b) + a * math.log(z) + b * math.log1p(-z)) / a
    if scale == 0:
        return 0.0
    value = upper = 1.0
    lower, step, i = 0.0, 0.0, 0
    while abs(step - 1) > 1e-14:
        i += 1
        k = i // 2
        term = k * (b - k) * z / ((a + 2 * k - 1) * (a + 2 * k)) if i % 2 == 0 else -(a + k) * (a + b + k) * z / ((a + 2 * k) * (a + 2 * k + 1))
        lower = 1 / ((1 + term * lower) or 1e-300)
        upper = (1 + term / upper) or 1e-300
        step = upper * lower
        value *= step
    return min(1.0, scale / value)


def bounded(x: int, n: int, rate: float, error: float) -> bool:
    """Is the Clopper-Pearson upper bound at confidence 1 - error at most ``rate``?

    The bound is the p with P(X <= x) = error, and that tail falls as p grows.
    """
    return n > 0 and x < n and x / n < rate and binomial_tail(x, n, rate) <= error


@dataclass
class RiskControlledRules:
    """``rate``: allowed false rejection of each rule in each stratum; ``error``: chance that any bound fails."""

    rate: float = 0.01
    error: float = 0.05
    cutoffs: dict[tuple[int, str], int] = field(default_factory=dict)

    def fit(self, measures: DataFrame, labels: DataFrame) -> RiskControlledRules:
        """``measures`` has MEASURES; ``labels`` doc_id and quality (1 good), other values and nulls are not used.

        A document with several labels counts as good only if all are 1.
        What comes to the driver is at most strata x rules x GRID counts.
        """
        good = labels.where("quality is not null").groupBy("doc_id").agg(F.min("quality").alias("quality"))
        pairs = measures.join(good, "doc_id").drop("doc_id")
        fields = struct("stratum int, rule string, score int, good long, total long")

        def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            sums = np.zeros((len(STRATA) + 1, len(RULES), GRID, 2), np.int64)
            for batch in batches:
                m = {name: batch.column(name).to_numpy() for name in batch.schema.names}
                use = ~base_failed(m)
                s = stratum(m["n_words"])
                for k, (_, v) in enumerate(scores(m).items()):
                    np.add.at(sums[:, k, :, 0], (s[use & (m["quality"] == 1)], v[use & (m["quality"] == 1)]), 1)
                    np.add.at(sums[:, k, :, 1], (s[use], v[use]), 1)
            a, b, c = np.nonzero(sums[..., 1])
            yield from rows(fields, {"stratum": a, "rule": [RULES[i] for i in b], "score": c, "good": sums[a, b, c, 0], "total": sums[a, b, c, 1]})

        found = pairs.mapInArrow(count, fields).groupBy("stratum", "rule", "score").agg(F.sum("good").alias("good"), F.sum("total").alias("total")).collect()
        self.choose({(r.stratum, r.rule, r.score): (r.good, r.total) for r in found})
        return self

    def choose(self, counts: dict[tuple[int, str, int], tuple[int, int]]) -> None:
        tests = (len(STRATA) + 1) * len(RULES) * GRID
        self.cutoffs = {}
        for s in range(len(STRATA) + 1):
            n = sum(g for (a, b, _), (g, _) in counts.items() if a == s and b == RULES[0])
            for rule in RULES:
                lost = rejected = 0
                for cut in range(GRID - 1, 0, -1):
                    g, t = counts.get((s, rule, cut), (0, 0))
                    lost, rejected = lost + g, rejected + t
                    if not bounded(lost, n, self.rate, self.error / tests):
                        break
                    if t:
                        self.cutoffs[s, rule] = cut

    def verdict(self, m: dict[str, np.ndarray]) -> np.ndarray:
        """Kept: the base holds and no rule rejects."""
        kept, s = ~base_failed(m), stratum(m["n_words"])
        for rule, v in scores(m).items():
            limit = np.array([self.cutoffs.get((i, rule), GRID) for i in range(len(STRATA) + 1)])
            kept &= v < limit[s]
        return kept


def measured(documents: DataFrame) -> DataFrame:
    """MEASURES of every document's whole text; a null text has no words and no lines."""
    fields = struct(MEASURES)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for c in chunks(batch.column("text")):
                yield from rows(fields, {"doc_id": batch.column("doc_id").slice(c.first, len(c)), **measure(c)})

    return documents.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, fields)


def quality_verdicts(documents: DataFrame, labels: DataFrame, rate: float = 0.01, error: float = 0.05) -> DataFrame:
    """One row per row of ``documents``, repeated ones included: measures, base_failed, kept.

    A null or empty text has no words and fails the base.  Labels of unknown
    documents are not used; without labels no cutoff holds and the base decides.
    Other columns are not read; an empty table gives no rows.  A document at a
    cutoff is rejected.
    """
    table = staged(measured(documents))
    rules = RiskControlledRules(rate, error).fit(table, labels)
    fields = T.StructType(table.schema.fields + struct("base_failed boolean, kept boolean").fields)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            m = {name: batch.column(name).to_numpy(zero_copy_only=False) for name in batch.schema.names if name != "doc_id"}
            yield from rows(fields, {**{n: batch.column(n) for n in batch.schema.names}, "base_failed": base_failed(m), "kept": rules.verdict(m)})

    return table.mapInArrow(run, fields).drop("n_lines")


def keep_good(documents: DataFrame, labels: DataFrame, rate: float = 0.01, error: float = 0.05) -> DataFrame:
    """The documents, all columns, that ``quality_verdicts`` keeps; measures are taken again where the text is, so no text is moved."""
    rules = RiskControlledRules(rate, error).fit(measured(documents), labels)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for c in chunks(batch.column("text")):
                kept = rules.verdict(measure(c))
                yield batch.slice(c.first, len(c)).filter(pa.array(kept))

    return documents.mapInArrow(run, documents.schema)
