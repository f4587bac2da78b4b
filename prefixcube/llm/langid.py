"""Language mixtures: proportions by expectation-maximisation, set by penalised likelihood.

A language is a distribution over hashed byte trigrams inside words.  The words
of a document are drawn from its languages in unknown proportions; a word's
likelihood under a language is the product over its trigrams.  EM finds the
proportions.  Sets of the m strongest languages are compared by log-likelihood
less ``penalty * log(words)`` for each language after the first.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fold, rows, struct
from .textkernel import Chunk, chunks, row_sums

BITS = 15
_LETTER = np.zeros(256, np.uint8)
_LETTER[97:123] = np.arange(97, 123)
_LETTER[65:91] = np.arange(97, 123)
_LETTER[128:] = np.arange(128, 256)
_ANY_LETTER = regex.compile(r"\p{L}")


def trigrams(c: Chunk) -> tuple[np.ndarray, np.ndarray]:
    """Bucket of the trigram that ends at each byte, and whether it counts (it ends on, or follows, a letter byte).

    Bytes that are not letters are one boundary symbol, and so is a row's edge.
    """
    b = _LETTER[c.data].astype(np.uint32)
    n = len(b)
    one, two = np.zeros(n, np.uint32), np.zeros(n, np.uint32)
    one[1:], two[2:] = b[:-1], b[:-2]
    first = c.offsets[:-1][np.diff(c.offsets) > 0]
    one[first] = two[first] = 0
    second = c.offsets[:-1][np.diff(c.offsets) > 1] + 1
    two[second] = 0
    code = (two << np.uint32(16) | one << np.uint32(8) | b) * np.uint32(2654435761)
    return (code >> np.uint32(32 - BITS)).astype(np.int32), (b > 0) | (one > 0)


@dataclass
class LanguageMixture:
    """``sample``: documents of each language that are learned from (in expectation; chosen by a hash of the id)."""

    sample: int = 1500
    rounds: int = 12
    penalty: float = 2.0
    languages: list[str] = field(default_factory=list)
    logs: np.ndarray | None = None

    def fit(self, labelled: DataFrame) -> LanguageMixture:
        """``labelled``: doc_id, text, lang; rows with a null are not used.

        To the driver come at most languages x 2**BITS counts.
        """
        known = labelled.where("lang is not null and text is not null")
        sizes = {r.lang: r["n"] for r in known.groupBy("lang").agg(F.count("*").alias("n")).collect()}
        self.languages = sorted(sizes)
        if not sizes:
            return self
        share = F.create_map(*[F.lit(x) for lang, n in sizes.items() for x in (lang, min(1.0, self.sample / n))])[F.col("lang")]
        chosen = known.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) / float(1 << 20) < share).select("lang", "text")
        index = {lang: i for i, lang in enumerate(self.languages)}
        fields = struct("lang int, gram int, n long")

        def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            sums = np.zeros(len(index) << BITS, np.int64)
            for batch in batches:
                of = np.array([index[x] for x in batch.column("lang").to_pylist()], np.int64)
                for c in chunks(batch.column("text")):
                    gram, use = trigrams(c)
                    row = np.repeat(of[c.first : c.first + len(c)], np.diff(c.offsets))
                    sums += np.bincount((row << BITS | gram)[use], minlength=len(sums))
            at = np.flatnonzero(sums)
            yield from rows(fields, {"lang": at >> BITS, "gram": at & ((1 << BITS) - 1), "n": sums[at]})

        counts = np.full((len(index), 1 << BITS), 0.5)
        for r in chosen.mapInArrow(count, fields).groupBy("lang", "gram").agg(F.sum("n").alias("n")).toLocalIterator():
            counts[r.lang, r.gram] += r["n"]
        self.logs = np.log(counts / counts.sum(1, keepdims=True)).astype(np.float32)
        return self

    def mixtures(self, c: Chunk) -> tuple[np.ndarray, np.ndarray]:
        """Proportions (rows x languages) of the selected sets, and how many words count in each row."""
        k, n = len(self.languages), len(c)
        gram, use = trigrams(c)
        gram = gram[use]
        place = np.concatenate([[0], np.cumsum(use)])
        stop = np.minimum(c.stops + 1, c.offsets[c.word_row + 1])  # with the boundary after the word
        lo, hi = place[c.starts], place[stop]
        good = hi > lo
        lo, hi, row = lo[good], hi[good], c.word_row[good]
        bounds = np.searchsorted(row, np.arange(n + 1))
        words = np.diff(bounds)
        like = np.empty((k, len(row)), np.float64)
        for i in range(k):
            sums = np.concatenate([[0.0], np.cumsum(self.logs[i][gram], dtype=np.float64)])
            like[i] = sums[hi] - sums[lo]
        top = like.max(0) if len(row) else np.zeros(0)
        p = np.exp(np.maximum(like - top, -60)).astype(np.float32)

        def em(theta: np.ndarray, p: np.ndarray, row: np.ndarray, bounds: np.ndarray, rounds: int) -> tuple[np.ndarray, np.ndarray]:
            size = np.maximum(1, np.diff(bounds)).astype(np.float32)
            total = np.zeros(len(row), np.float32)
            for _ in range(rounds):
                part = theta[:, row] * p
                total = np.maximum(part.sum(0), 1e-30)
                part /= total
                theta = np.stack([row_sums(x.astype(np.float64), bounds) for x in part]).astype(np.float32) / size
            return theta, row_sums(np.log(total).astype(np.float64), bounds)

        theta, _ = em(np.full((k, n), 1 / k, np.float32), p, row, bounds, self.rounds)
        order = np.argsort(-theta, 0, kind="stable")
        chosen = np.zeros((k, n), np.float32)
        chosen[order[0], np.arange(n)] = 1
        best = row_sums(np.log(np.maximum(p[order[0][row], np.arange(len(row))], 1e-30)).astype(np.float64), bounds) if len(row) else np.zeros(n)
        for m in range(2, k + 1):
            # a further language can only raise the likelihood by what its share explains
            rows_ = np.flatnonzero((np.take_along_axis(theta, order[m - 1 : m], 0)[0] > 0.01) & (words > 0))
            if not len(rows_):
                break
            pick = np.isin(row, rows_)
            sub = np.searchsorted(rows_, row[pick])
            b = np.searchsorted(sub, np.arange(len(rows_) + 1))
            start = np.zeros((k, len(rows_)), np.float32)
            for j in range(m):
                start[order[j, rows_], np.arange(len(rows_))] = np.maximum(theta[order[j, rows_], rows_], 1e-4)
            start /= start.sum(0)
            fitted, value = em(start, p[:, pick], sub, b, 4)
            value -= self.penalty * (m - 1) * np.log(np.maximum(2, words[rows_]))
            better = value > best[rows_]
            chosen[:, rows_[better]] = fitted[:, better]
            best[rows_[better]] = value[better]
        return chosen, words

    def transform(self, documents: DataFrame, text: str = "text") -> DataFrame:
        """Adds lang_pred, score (its share) and languages (the set, strongest first) to doc_id and held_out.

        A text that is null or has no letter, or any text if nothing was
        learned, is ``und`` with score 0.
        """
        fields = struct("doc_id long, held_out boolean, lang_pred string, score double, languages array<string>")

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for c in chunks(batch.column(text)):
                    n = len(c)
                    part = batch.slice(c.first, n)
                    pred, score, sets = ["und"] * n, np.zeros(n), [[] for _ in range(n)]
                    if self.languages:
                        shares, words = self.mixtures(c)
                        texts = part.column(text)
                        best, order = shares.argmax(0), np.argsort(-shares, 0, kind="stable")
                        for i in range(n):
                            if words[i] or len(c.data):
                                value = texts[i].as_py()
                                if value and _ANY_LETTER.search(value):
                                    pred[i], score[i] = self.languages[best[i]], min(1.0, float(shares[best[i], i]))
                                    sets[i] = [self.languages[j] for j in order[:, i] if shares[j, i] > 0]
                    yield from rows(fields, {"doc_id": part.column("doc_id"), "held_out": part.column("held_out"), "lang_pred": pred, "score": score, "languages": sets})

        return documents.select(F.col("doc_id").cast("long"), "held_out", text).mapInArrow(run, fields)


def language_predictions(documents: DataFrame) -> DataFrame:
    """doc_id, held_out, lang_pred, score, languages; fold 0 of 5 is held out."""
    docs = documents.select("doc_id", "text", "lang", (fold("doc_id", 5) == 0).alias("held_out"))
    return LanguageMixture().fit(docs.where("not held_out").select("doc_id", "text", "lang")).transform(docs)
