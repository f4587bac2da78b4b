"""Quality by compression: one zstandard dictionary of good text, one of bad text.

A text that compresses better with the good dictionary resembles good text.
The difference of the two compressed sizes over the plain size becomes a
probability by a logistic curve fitted on labelled rows that neither dictionary
has seen.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fold, rows, struct

THRESHOLD = 0.7
#: Bytes of one dictionary and the compression level.
DICTIONARY_BYTES, LEVEL = 64 << 10, 3


@dataclass
class CompressionClassifier:
    """``sample``: labelled rows of each label that are used at most (in expectation; chosen by a hash of the id).

    ``sample_bytes`` is the most that a label's rows may hold together: in the
    order of the hash, the first row that does not fit and all after it are left
    out of the fit, whatever their lengths.
    """

    sample: int = 1500
    sample_bytes: int = 12 << 20
    good: bytes = b""
    bad: bytes = b""
    weights: tuple[float, float, float] = (0.0, 0.0, 0.0)

    def fit(self, documents: DataFrame, labels: DataFrame) -> CompressionClassifier:
        """``documents``: doc_id, text; ``labels``: doc_id, quality (0 or 1), one row for each id.

        Null and empty texts and other labels are not used.  With fewer than two
        rows of a label, or texts that no dictionary can be made of, every score
        is 0.5.  The sample is drawn from the labels, so what
        is broadcast to the documents is bounded and no text is moved but the
        sampled rows.
        """
        known = labels.where("quality in (0, 1)")
        sizes = {r.quality: r["n"] for r in known.groupBy("quality").agg(F.count("*").alias("n")).collect()}
        share = F.when(F.col("quality") == 1, min(1.0, self.sample / max(1, sizes.get(1, 0)))).otherwise(min(1.0, self.sample / max(1, sizes.get(0, 0))))
        order = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) / float(1 << 20)
        sampled = known.withColumn("at", order).where(F.col("at") < share)
        chosen = documents.where("length(text) > 0").join(F.broadcast(sampled), "doc_id").select("quality", "text", "at", "doc_id")
        texts: dict[int, list[bytes]] = {0: [], 1: []}
        room = {0: self.sample_bytes, 1: self.sample_bytes}
        for r in chosen.orderBy("at", "doc_id", "text").toLocalIterator():
            raw = r.text.encode()
            room[r.quality] -= len(raw)
            if room[r.quality] >= 0:
                texts[r.quality].append(raw)
        if min(map(len, texts.values())) < 2:
            return self
        # two of three rows build the dictionaries, the others calibrate
        self.good, self.bad = (self._dictionary([x for i, x in enumerate(texts[q]) if i % 3]) for q in (1, 0))
        if not (self.good and self.bad):
            self.good = b""
            return self
        held = [(x, q) for q in (0, 1) for x in texts[q][::3]]
        f = self._features([x for x, _ in held])
        y = np.array([q for _, q in held], float)
        w, design = np.zeros(3), np.column_stack([np.ones(len(y)), f])
        for _ in range(50):  # Newton steps of a ridge logistic fit
            p = 1 / (1 + np.exp(-design @ w))
            step = np.linalg.solve((design * (p * (1 - p))[:, None]).T @ design + 1e-3 * np.eye(3), design.T @ (y - p) - 1e-3 * w)
            w += step
            if abs(step).max() < 1e-8:
                break
        self.weights = tuple(map(float, w))
        return self

    @staticmethod
    def _dictionary(samples: list[bytes]) -> bytes:
        """The trainer refuses little text; such samples are given again, twice as often, until it takes them."""
        while True:
            try:
                return zstandard.train_dictionary(DICTIONARY_BYTES, samples, level=LEVEL, threads=1).as_bytes()
            except zstandard.ZstdError:
                if len(samples) > 1 << 16:
                    return b""
                samples = samples * 2

    def _features(self, texts: list[bytes]) -> np.ndarray:
        """Size difference per byte, in tens of percent, and the plain compressed share."""
        two = [zstandard.ZstdCompressor(level=LEVEL, dict_data=zstandard.ZstdCompressionDict(d), write_content_size=False, write_dict_id=False) for d in (self.good, self.bad)]
        out = np.zeros((len(texts), 2))
        for i, raw in enumerate(texts):
            if raw:
                a, b = (len(z.compress(raw)) for z in two)
                out[i] = (b - a) / len(raw) * 10, min(a, b) / len(raw)
        return out

    def score(self, texts: list[bytes]) -> np.ndarray:
        if not self.good:
            return np.full(len(texts), 0.5)
        f = self._features(texts)
        return 1 / (1 + np.exp(-np.clip(self.weights[0] + f @ np.array(self.weights[1:]), -30, 30)))

    def transform(self, documents: DataFrame, text: str = "text") -> DataFrame:
        """Adds score and predicted to doc_id and held_out; a null or empty text has the score of an empty text."""
        fields = struct("doc_id long, held_out boolean, score double, predicted int")

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                p = np.concatenate([np.zeros(0), *(self.score([(x.as_py() or "").encode() for x in batch.column(text).slice(i, 256)]) for i in range(0, len(batch), 256))])
                yield from rows(fields, {"doc_id": batch.column("doc_id"), "held_out": batch.column("held_out"), "score": p, "predicted": (p >= THRESHOLD).astype(np.int32)})

        return documents.select(F.col("doc_id").cast("long"), "held_out", text).mapInArrow(run, fields)


def quality_scores(documents: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted of every document; fold 2 of 4 is held out.

    A document with several labels takes part only where they agree.
    """
    docs = documents.select("doc_id", "text", (fold("doc_id", 4) == 2).alias("held_out"))
    agreed = labels.where("quality is not null").groupBy("doc_id").agg(F.min("quality").alias("quality"), F.max("quality").alias("most")).where("quality = most").select("doc_id", "quality")
    model = CompressionClassifier().fit(docs.where("not held_out"), agreed.where(fold("doc_id", 4) != 2))
    return model.transform(docs)
