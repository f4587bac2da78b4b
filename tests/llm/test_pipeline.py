"""The whole pipeline against the same decisions made one document after another."""

from collections import Counter

import numpy as np
import pytest

import corpus_pipeline
from prefixcube.llm import dartminhash, decontam, rules
from test_operators import best_edits, brute_classes, encoding, naive_measures, naive_pii, sha  # noqa: F401


def leaks(items, text):
    """Does an item occur within its budget: edit distance of every item of which one of budget + 1 pieces occurs."""
    for s, budget in items:
        cuts = [len(s) * k // (budget + 1) for k in range(budget + 2)]
        if any(s[a:b] in text for a, b in zip(cuts, cuts[1:])) and best_edits(s, text) <= budget:
            return True
    return False


def redact(text):
    """Base spans alone: in these texts the field finds nothing more."""
    out, end = [], 0
    for a, b, k in sorted((a, b, k) for k, a, b in naive_pii(text)):
        if a >= end:
            out += [text[end:a], f"[{('EMAIL', 'IP', 'CARD', 'PHONE')[k]}]"]
        end = max(end, b)
    return "".join([*out, text[end:]])


def test_pipeline(spark, sf, encoding):  # noqa: F811
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    bench = spark.read.parquet(f"{sf}/benchmark.parquet")
    kept = [(r.doc_id, r.text) for r in docs.collect()]
    # so few labels allow no cutoff, so the base decides alone
    assert rules.RiskControlledRules().fit(rules.measured(docs), spark.read.parquet(f"{sf}/labels.parquet")).cutoffs == {}
    kept = [(i, t) for i, t in kept if not ((m := naive_measures(t))[0] < 10 or 100 * m[4] > 20 * m[0])]
    first = {i for i, c in brute_classes(kept) if i == c}
    kept = [(i, t) for i, t in kept if i in first]
    items = [(s, max(1, len(s) // 10)) for r in bench.collect() if (s := " ".join(r.text.lower().split()))]
    assert min(len(s) for s, _ in items) >= decontam.LEAST_CHARS
    kept = [(i, t) for i, t in kept if not leaks(items, " ".join(t.lower().split()))]
    kept = [(i, redact(t)) for i, t in kept]
    want = Counter((i, len(e := encoding.encode_ordinary(t)), sha(np.array(e, "<u4").tobytes()), sha(t)) for i, t in kept)
    got = corpus_pipeline.run(spark, sf)
    assert Counter(map(tuple, got.collect())) == want


@pytest.mark.parametrize("k", range(4))
def test_stages_keep_the_columns(spark, sf, k):
    """Extra columns, nulls, repeated rows and an empty table pass through every stage but the last."""
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(20)
    odd = spark.createDataFrame([(None, None, None, None, None), (1, "", "en", "s", 0), (7, "x y " * 20, None, "s", 1)], docs.schema)
    docs = docs.unionByName(odd).unionByName(odd).selectExpr("*", "doc_id as node", "n_chars as key")
    out = corpus_pipeline.STAGES[k][1](spark, docs, sf)
    assert out.columns == docs.columns and out.count() <= docs.count()
    assert corpus_pipeline.STAGES[k][1](spark, docs.limit(0), sf).count() == 0


def test_names():
    assert [n for n, _ in corpus_pipeline.STAGES][1].startswith("MinHash") and len(corpus_pipeline.STAGES) == 5
    assert dartminhash.SIMILARITY == 0.8 and dartminhash.WORDS == 5
