"""Personal data: exact patterns plus a skip-chain conditional random field.

The patterns give the base spans, which always stay.  The field runs over every
document.  Its variables are the tokens (runs without white space) that hold a
digit or an ``@``; a token without either can be in no span of these kinds, so
it is no variable.  Neighbouring tokens share a transition potential, and tokens
of a document that are equal or similar, however far apart, share a skip
potential, each with the next one like it, so a token repeated n times adds
n - 1 edges.  All potentials are learned from base spans.  Tokens under base
spans are evidence; loopy sum-product messages carry it to the others, and a
token whose belief in an entity is at least ``belief`` becomes a span, with or
without edges.

The field is taught by the patterns, so what it can add are tokens like those
that the patterns find: broken or shortened forms of an entity of the same
document, and tokens whose form and neighbours speak for a kind.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_right
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import arrow_schema, rows, struct

# The kinds in their order and the patterns of the contract.
KINDS = ("email", "ip", "card", "phone")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
_CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DIGIT = re.compile(r"[0-9]")
_TOKEN = re.compile(r"[0-9@][^\x20\x09-\x0D]*")
_SPACES = " \n\t\r\x0b\x0c"
_SPLIT = re.compile(r"[^0-9]+")
_EDGE = " \t\r\n.,;:!?\"'()[]{}<>*$%&#|="


def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        v = int(d) * (1 + i % 2)
        total += v - 9 * (v > 9)
    return total % 10 == 0


def emails(text: str) -> Iterator[tuple[int, int]]:
    """Each ``@`` is tried once with the longest local part before it, so long runs cost linear time."""
    free, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > free and text[start - 1] in _LOCAL:
            start -= 1
        m = _DOMAIN.match(text, at + 1) if start < at else None
        if m:
            yield start, m.end()
            free = m.end()
        else:
            free = at + 1
        at = text.find("@", free)


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(kind index, start, stop) in the order of kinds, then of starts."""
    out = [(0, a, b) for a, b in emails(text)] if "@" in text else []
    if _DIGIT.search(text):
        out += [(1, m.start(), m.end()) for m in _IP.finditer(text) if all(len(x) < 4 and int(x) <= 255 or int(x[-9:]) <= 255 and not x[:-3].strip("0") for x in m[0].split("."))]
        for m in _CARD.finditer(text):
            if m.end() - m.start() >= 16:
                digits = _SPLIT.sub("", m[0])
                if 16 <= len(digits) <= 19 and luhn(digits):
                    out.append((2, m.start(), m.end()))
        if "+" in text:
            out += [(3, m.start(), m.end()) for m in _PHONE.finditer(text) if 8 <= len(_SPLIT.sub("", m[0])) <= 15]
    return out


def tokens(text: str) -> list[tuple[int, int]]:
    """Token spans without punctuation at their edges; a leading ``+`` stays.

    From the first digit or ``@`` a token is followed to its end, and back to
    the white space before it, never past the token before: linear time.
    """
    out, free = [], 0
    for m in _TOKEN.finditer(text):
        at = m.start()
        start = max(free, 1 + max(text.rfind(c, free, at) for c in _SPACES))
        free = m.end()
        s = text[start:free]
        left = s.lstrip(_EDGE)
        core = left.rstrip(_EDGE)
        if core:
            a = free - len(left)
            out.append((a, a + len(core)))
    return out


def features(text: str, a: int, b: int) -> np.ndarray:
    """What a token's form and the two characters before it say."""
    return _features(text[a:b], text[max(0, a - 2) : a])


def _features(s: str, before: str) -> np.ndarray:
    digits = _SPLIT.sub("", s)
    n, letters = len(digits), sum(c.isalpha() for c in s)
    user, _, host = s.partition("@")
    return np.array(
        [
            1, n == 0, 0 < n < 3, n == 3, 3 < n < 7, n == 7, 7 < n < 13, 13 <= n < 16, 16 <= n < 20, n >= 20, letters == 0, 0 < letters <= n, letters > n,
            "@" in s, bool(user and host), "." in host, "." in s, s.count(".") == 3, "-" in s, s.startswith("+"), "(" in before, "+" in before, "=" in before or '"' in before, ":" in s or "/" in s,
        ],
        float,
    )


def likeness(text: str, a: int, b: int) -> list[str]:
    """Keys under which tokens count as equal or similar."""
    s = text[a:b].casefold()
    digits = _SPLIT.sub("", s)
    keys = ["w" + s] if len(s) >= 6 else []
    if len(digits) >= 7:
        keys += ["d" + digits, "t" + digits[-7:]]
    if "@" in s:
        keys.append("u" + s.partition("@")[0])
    return keys


def skip_edges(keys: list[list[str]]) -> list[tuple[int, int]]:
    """Each token with the next one that shares a key."""
    last: dict[str, int] = {}
    found = set()
    for i, own in enumerate(keys):
        for k in own:
            if k in last:
                found.add((last[k], i))
            last[k] = i
    return sorted(found)


LABELS = len(KINDS) + 1  # 0: no entity
#: Tokens whose messages are computed together, from whole documents.
GATHER = 1 << 14


@dataclass
class Graph:
    """``spans`` of tokens, ``label`` from base spans (0: none), chain and skip edges (n x 2) by token index."""

    spans: list[tuple[int, int]]
    label: np.ndarray
    chain: np.ndarray
    skips: np.ndarray


def graph(text: str, base: list[tuple[int, int, int]]) -> Graph:
    at = tokens(text)
    label, stops = np.zeros(len(at), int), [y for _, y in at]
    for kind, a, b in reversed(base):
        i = bisect_right(stops, a)
        while i < len(at) and at[i][0] < b:
            label[i] = kind + 1
            i += 1
    chain = [(i, i + 1) for i in range(len(at) - 1) if not text[at[i][1] : at[i + 1][0]].strip(_EDGE)]
    near = set(chain)
    skips = [e for e in skip_edges([likeness(text, *x) for x in at]) if e not in near]
    return Graph(at, label, np.array(chain, int).reshape(-1, 2), np.array(skips, int).reshape(-1, 2))


def propagate(unary: np.ndarray, edges: np.ndarray, kind: np.ndarray, potentials: np.ndarray, rounds: int) -> np.ndarray:
    """Beliefs of loopy sum-product, damped by half, after a fixed number of rounds.

    unary: log scores (n x L); edges: (m x 2); potentials: log potentials
    (k x L x L), of which an edge has that of its kind.
    """
    n, m = len(unary), len(edges)
    out = unary.astype(float)
    if m:
        source, target = edges.T.ravel(), edges[:, ::-1].T.ravel()
        back = np.concatenate([np.arange(m, 2 * m), np.arange(m)])
        top = potentials.max((1, 2), keepdims=True)
        factors = np.exp(potentials - top)
        groups = [(np.flatnonzero(kind == k) + shift, f) for k in range(len(factors)) for shift, f in ((0, factors[k]), (m, factors[k].T))]
        message = np.zeros((2 * m, unary.shape[1]))
        for _ in range(rounds):
            total = unary + np.stack([np.bincount(target, x, n) for x in message.T], 1)
            x = total[source] - message[back]
            x = np.exp(x - x.max(1, keepdims=True))
            for own, f in groups:
                x[own] = x[own] @ f
            x = np.log(np.maximum(x, 1e-300))
            message = (message + x - x.max(1, keepdims=True)) / 2
        out = unary + np.stack([np.bincount(target, x, n) for x in message.T], 1)
    out = np.exp(out - out.max(1, keepdims=True, initial=-np.inf))
    return out / out.sum(1, keepdims=True)


@dataclass
class SkipChainField:
    """``sample``: documents with candidates that the field is fitted on (in expectation; chosen by a hash of the id)."""

    sample: int = 800
    belief: float = 0.9
    rounds: int = 15
    weights: np.ndarray | None = None
    potentials: np.ndarray | None = None

    def fit(self, texts: list[str]) -> SkipChainField:
        """Pseudo-likelihood with base spans as labels: the labels of a token's neighbours are features of it.

        A token that has neighbours takes part twice, with its own features and
        without them.  What a pattern found is told by its form alone, which
        would leave the potentials untrained; the second copy teaches what a
        neighbour's label says by itself.
        """
        n = len(features("1", 0, 1))
        x, y = [np.zeros((0, n + 1 + 2 * LABELS))], [np.zeros(0, int)]
        for text in texts:
            g = graph(text, base_spans(text))
            own = np.zeros((len(g.spans), n + 1 + 2 * LABELS))
            for i, (a, b) in enumerate(g.spans):
                own[i, :n] = features(text, a, b)
            for block, edges in ((n + 1, g.chain), (n + 1 + LABELS, g.skips)):
                for p, q in ((edges[:, 0], edges[:, 1]), (edges[:, 1], edges[:, 0])):
                    np.add.at(own, (p, block + g.label[q]), 1)
            linked = own[:, n + 1 :].any(1)
            hidden = own[linked]
            hidden[:, :n], hidden[:, n] = 0, 1
            x += [own, hidden]
            y += [g.label, g.label[linked]]
        x, y = np.concatenate(x), np.concatenate(y)
        w = np.zeros((x.shape[1], LABELS))
        if len(x):
            # equal rows are one row with a weight
            rows_, times = np.unique(np.column_stack([x, y]), axis=0, return_counts=True)
            x, target, share = rows_[:, :-1], np.eye(LABELS)[rows_[:, -1].astype(int)], times[:, None] / times.sum()
            speed = np.zeros_like(w)
            for _ in range(600):
                z = x @ w
                z -= z.max(1, keepdims=True)
                p = np.exp(z)
                p /= p.sum(1, keepdims=True)
                speed = 0.9 * speed + x.T @ ((target - p) * share) - 1e-4 * w
                w = w + 0.3 * speed
        pair = w[n + 1 :].reshape(2, LABELS, LABELS)
        self.weights, self.potentials = w[:n], (pair + pair.transpose(0, 2, 1)) / 2
        return self

    def beliefs(self, texts: list[str], graphs: list[Graph]) -> np.ndarray:
        """Label probabilities of the tokens of all graphs, one after another; graphs do not touch each other."""
        first = np.cumsum([0, *(len(g.spans) for g in graphs)])
        form: dict[tuple[str, str], int] = {}
        place = [form.setdefault((t[a:b], t[max(0, a - 2) : a]), len(form)) for t, g in zip(texts, graphs, strict=True) for a, b in g.spans]
        unary = (np.array([_features(*x) for x in form]) @ self.weights)[place]
        label = np.concatenate([g.label for g in graphs])
        known = label > 0
        unary[known] = -50.0
        unary[known, label[known]] = 0.0
        chain, skips = (np.concatenate([e + f for e, f in zip(edges, first, strict=False)]) for edges in ([g.chain for g in graphs], [g.skips for g in graphs]))
        kind = np.repeat([0, 1], [len(chain), len(skips)])
        return propagate(unary, np.concatenate([chain, skips]), kind, self.potentials, self.rounds)

    def added(self, texts: list[str], bases: list[list[tuple[int, int, int]]]) -> list[list[tuple[int, int, int]]]:
        """For each text the spans that the field adds outside its base spans."""
        out: list[list[tuple[int, int, int]]] = [[] for _ in texts]
        held: list[tuple[int, Graph]] = []
        size = 0

        def decide() -> None:
            p = self.beliefs([texts[i] for i, _ in held], [g for _, g in held])
            at = 0
            for i, g in held:
                own = p[at : at + len(g.spans)]
                at += len(g.spans)
                best = own.argmax(1)
                for k in np.flatnonzero((g.label == 0) & (best > 0) & (own.max(1) >= self.belief)):
                    out[i].append((int(best[k]) - 1, *g.spans[k]))

        for i, (text, base) in enumerate(zip(texts, bases, strict=True)):
            g = graph(text, base)
            if (g.label == 0).any():  # else there is nothing to decide
                held.append((i, g))
                size += len(g.spans)
            if size >= GATHER:
                decide()
                held, size = [], 0
        if held:
            decide()
        return out


def sampled_field(documents: DataFrame, text: str = "text", sample: int = 800) -> SkipChainField:
    """A field fitted on the whole texts of a bounded sample of the documents that hold a digit or an ``@``."""
    some = documents.where(F.col(text).rlike("[0-9]{3}|@")).select("doc_id", text)
    n = some.count()
    chosen = some.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) / float(1 << 20) < min(1.0, sample / max(1, n)))
    # the limit is for ids that occur in many rows; with distinct ids the sample does not reach it
    found = chosen.select(F.col(text).alias("t")).orderBy(F.xxhash64("doc_id", text), text).limit(2 * sample)
    return SkipChainField(sample).fit(sorted(r.t for r in found.collect()))


def written(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for k, a, b in spans)


def find(documents: DataFrame, field: SkipChainField, text: str = "text") -> DataFrame:
    """doc_id, counts of base spans, base_sha256, spans, n_added for whole texts.

    One row for each row of ``documents``, repeated ones included; a null text
    is empty, other columns are not read, an empty table gives none.  Spans that
    start together are ordered by kind.
    """
    fields = struct("doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_added long")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            counts, digests, spans, added = [], [], [], []
            texts = [x.as_py() or "" for x in batch.column(text)]
            bases = [base_spans(t) for t in texts]
            for base, more in zip(bases, field.added(texts, bases), strict=True):
                counts.append([sum(k == i for k, _, _ in base) for i in range(len(KINDS))])
                digests.append(hashlib.sha256(written(base).encode()).hexdigest())
                spans.append(written(sorted(base + more)))
                added.append(len(more))
            columns = dict(zip(("n_email", "n_ip", "n_card", "n_phone"), np.array(counts, np.int64).reshape(-1, 4).T, strict=True))
            yield from rows(fields, {"doc_id": batch.column("doc_id"), **columns, "base_sha256": digests, "spans": spans, "n_added": added})

    return documents.select(F.col("doc_id").cast("long"), text).mapInArrow(run, fields)


def private_data(documents: DataFrame) -> DataFrame:
    """``find`` with a field fitted on a sample of the same documents; without any digit or ``@`` there it adds nothing."""
    return find(documents, sampled_field(documents))


def redact_texts(texts: list[str], field: SkipChainField) -> list[str]:
    """Texts with every span replaced by its kind in brackets; of overlapping spans the first one, and the longer reach, counts."""
    bases, done = [base_spans(t) for t in texts], []
    for text, base, more in zip(texts, bases, field.added(texts, bases), strict=True):
        out, end = [], 0
        for a, b, k in sorted((a, b, k) for k, a, b in base + more):
            if a >= end:
                out += [text[end:a], f"[{KINDS[k].upper()}]"]
            end = max(end, b)
        done.append("".join([*out, text[end:]]))
    return done


def redacted(documents: DataFrame) -> DataFrame:
    """The documents with every span replaced by its kind and n_chars set to the new length.

    All rows and columns stay, whatever the columns' names; null texts stay null.
    """
    field, schema = sampled_field(documents), documents.schema
    assert isinstance(schema, T.StructType)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        types = arrow_schema(schema)
        for batch in batches:
            texts = [x.as_py() for x in batch.column("text")]
            clean = iter(redact_texts([t for t in texts if t is not None], field))
            texts = [None if t is None else next(clean) for t in texts]
            new = {"text": pa.array(texts, types.field("text").type)}
            if "n_chars" in schema.names:
                new["n_chars"] = pa.array([None if t is None else len(t) for t in texts]).cast(types.field("n_chars").type)
            yield pa.RecordBatch.from_arrays([new.get(f.name, batch.column(f.name)).cast(f.type) for f in types], schema=types)

    return documents.mapInArrow(run, schema)
