"""Every operator against a brute-force version, on the smallest tables and on planted edge cases."""

import base64
import hashlib
import math
import re
import zlib
from collections import Counter, defaultdict
from decimal import Decimal

import numpy as np
from prefixcube import _tokenizer_assets
import pytest
import tiktoken
import xxhash
import zstandard
from pyspark.sql import functions as F

from prefixcube.llm import bpe, chat, common, components, compression, dartminhash, decontam, langid, lm, pii, queries, rules, substring

WORD = re.compile(r"[^\x20\x09-\x0D]+")
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def sha(x):
    return hashlib.sha256(x if isinstance(x, bytes) else x.encode()).hexdigest()


@pytest.fixture(scope="module")
def edge(spark):
    """Nulls, empty and long texts, ties, repeated rows and a clashing extra column."""
    long = " ".join(f"w{i % 977}x{i % 31}" for i in range(30_000))
    copy = " ".join(f"alpha{i} beta{i * 7 % 13}" for i in range(40))
    near = copy.replace("alpha5 ", "gamma5 ")
    data = [
        (1, None), (2, ""), (3, "   \n\t "), (4, long), (5, copy), (6, copy), (6, copy), (7, near), (8, "one two"), (None, copy), (9, "one  two"),
        (10, "a\nb c\nb c\n\n\nb c \n"), (11, "é" * 400 + " ü" * 40), (12, "x" * 5000), (13, "same " * 300), (14, "1 2 3 4 5 6 7 8 9 10 11"), (15, "ONE two ### </turn>"),
    ]
    return spark.createDataFrame([(i, t, "en" if i and i % 2 else None, None, 0, i) for i, t in data], DOCS + ", key long")


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


def texts(df):
    return [(r.doc_id, r.text or "") for r in df.collect()]


@pytest.fixture(scope="module")
def encoding():
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb"))}
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


@pytest.mark.parametrize("which", ["edge", "docs"])
def test_bpe(request, which, encoding):
    df = request.getfixturevalue(which)
    got = bpe.round_trip_digests(df, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN).collect()
    want = [(i, len(e := encoding.encode_ordinary(t)), sha(np.array(e, "<u4").tobytes()), sha(t)) for i, t in texts(df)]
    assert Counter(map(tuple, got)) == Counter(want)


def test_bpe_columns(edge):
    tokenizer = bpe.BytePairTokenizer(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
    out = tokenizer.decode(tokenizer.encode(edge)).collect()
    assert all(bytes(r.decoded).decode() == (r.text or "") for r in out) and len(out) == edge.count()
    assert tokenizer.encode(edge.limit(0)).count() == 0


def test_bpe_heap_equals_matrix(encoding):
    codec = bpe.Codec(open(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb").read(), _tokenizer_assets.PATTERN)
    rng = np.random.default_rng(1)
    for _ in range(60):
        piece = bytes(rng.choice(list(b"aehtions"), int(rng.integers(2, 250))).tolist())
        assert codec._long(piece).tolist() == codec._bucket([piece], 256)[0].tolist()


def naive_pii(text):
    patterns = [r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", r"[0-9]([\x20-]?[0-9])+", r"\+[0-9][\x20().0-9-]+[0-9]"]
    tests = [lambda s: True, lambda s: all(int(x) <= 255 for x in s.split(".")), lambda s: 16 <= len(d := re.sub(r"\D", "", s)) <= 19 and pii.luhn(d), lambda s: 8 <= len(re.sub(r"\D", "", s)) <= 15]
    return [(k, m.start(), m.end()) for k, (p, ok) in enumerate(zip(patterns, tests)) for m in re.finditer(p, text) if ok(m[0])]


def test_pii_base(docs, edge):
    rng = np.random.default_rng(2)
    made = ["".join(rng.choice(list("ab1250.@+ -()é"), 120)) for _ in range(1500)] + ["mail a.b@c.d@e.f x@y 1.2.3.4.5 0001.2.3.04 300.1.1.1", "4111 1111 1111 1111, +49 (30) 1234-567."]
    for t in made + [t for _, t in texts(docs)]:
        assert pii.base_spans(t) == naive_pii(t)
    got = {r.doc_id: r for r in pii.private_data(docs).collect()}
    for i, t in texts(docs):
        base = naive_pii(t)
        assert got[i].base_sha256 == sha(pii.written(base)) and set(pii.written(base).split(",")) <= set(got[i].spans.split(","))
    assert pii.private_data(edge).count() == edge.count() and pii.private_data(edge.limit(0)).count() == 0


TAUGHT = ["call +1 (436) 555-8670 now", "id 17 of 90", "mail joe.doe@mail.example.com please", "from 174.91.180.241 on", "in 1999 and 2020", "nr 4111111111111111 card"] * 20
TAUGHT += ["ask ann@host.org or ann@host.org, not 1.2.3.4 nor 1.2.3.4, seen 12345678 and 12345678"] * 10


def test_pii_field_enforces_consistency(spark):
    field = pii.SkipChainField().fit(TAUGHT)
    text = "Write to joe.doe@mail.example.com today. " + "word " * 300 + "Again joe.doe@mail said 1999."
    found = [text[a:b] for _, a, b in field.added([text], [pii.base_spans(text)])[0]]
    assert found == ["joe.doe@mail"]
    assert field.added(["just 1999 and 2020", "", "no digit"], [[], [], []]) == [[], [], []]
    # like labels attract along skip edges, by what was learned
    skip = field.potentials[1]
    assert all(skip[i, i] > skip[i, j] for i in range(pii.LABELS) for j in range(pii.LABELS) if i != j and i in (0, 1, 2))


def exact_spans(field, text):
    """Added spans by summing over all labellings of the tokens."""
    base = naive_pii(text)
    at = [(m.start(), m.end()) for m in re.finditer(r"[^\x20\x09-\x0D]*[0-9@][^\x20\x09-\x0D]*", text)]
    at = [(a + len(text[a:b]) - len(text[a:b].lstrip(pii._EDGE)), b - len(text[a:b]) + len(text[a:b].rstrip(pii._EDGE))) for a, b in at if text[a:b].strip(pii._EDGE)]
    fixed = [next((k + 1 for k, x, y in base if x < b and y > a), 0) for a, b in at]
    keys = [set(pii.likeness(text, a, b)) for a, b in at]
    edges = {(i, i + 1): 0 for i in range(len(at) - 1) if not text[at[i][1] : at[i + 1][0]].strip(pii._EDGE)}
    for k in set().union(*keys) if keys else ():
        own = [i for i in range(len(at)) if k in keys[i]]
        for e in zip(own, own[1:]):
            edges.setdefault(e, 1)
    p = np.zeros((len(at), pii.LABELS))
    for labels in np.ndindex((pii.LABELS,) * len(at)):
        if all(f in (0, x) for f, x in zip(fixed, labels)):
            score = sum(float(pii.features(text, *s) @ field.weights[:, x]) for s, x, f in zip(at, labels, fixed) if not f)
            score += sum(field.potentials[kind][labels[i], labels[j]] for (i, j), kind in edges.items())
            p[range(len(at)), labels] += math.exp(score)
    p /= p.sum(1, keepdims=True)
    return [(int(x.argmax()) - 1, *s) for s, f, x in zip(at, fixed, p) if not f and x.argmax() and x.max() >= field.belief]


def test_pii_added_spans_against_enumeration():
    field = pii.SkipChainField().fit(TAUGHT)
    rng = np.random.default_rng(8)
    words = ["joe.doe@mail.example.com", "joe.doe@mail", "(joe.doe@mail)", "12345678", "+4912345678", "4111111111111111", "4111111111111112", "174.91.180.241", "174.91.180.241:80", "1999", "plain", "x@y", "call", "5558670"]
    found, checked = 0, 0
    for _ in range(120):
        text = " ".join(rng.choice(words, int(rng.integers(1, 7))))
        want = exact_spans(field, text)
        assert field.added([text], [pii.base_spans(text)])[0] == want, text
        found, checked = found + len(want), checked + 1
    assert found > 40


def test_pii_is_linear_in_long_texts():
    import time

    field = pii.SkipChainField().fit(TAUGHT)
    for text in ("a@b.cd " + "x" * 1_000_000, "x" * 1_000_000 + "1", "1" * 1_000_000, "word " * 200_000 + "1", "a@b.cd " + "joe 12345678 " * 70_000):
        began = time.perf_counter()
        field.added([text], [pii.base_spans(text)])
        assert time.perf_counter() - began < 4, text[:20]


def test_pii_messages_are_exact_on_a_tree():
    rng = np.random.default_rng(3)
    n, L = 4, pii.LABELS
    unary, edges, potentials = rng.normal(size=(n, L)), np.array([(0, 1), (2, 1), (2, 3)]), rng.normal(size=(2, L, L))
    kind = np.array([0, 1, 0])
    joint = np.zeros((L,) * n)
    for idx in np.ndindex(joint.shape):
        joint[idx] = sum(unary[i, idx[i]] for i in range(n)) + sum(potentials[k][idx[a], idx[b]] for (a, b), k in zip(edges, kind))
    joint = np.exp(joint)
    joint /= joint.sum()
    want = np.array([joint.sum(tuple(j for j in range(n) if j != i)) for i in range(n)])
    assert np.allclose(pii.propagate(unary, edges, kind, potentials, 200), want, atol=1e-6)


def test_redaction(spark):
    df = spark.createDataFrame([(1, "mail a@b.cd or 1.2.3.4!", "en", "s", 5), (2, None, "en", "s", 0)], DOCS)
    assert [r.text for r in pii.redacted(df).orderBy("doc_id").collect()] == ["mail [EMAIL] or [IP]!", None]


def test_chat(spark, sf):
    turns = spark.read.parquet(f"{sf}/conversations.parquet")
    more = spark.createDataFrame([(90001, 0, "user", None), (90001, 1, None, "a### b: </turn>\n\\"), (90002, 0, "assistant", "only"), (90003, 5, "assistant", "t"), (90003, 5, "assistant", "s"), (90003, None, "us:er", "\n"), (None, 0, "user", "n")], "conv_id long, turn long, role string, text string")
    every = turns.select("conv_id", "turn", "role", "text").unionByName(more)
    got = {r.conv_id: r for r in chat.chat_digests(every).collect()}
    by = defaultdict(list)
    for r in chat.with_control_strings(every).collect():
        by[r.conv_id].append((-1 if r.turn is None else r.turn, r.role or "", r.text or ""))
    assert set(by) == set(got)
    for conv, own in by.items():
        own.sort()
        loss = "".join(t for _, role, t in own if role == "assistant")
        assert got[conv].n_turns == len(own)
        assert got[conv].turns_sha256 == sha("".join(f"{role}\n{t}\n" for _, role, t in own))
        assert (got[conv].loss_chars, got[conv].loss_sha256) == (len(loss), sha(loss))
    examples = chat.expand(every).collect()
    assert sum(e.target_turn is not None for e in examples) == sum(role == "assistant" for own in by.values() for _, role, _ in own) - 1
    assert chat.chat_digests(every.limit(0)).count() == 1


def shingle_counts(text, n=5):
    w = WORD.findall(text)
    return Counter(tuple(w[i : i + n]) for i in range(len(w) - n + 1)) if len(w) >= n else Counter([tuple(w)] if w else [])


def brute_classes(rows):
    """Classes of all documents by all pairs that share a shingle."""
    sets = {t: shingle_counts(t) for _, t in rows}
    index = defaultdict(set)
    for t, s in sets.items():
        for g in s:
            index[g].add(t)
    parent = {t: t for t in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    seen, border = set(), 0
    for own in index.values():
        own = sorted(own)
        for i, a in enumerate(own):
            for b in own[i + 1 :]:
                if (a, b) not in seen:
                    seen.add((a, b))
                    both = sum((sets[a] & sets[b]).values())
                    if both / sum((sets[a] | sets[b]).values()) >= 0.8:
                        parent[root(a)] = root(b)
    least = {}
    for i, t in rows:
        r = root(t)
        least[r] = min(x for x in (least.get(r), i) if x is not None) if (least.get(r) is not None or i is not None) else None
    return [(i, least[root(t)]) for i, t in rows]


@pytest.mark.parametrize("which", ["edge", "docs"])
def test_near_copies(request, which):
    df = request.getfixturevalue(which)
    got = [(r.doc_id, r.class_id) for r in dartminhash.near_copies(df).collect()]
    assert Counter(got) == Counter(brute_classes(texts(df)))


def test_near_copies_of_one_original(spark):
    """Many texts edited apart from one original, around the similarity: crowded buckets, no link lost."""
    rng = np.random.default_rng(11)
    words = [f"w{i}" for i in range(150)]
    data = []
    for i in range(160):
        w = list(words)
        for _ in range(int(rng.integers(0, 9))):
            at = int(rng.integers(len(w)))
            if rng.random() < 0.5:
                del w[at]
            else:
                w[at] = f"x{int(rng.integers(10**6))}"
        data.append((i, " ".join(w)))
    got = [(r.doc_id, r.class_id) for r in dartminhash.near_copies(spark.createDataFrame(data, "doc_id long, text string")).collect()]
    assert Counter(got) == Counter(brute_classes(data))


def test_texts_of_one_hash_stay_apart(edge, monkeypatch):
    """Texts whose first hash is equal are told apart by the second."""
    monkeypatch.setattr(common, "first_hash", lambda c: F.length(c).cast("long") % 7)
    got = [(r.doc_id, r.class_id) for r in dartminhash.near_copies(edge).collect()]
    assert Counter(got) == Counter(brute_classes(texts(edge)))
    assert Counter(map(tuple, substring.kept_digests(edge).collect())) == Counter(brute_removal(texts(edge), 35))


def test_one_of_each(edge):
    kept = {r.doc_id for r in dartminhash.one_of_each(edge).collect()}
    assert {4, 5, 12, 13, 14} <= kept and not {6, 7, None} & kept
    assert edge.columns == dartminhash.one_of_each(edge).columns
    lone = edge.where("doc_id is null or doc_id = 14")
    assert {r.doc_id for r in dartminhash.one_of_each(lone).collect()} == {None, 14}
    # one id with two texts, rows without an id, repeated rows
    odd = edge.sparkSession.createDataFrame([(1, "one text of its own here"), (1, "another text of its own"), (1, "another text of its own"), (None, "no id at all"), (None, "no id either"), (2, "no id either")], "doc_id long, text string")
    assert sorted(map(repr, dartminhash.one_of_each(odd).collect())) == sorted(map(repr, odd.distinct().where("doc_id is not null or text = 'no id at all'").collect()))
    assert dartminhash.near_copies(edge.limit(0)).count() == 0


def test_signature_estimates_weighted_similarity():
    rng = np.random.default_rng(4)
    keys = dartminhash.mix(np.arange(60, dtype=np.uint64))
    for _ in range(8):
        x, y = rng.integers(0, 9, (2, 60)) * rng.choice([0.5, 1.0], (1, 60))
        parts = [(np.full((v > 0).sum(), i), keys[v > 0], v[v > 0]) for i, v in enumerate((x, y))]
        s = dartminhash.signatures(*(np.concatenate(p) for p in zip(*parts)), 2, 2000)
        assert abs((s[0] == s[1]).mean() - np.minimum(x, y).sum() / np.maximum(x, y).sum()) < 0.06


def test_components(spark):
    rng = np.random.default_rng(5)
    pairs = [(int(a), int(b)) for a, b in rng.integers(0, 400, (260, 2))] + [(1000 + i, 1001 + i) for i in range(50)]
    got = {r.node: r.component for r in components.components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    parent = {}

    def root(x):
        while parent.setdefault(x, x) != x:
            x = parent[x]
        return x

    for a, b in pairs:
        if a != b:
            parent[max(root(a), root(b))] = min(root(a), root(b))
    assert got == {x: root(x) for x in list(parent)}


def test_language(spark, sf, edge, docs):
    got = {r.doc_id: r for r in langid.language_predictions(docs).collect()}
    held = [(r.doc_id, r.lang) for r in docs.collect() if got[r.doc_id].held_out]
    assert all(got[i].held_out == (zlib.crc32(str(i).encode()) % 5 == 0) for i in got)
    assert sum(got[i].lang_pred == lang for i, lang in held) / len(held) > 0.97
    by = defaultdict(list)
    for r in docs.collect():
        by[r.lang].append(r.text)
    a, b = (" ".join(by[k][:6]) for k in ("en", "de"))
    model = langid.LanguageMixture().fit(docs.select("doc_id", "text", "lang"))
    mixed = model.transform(spark.createDataFrame([(1, False, a + " " + b), (2, False, "123 !"), (3, False, None), (4, False, a)], "doc_id long, held_out boolean, text string")).collect()
    share = len(a.split()) / len((a + b).split())
    assert set(mixed[0].languages) == {"en", "de"} and abs(mixed[0].score - max(share, 1 - share)) < 0.05
    assert [r.lang_pred for r in mixed[1:]] == ["und", "und", "en"] and mixed[3].languages == ["en"]
    assert langid.language_predictions(edge).count() == edge.count() and langid.language_predictions(edge.limit(0)).count() == 0


def brute_language(known, docs):
    """(lang, share, set) of texts by counting trigrams, EM and the penalised likelihood one document at a time."""

    def grams(text):
        b = [0 if x < 128 and not chr(x).isalpha() else x + 32 if 65 <= x <= 90 else x for x in text.encode()]
        pad = [0, 0, *b]
        return [((((pad[i] << 16) | (pad[i + 1] << 8) | b[i]) * 2654435761 & 0xFFFFFFFF) >> (32 - langid.BITS) if b[i] or pad[i + 1] else None) for i in range(len(b))]

    langs = sorted({lang for _, lang in known})
    counts = {lang: Counter() for lang in langs}
    for text, lang in known:
        counts[lang].update(g for g in grams(text) if g is not None)
    total = {lang: sum(c.values()) + 0.5 * 2**langid.BITS for lang, c in counts.items()}
    out = []
    for text in docs:
        g, words = grams(text), []
        for m in re.finditer(rb"[^\x20\x09-\x0D]+", text.encode()):
            own = [x for x in g[m.start() : m.end() + 1] if x is not None]
            if own:
                like = [sum(math.log((counts[lang][x] + 0.5) / total[lang]) for x in own) for lang in langs]
                words.append([math.exp(max(v - max(like), -60)) for v in like])
        if not re.search(r"[^\W\d_]", text):
            out.append(("und", 0.0, []))
            continue

        def em(theta, rounds):
            for _ in range(rounds):
                parts = [[t * x for t, x in zip(theta, w)] for w in words]
                sums = [max(sum(x), 1e-30) for x in parts]
                theta = [sum(x[j] / s for x, s in zip(parts, sums)) / len(words) for j in range(len(langs))]
            return theta, sum(map(math.log, sums))

        theta, _ = em([1 / len(langs)] * len(langs), 12)
        order = sorted(range(len(langs)), key=lambda j: -theta[j])
        shares, best = [float(j == order[0]) for j in range(len(langs))], sum(math.log(max(w[order[0]], 1e-30)) for w in words)
        for m in range(2, len(langs) + 1):
            if theta[order[m - 1]] <= 0.01:
                break
            start = [max(theta[j], 1e-4) if j in order[:m] else 0.0 for j in range(len(langs))]
            fitted, value = em([x / sum(start) for x in start], 4)
            value -= 2.0 * (m - 1) * math.log(max(2, len(words)))
            if value > best:
                shares, best = fitted, value
        top = max(range(len(langs)), key=lambda j: shares[j])
        out.append((langs[top], shares[top], sorted(langs[j] for j in range(len(langs)) if shares[j] > 0)))
    return out


def test_language_against_brute_force(spark, docs):
    some = [(r.doc_id, r.text or "", r.lang) for r in docs.collect() if len(r.text or "") < 3000][:70]
    mixed = [(10**6 + i, a[1][:400] + " " + b[1][:300], None) for i, (a, b) in enumerate(zip(some[:12], some[30:42]))]
    data = [*some, *mixed, (-1, "12 34", None), (-2, "", None)]
    got = {r.doc_id: r for r in langid.language_predictions(spark.createDataFrame(data, "doc_id long, text string, lang string")).collect()}
    known = [(t, lang) for i, t, lang in data if lang is not None and zlib.crc32(str(i).encode()) % 5]
    close = 0
    for (i, _, _), (lang, share, chosen) in zip(data, brute_language(known, [t for _, t, _ in data])):
        assert got[i].lang_pred == lang and abs(got[i].score - share) < 0.01
        close += abs(got[i].score - share) < 1e-3 and sorted(got[i].languages) == chosen
    assert close >= len(data) - 1  # single precision may decide a tie in another way
    assert any(len(got[i].languages) > 1 for i, _, _ in mixed)


def lm_tokens(text):
    return WORD.findall("".join(c.lower() if "A" <= c <= "Z" else c for c in text)) + [None]


@pytest.mark.parametrize("which", ["edge", "docs"])
def test_base_scores(request, which, monkeypatch):
    df = request.getfixturevalue(which)
    counts, total = Counter(), 0
    for i, t in texts(df):
        if i is None or zlib.crc32(str(i).encode()) % 5 != 1:
            counts.update(lm_tokens(t))
    n, v = sum(counts.values()), len(counts)
    for frequent in (lm.FREQUENT, 0.01):  # with and without words that have to be joined
        monkeypatch.setattr(lm, "FREQUENT", frequent)
        got = Counter((r.doc_id, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 4)) for r in lm.corpus_scores(df).collect())
        want = Counter((i, len(w := lm_tokens(t)), sum(counts[x] > 0 for x in w), n, round(sum(math.log10((counts[x] + 0.5) / (n + 0.5 * (v + 1))) for x in w), 4)) for i, t in texts(df))
        assert got == want


@pytest.mark.parametrize("which", ["edge", "docs"])
def test_scores_know_joined_words(request, which, monkeypatch):
    """``score`` is the same whether a word's count is broadcast or joined."""
    df = request.getfixturevalue(which)
    found = []
    for frequent in (lm.FREQUENT, 0.01, 2.0):
        monkeypatch.setattr(lm, "FREQUENT", frequent)
        found.append(Counter((r.doc_id, r.n_known, round(r.base_score, 4), round(r.score, 4)) for r in lm.corpus_scores(df).collect()))
    assert found[0] == found[1] == found[2]


@pytest.mark.parametrize("frequent", [lm.FREQUENT, 0.01])
@pytest.mark.parametrize("which", ["edge", "docs"])
def test_scores_against_counting(request, which, frequent, monkeypatch):
    """``score`` from plain counts, with so many bits that the filter has no false positive."""
    monkeypatch.setattr(lm, "FREQUENT", frequent)
    monkeypatch.setattr(lm, "BITS_PER_ENTRY", 400)
    df = request.getfixturevalue(which)
    words, pairs = Counter(), Counter()
    for i, t in texts(df):
        if i is None or zlib.crc32(str(i).encode()) % 5 != 1:
            w = lm_tokens(t)
            words.update(w)
            pairs.update(zip([None, *w], w))
    n, v = sum(words.values()), len(words)

    def score(text):
        total, before = 0.0, None
        for w in lm_tokens(text):
            c = pairs[before, w]
            pair = 1.5 * 2 ** math.floor(math.log2(c)) - 0.5 if c else 0.0
            base = (words[w] + 0.5) / (n + 0.5 * (v + 1))
            total += math.log10((pair + 4 * base) / (max(words[before], pair) + 4))
            before = w
        return total

    got = Counter((r.doc_id, round(r.score, 3)) for r in lm.corpus_scores(df).collect())
    assert got == Counter((i, round(score(t), 3)) for i, t in texts(df))


def test_scores_of_empty_tables(edge):
    assert lm.corpus_scores(edge.limit(0)).count() == 0
    held = edge.where("crc32(cast(cast(doc_id as string) as binary)) % 5 = 1")  # nothing to learn from
    assert held.count() and {(r.train_tokens, r.n_known) for r in lm.corpus_scores(held).collect()} == {(0, 0)}


def test_bloom_counts():
    rng = np.random.default_rng(6)
    key = lm.mix(rng.integers(1, 2**62, 20_000).astype(np.uint64))
    count = rng.geometric(0.3, len(key))
    parts = [np.flatnonzero(lm.bucket_of(key, 4) == b) for b in range(4)]
    built = [lm.bloom(key[p], count[p], 12) for p in parts]
    shard = lm.Shard(4, 0, [s for _, s in built], b"".join(b for b, _ in built))
    here, found = shard.counts(key)
    assert here.all() and (found >= lm.expected(lm.levels(count))).all()
    assert (found == lm.expected(lm.levels(count))).mean() > 0.95
    _, other = shard.counts(lm.mix(key))
    assert (other == 0).mean() > 0.95


def test_shards_add_up(docs, monkeypatch):
    one = {r.doc_id: r.score for r in lm.corpus_scores(docs).collect()}
    monkeypatch.setattr(lm, "SHARD_BYTES", 1)
    monkeypatch.setattr(lm, "BUCKET", 20_000)
    many = {r.doc_id: r.score for r in lm.corpus_scores(docs).collect()}
    assert all(abs(one[i] - many[i]) < 0.05 * abs(one[i]) + 3 for i in one)
    assert all(s < 0 for s in one.values())


def test_quality_scores(spark, sf, edge):
    docs, labels = (spark.read.parquet(f"{sf.replace('0.001', '0.01')}/{t}.parquet") for t in ("documents", "labels"))
    got = {r.doc_id: r for r in compression.quality_scores(docs, labels).collect()}
    held = [(r.quality, got[r.doc_id]) for r in labels.collect() if got[r.doc_id].held_out]
    assert all(g.held_out == (zlib.crc32(str(i).encode()) % 4 == 2) and 0 <= g.score <= 1 and g.predicted == (g.score >= 0.7) for i, g in got.items())
    assert sum((g.score >= 0.5) == q for q, g in held) / len(held) > 0.85
    few = spark.createDataFrame([(5, 1, 0), (5, 0, 0), (14, None, None)], "doc_id long, quality int, toxic int")
    assert all(r.score == 0.5 for r in compression.quality_scores(edge, few).collect())
    assert compression.quality_scores(edge.limit(0), few).count() == 0


def test_quality_against_brute_force(spark, sf):
    """The same dictionaries, features and curve, one row after another."""
    docs, labels = (spark.read.parquet(f"{sf.replace('0.001', '0.01')}/{t}.parquet") for t in ("documents", "labels"))
    marks = defaultdict(set)
    for r in labels.collect():
        if r.quality is not None and zlib.crc32(str(r.doc_id).encode()) % 4 != 2:
            marks[r.doc_id].add(r.quality)
    learn = {i: q.pop() for i, q in marks.items() if len(q) == 1}
    assert max(Counter(learn.values()).values()) <= 1500  # the sample is all of them
    by = {0: [], 1: []}
    for i, t in sorted(texts(docs), key=lambda r: (xxhash.xxh64_intdigest(int(r[0]).to_bytes(8, "little", signed=True), 42) % (1 << 20), r)):
        if t and i in learn:
            by[learn[i]].append(t.encode())
    good, bad = (zstandard.train_dictionary(64 << 10, [x for k, x in enumerate(by[q]) if k % 3], level=3, threads=1) for q in (1, 0))

    def feature(raw):
        a, b = (len(zstandard.ZstdCompressor(level=3, dict_data=d, write_content_size=False, write_dict_id=False).compress(raw)) for d in (good, bad))
        return [1, (b - a) / len(raw) * 10, min(a, b) / len(raw)] if raw else [1, 0, 0]

    x = np.array([feature(t) for q in (0, 1) for t in by[q][::3]])
    y = np.array([q for q in (0, 1) for _ in by[q][::3]])
    w = np.zeros(3)
    for _ in range(200):
        p = 1 / (1 + np.exp(-x @ w))
        w += np.linalg.inv((x.T * (p * (1 - p))) @ x + 1e-3 * np.eye(3)) @ (x.T @ (y - p) - 1e-3 * w)
    got = Counter((r.doc_id, round(r.score, 5), r.predicted) for r in compression.quality_scores(docs, labels).collect())
    scores = [(i, 1 / (1 + math.exp(-float(np.clip(feature(t.encode()) @ w, -30, 30))))) for i, t in texts(docs)]
    assert got == Counter((i, round(v, 5), int(v >= 0.7)) for i, v in scores)


def test_quality_with_little_text(spark):
    data = [(i, f"{'good words here' if i % 2 else 'xx yy 77'} {i % 7}") for i in range(24)]
    docs, labels = spark.createDataFrame(data, "doc_id long, text string"), spark.createDataFrame([(i, i % 2) for i, _ in data], "doc_id long, quality int")
    got = {r.doc_id: r.score for r in compression.quality_scores(docs, labels).collect()}
    assert min(got[i] for i in got if i % 2) > max(got[i] for i in got if not i % 2)


def brute_removal(rows, width):
    starts = Counter()
    split = [(i, WORD.findall(t)) for i, t in rows]
    for _, w in split:
        starts.update(tuple(w[k : k + width]) for k in range(len(w) - width + 1))
    out = []
    for i, w in split:
        gone = [False] * len(w)
        for k in range(len(w) - width + 1):
            if starts[tuple(w[k : k + width])] > 1:
                gone[k : k + width] = [True] * width
        out.append((i, len(w), sum(gone), sha(" ".join(x for x, g in zip(w, gone) if not g))))
    return out


@pytest.mark.parametrize("which", ["edge", "docs"])
def test_substrings(request, which):
    df = request.getfixturevalue(which)
    assert Counter(map(tuple, substring.kept_digests(df).collect())) == Counter(brute_removal(texts(df), 35))
    assert substring.kept_digests(df.limit(0)).count() == 0


@pytest.mark.parametrize("width", [1, 3, 8, 17, 70])
def test_substrings_of_other_widths(spark, width, monkeypatch):
    monkeypatch.setattr(substring, "BUCKET", 60)
    monkeypatch.setattr(substring, "HOT", 3)  # most repeated pieces are dealt over several tasks
    rng = np.random.default_rng(width)
    passage = [" ".join(rng.choice(list("abcdefghij"), 90)) for _ in range(3)]
    data = [(i, " ".join(rng.choice(list("abcdefghij"), int(rng.integers(0, 60)))) + " " + passage[i % 3][: int(rng.integers(0, 180))] + " " + str(i)) for i in range(40)]
    got = substring.without_repeats(spark.createDataFrame(data, "doc_id long, text string"), width, digest=True).collect()
    assert Counter(map(tuple, got)) == Counter(brute_removal(data, width))


def best_edits(pattern, text):
    row = list(range(len(pattern) + 1))
    best = row[-1]
    for c in text:
        new = [0]
        for j, p in enumerate(pattern, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (p != c)))
        row, best = new, min(best, new[-1])
    return best


def test_field_learns_from_distant_tokens(spark):
    """Tokens that repeat farther apart than a line are skip edges of the fit."""
    data = [(i, f"call +4930{i:07d} now\n" + "plain words only " * 40 + f"\nagain 4930{i:07d} or write u{i}x@mail.org\n") for i in range(60)]
    field = pii.sampled_field(spark.createDataFrame(data, "doc_id long, text string"))
    whole = pii.SkipChainField().fit(sorted(t for _, t in data))
    assert np.allclose(field.potentials, whole.potentials) and np.allclose(field.weights, whole.weights)
    assert not np.allclose(field.potentials[1], 0)  # what it is when the sample has no skip edge


def test_decontamination(spark, sf, docs, edge):
    bench = spark.read.parquet(f"{sf}/benchmark.parquet")
    items = {r.item_id: decontam.normal(r.text) for r in bench.collect()}
    rng = np.random.default_rng(7)
    made, some = [], list(items.items())[:6]
    for n, (_, s) in enumerate(some):
        for edits in (0, int(len(s) * 0.05), int(len(s) * 0.1), int(len(s) * 0.2)):
            x = list(s)
            for _ in range(edits):
                x[int(rng.integers(len(x)))] = str(rng.choice(list("qzjx")))
            made.append((len(made), f"Before this {n} " + "".join(x).upper() + "\n after it"))
    sub = bench.where(f"item_id in ({','.join(str(i) for i, _ in some)})")
    got = {(r.doc_id, r.item_id): r.edits for r in decontam.matches(spark.createDataFrame(made, "doc_id long, text string"), sub).collect()}
    want = {(d, i): e for d, t in made for i, s in some if (e := best_edits(s, decontam.normal(t))) <= max(1, int(len(s) * 0.1))}
    assert got == want and len(want) >= 18
    exact = {(d, i) for d, t in texts(docs) for i, s in items.items() if s in decontam.normal(t)}
    found = {(r.doc_id, r.item_id) for r in decontam.matches(docs, bench).collect()}
    assert exact <= found
    left = {r.doc_id for r in decontam.without_items(docs, bench).collect()}
    assert left == {d for d, _ in texts(docs)} - {d for d, _ in found}
    assert decontam.matches(edge, bench).count() == 0 and decontam.matches(edge.limit(0), bench.limit(0)).count() == 0


def test_decontamination_of_short_items(spark):
    """An item under the least length is found where it occurs word for word, and only there."""
    items = [(1, "Paris"), (2, "a^2 + b^2 = c^2"), (3, "42"), (4, "  "), (5, "The boiling point of water is one hundred"), (5, "100 C")]
    data = [(1, "It is  PARIS."), (2, "comparison of parishes"), (3, "so A^2 +\nb^2 = c^2 holds"), (4, "142 and 421"), (5, "x 42"), (6, None), (7, ""), (8, "paros"), (9, "at 100 c, then the boilin point of water is one hundred"), (10, "paris, then paris")]
    docs, bench = spark.createDataFrame(data, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    found = sorted((r.doc_id, r.item_id, r.edits, r.match_end) for r in decontam.matches(docs, bench).collect())
    assert found == [(1, 1, 0, 11), (3, 2, 0, 18), (5, 3, 0, 4), (9, 5, 0, 8), (10, 1, 0, 5)]
    assert sorted(r.doc_id for r in decontam.without_items(docs, bench).collect()) == [2, 4, 6, 7, 8]


def naive_measures(text):
    w = WORD.findall(text)
    n, windows = len(w), Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4))
    cover = [False] * n
    for i in range(n - 4):
        if windows[tuple(w[i : i + 5])] > 1:
            cover[i : i + 5] = [True] * 5
    lines = [x for x in text.split("\n") if WORD.search(x)]
    return n, sum(map(len, w)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), sum(cover)


@pytest.mark.parametrize("which", ["edge", "docs"])
def test_measures(request, which, spark, sf):
    df = request.getfixturevalue(which)
    got = rules.quality_verdicts(df, spark.read.parquet(f"{sf}/labels.parquet")).collect()
    want = Counter()
    for i, t in texts(df):
        m = naive_measures(t)
        want[i, *m, m[0] < 10 or 100 * m[4] > 20 * m[0]] += 1
    assert Counter((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in got) == want
    assert not any(r.kept and r.base_failed for r in got)


def test_verdicts_with_active_cutoffs(spark):
    """``kept`` against cutoffs chosen one test after another with exact bounds."""
    rng = np.random.default_rng(9)
    data, labels = [], []
    for i in range(5200):
        bad = i % 4 == 0
        words = [f"{'abcdefghijklm'[j % 13]}{int(rng.integers(10**5))}" for j in range(int(rng.integers(15, 45) if i % 2 else rng.integers(60, 90)))]
        if bad:
            words = [w + "#" * int(rng.integers(0, 9)) for w in words]
        elif rng.random() < 0.004:
            words = [w + "$$" for w in words]
        data.append((i, "\n".join(" ".join(words[j : j + 9]) for j in range(0, len(words), 9))))
        if i % 8 < 7:
            labels.append((i, 0 if bad else 1))
    df = spark.createDataFrame(data, "doc_id long, text string")
    marks = spark.createDataFrame(labels, "doc_id long, quality int")
    got = {r.doc_id: r.kept for r in rules.quality_verdicts(df, marks).collect()}

    def values(text):
        n, chars, symbols, dup, repeat = naive_measures(text)
        lines = max(1, sum(bool(WORD.search(x)) for x in text.split("\n")))
        shares = (symbols / max(1, chars) * 2, dup / lines, repeat / max(1, n) * 4, 1 - chars / max(1, n) / 8, chars / max(1, n) / 24)
        return sum(n >= b for b in (10, 50, 200, 1000)), [min(63, max(0, math.floor(v * 64))) for v in shares], n < 10 or 100 * repeat > 20 * n

    seen, label = {i: values(t) for i, t in data}, dict(labels)
    want = {i: not failed for i, (_, _, failed) in seen.items()}
    active = 0
    for s in range(5):
        own = [i for i in label if seen[i][0] == s and not seen[i][2]]
        good = [i for i in own if label[i] == 1]
        for rule in range(5):
            limit = 64
            for cut in range(63, 0, -1):
                x, n = sum(seen[i][1][rule] >= cut for i in good), len(good)
                if not n or x >= n or x / n >= 0.01 or sum(Decimal(math.comb(n, k)) * Decimal("0.01") ** k * Decimal("0.99") ** (n - k) for k in range(x + 1)) > Decimal(0.05) / 1600:
                    break
                if any(seen[i][1][rule] == cut for i in own):
                    limit = cut
            active += limit < 64
            for i, (stratum, v, _) in seen.items():
                want[i] &= stratum != s or v[rule] < limit
    assert active >= 3 and got == want
    assert sum(got[i] for i, q in labels if q == 1) / sum(q for _, q in labels) > 0.95 and sum(got[i] for i, q in labels if q == 0) < 0.5 * sum(q == 0 for _, q in labels)


def test_verdicts_of_empty_tables(edge, spark):
    none = spark.createDataFrame([], "doc_id long, quality int")
    assert rules.quality_verdicts(edge.limit(0), none).count() == 0
    assert rules.quality_verdicts(edge, none).count() == edge.count()
    assert rules.keep_good(edge.limit(0), none).columns == edge.columns


def test_lines_after_rows_without_a_start_of_their_own(spark):
    """Empty, null and \\n-ended texts in the same batch add no line to the text that follows."""
    data = [(1, None), (2, "one line"), (3, ""), (4, "one line"), (5, "a b\n"), (6, "c d\nc d\n"), (7, ""), (8, None), (9, "e\n\nf"), (10, "")]
    got = {r.doc_id: (r.n_lines, r.n_dup_lines) for r in rules.measured(spark.createDataFrame(data, "doc_id long, text string").coalesce(1)).collect()}
    assert got == {1: (0, 0), 2: (1, 0), 3: (0, 0), 4: (1, 0), 5: (1, 0), 6: (2, 1), 7: (0, 0), 8: (0, 0), 9: (2, 0), 10: (0, 0)}


def test_exact_bounds():
    for x, n, p in ((0, 50, 0.1), (3, 200, 0.03), (20, 500, 0.07)):
        exact = sum(Decimal(math.comb(n, k)) * Decimal(p) ** k * (1 - Decimal(p)) ** (n - k) for k in range(x + 1))
        assert abs(rules.binomial_tail(x, n, p) - float(exact)) < 1e-9
    model = rules.RiskControlledRules(rate=0.02)
    model.choose({(2, "symbols", 0): (5000, 5000), (2, "symbols", 40): (3, 300), (2, "symbols", 10): (400, 500)})
    assert model.cutoffs == {(2, "symbols"): 40}


def test_registered(spark, sf):
    found = queries.queries()
    assert [int(re.match(r"op(\d+)_", k)[1]) for k in found] == list(range(1, 11))
