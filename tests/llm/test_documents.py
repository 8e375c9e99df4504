"""Document operators against brute force, on odd inputs, and with their rarely taken paths."""

import gc
import hashlib
import random
import re
import tracemalloc
import weakref
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from patterncube.llm import chat, common, components, decontam, fingerprints, lm, neardup, phrases, pieces, pii, quality, repeats, suffixes
from patterncube.llm.common import anchors, bulk_word_hashes, window_hashes

SF = "/root/testdata/sf0.001"
LONG = " ".join(f"w{k % 977}" for k in range(60_000))
#: Null and empty texts, a very long one, repeated rows and texts, and characters of all widths.
ODD = [(1, None), (2, ""), (3, "one two three"), (4, "one two three"), (4, "one two three"), (5, LONG), (6, "é ▁ü \U0001f600 \x00x"), (None, "no id here"), (7, "a" * 3000), (8, " \t\n "), (9, LONG)]
CLASH = ["h1", "h2", "marks", "anchor", "key", "rep", "spans", "base", "cand", "block", "train", "_train", "part", "ahead", "n", "score", "bands", "parts", "_hit", "n_hit_words", "token_ids", "quality_score"]


@pytest.fixture(scope="module")
def odd(spark):
    df = spark.createDataFrame(ODD, "doc_id long, text string")
    return df.withColumns({c: F.lit("x") for c in CLASH}).repartition(3)


@pytest.fixture(scope="module")
def none(spark, odd):
    return odd.limit(0)


@pytest.fixture(scope="module")
def mixed(spark):
    """Invented texts with shared passages, exact and near copies, inside and across documents."""
    rng = random.Random(3)
    word = lambda: "".join(rng.choice("abcdef") for _ in range(rng.randint(1, 5)))
    shared = [" ".join(word() for _ in range(60)) for _ in range(4)]
    texts = []
    for k in range(60):
        parts = [" ".join(word() for _ in range(rng.randint(0, 120)))]
        for _ in range(rng.randint(0, 2)):
            p = rng.choice(shared).split()
            lo = rng.randint(0, 20)
            parts += [" ".join(p[lo : lo + rng.randint(20, 60)]), " ".join(word() for _ in range(rng.randint(0, 40)))]
        texts.append(" ".join(parts))
    for k in range(12):
        w = texts[k].split()
        if w:
            w[rng.randrange(len(w))] = "edited"
        texts.append(" ".join(w))
    texts += texts[:5] + ["x y z " * 50, "", None]
    return [(i, t) for i, t in enumerate(texts)]


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


# Shared pieces


def test_anchors_of_equal_runs_agree():
    rng = np.random.default_rng(1)
    h = rng.integers(0, 8, 400).astype(np.uint64) << np.uint64(40)
    at, first, last = anchors(h, 12)
    assert first[0] == 0 and last[-1] == 400 - 12 and (first[1:] == last[:-1] + 1).all()
    for p, a, b in zip(at, first, last, strict=True):
        for r in range(a, b + 1):
            run = h[r : r + 12]
            assert p == r + int(np.argmin(run))


def test_bulk_hashes_match_words():
    texts = [(t or "").encode() for _, t in ODD]
    h, n = bulk_word_hashes(texts, False, chunk=100)
    assert n.tolist() == [len(t.split()) for t in texts]
    seen = {}
    for w, v in zip([w for t in texts for w in t.split()], h.tolist(), strict=True):
        assert seen.setdefault(w, v) == v
    assert len(set(seen.values())) == len(seen)
    assert (window_hashes(h[:5], 5) == window_hashes(h[:5], 5)).all() and len(window_hashes(h[:3], 4)) == 0


def test_components_against_union_find(spark):
    rng = random.Random(2)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(220)] + [(k, k + 1) for k in range(400, 460)]
    root = {}

    def find(x):
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    for u, v in edges:
        a, b = find(u), find(v)
        root[max(a, b)] = min(a, b)
    got = {r.node: r.component for r in components.components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {x: find(x) for u, v in edges if u != v for x in (u, v)}
    assert components.components(spark.createDataFrame([], "u long, v long")).count() == 0


# 1 fingerprints


def test_fingerprints(spark, odd, none):
    rows = fingerprints.edited_fingerprints(odd).collect()
    assert len(rows) == len(ODD) and all(0 <= r.near_edited <= 1 and 0 <= r.near_next <= 1 for r in rows)
    by_text = {}
    for r in fingerprints.fingerprint_documents(odd).collect():
        by_text.setdefault(dict((i, t or "") for i, t in ODD)[r.doc_id], set()).add(r.fingerprint)
    assert all(len(v) == 1 for v in by_text.values())
    assert fingerprints.edited_fingerprints(none).count() == 0


def test_edited_texts_over_ranges(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    src = [(r.doc_id, r.text) for r in docs.orderBy("doc_id").collect()]
    want = {}
    for k, (i, t) in enumerate(src):
        q = len(t) // 4
        want[i] = hashlib.sha256((t[: len(t) - q] + src[(k + 1) % len(src)][1][:q]).encode()).hexdigest()
    whole = fingerprints.edited_fingerprints(docs).collect()
    assert {r.doc_id: r.edited_sha256 for r in whole} == want
    many = fingerprints.with_next(docs.select("doc_id", "text"), range_bytes=20_000)
    assert many.select("part").distinct().count() > 5
    pairs = {}
    for r in many.orderBy("part", "ahead", "doc_id").collect():
        pairs.setdefault(r.part, []).append((r.doc_id, r.ahead))
    follow = {a[0]: b[0] for p in pairs.values() for a, b in zip(p, p[1:], strict=False)}
    ids = [i for i, _ in src]
    assert follow == {i: ids[(k + 1) % len(ids)] for k, i in enumerate(ids)}
    near = sum(r.near_edited for r in whole) / len(whole)
    assert near > 0.6 > 0.2 > sum(r.near_next for r in whole) / len(whole)


def test_entropy_is_exact():
    t = np.frombuffer((LONG[:3000] + "a" * 100).encode(), np.uint8)
    got = fingerprints.rarity(t, 64)
    for k in (0, 5, 700, len(t) - 64):
        c = np.bincount(t[k : k + 64])
        c = c[c > 0]
        share = (np.log2(64) - (c * np.log2(c)).sum() / 64) / np.log2(64) * 1000
        assert got[k] == (1 << 20) if share < 99 else abs(got[k] - (1000 - abs(int(share) - 680))) <= 1


def test_likeness_across_the_short_bound(spark):
    """Near copies on the two sides of 320 characters are alike, unrelated texts are not, whatever their sizes."""
    rng = random.Random(4)
    text = lambda n: "".join(rng.choice("etaoin shrdlu") for _ in range(n))
    one = lambda t: fingerprints.digest_texts([(t.encode(), len(t))])[0]
    for n, cut in ((325, 10), (330, 30), (400, 100), (319, 0), (320, 1)):
        t = text(n)
        assert fingerprints.likeness(one(t), one(t[: n - cut])) > 0.8
        assert fingerprints.likeness(one(text(n)), one(t[: n - cut])) < 0.2
    whole = text(1200)
    assert fingerprints.likeness(one(whole), one(whole[300:550])) > 0.5
    rows = fingerprints.edited_fingerprints(spark.createDataFrame([(1, text(400)), (2, "")], "doc_id long, text string")).collect()
    assert {r.doc_id: r.near_edited > 0.8 for r in rows}[1]


def brute_part(raw, width, run, votes):
    """Features of one text, window by window, and the bits they set."""
    steps = np.cumsum(fingerprints._steps(width))
    most = int(width * np.log2(width) * fingerprints._SCALE)
    rank = []
    for k in range(len(raw) - width + 1):
        load = sum(int(steps[n]) for n in Counter(raw[k : k + width]).values())
        share = (most - load) * 1000 // most
        rank.append(1 << 20 if share < fingerprints.LEAST * 1000 else 1000 - abs(share - int(fingerprints.ORDINARY * 1000)))
    named = [min(range(k, min(k + run, len(rank))), key=lambda j: (rank[j], j)) for k in range(max(1, len(rank) - run + 1))] if rank else []
    often = Counter(k for k in named if rank[k] < 1 << 20)
    places = sorted(k for k, n in often.items() if n >= votes) or sorted(often)
    seen, features = set(), []
    for k in places:
        if raw[k : k + width] not in seen:
            seen.add(raw[k : k + width])
            features.append(int(window_hashes(fingerprints._BYTE_VALUE[np.frombuffer(raw[k : k + width], np.uint8)], width)[0]))
    features = features or [xxhash.xxh3_64_intdigest(raw)]
    links = []
    for lo in range(0, len(features), fingerprints.FILTER_FEATURES):
        links.append({h >> 11 * p & fingerprints.FILTER_BITS - 1 for h in features[lo : lo + fingerprints.FILTER_FEATURES] for p in range(fingerprints.PROBES)})
    return links, len(features)


def brute_overlap(a, b):
    (x, n), (y, m) = sorted((a, b), key=lambda p: p[1])
    total = 0
    for k, s in enumerate(x):
        size = min(fingerprints.FILTER_FEATURES, n - k * fingerprints.FILTER_FEATURES)
        best = 0.0
        for t in y:
            chance = len(s) * len(t) / fingerprints.FILTER_BITS
            room = min(len(s), len(t)) - chance
            best = max(best, (len(s & t) - chance) / room if room > 0 else 0.0)
        total += size * min(1.0, best)
    return total / n


def test_digests_against_brute_force(spark):
    """Filters of every text, and likenesses of pairs, recomputed window by window."""
    rng = random.Random(2)
    docs = [r.text for r in spark.read.parquet(f"{SF}/documents.parquet").orderBy("doc_id").limit(14).collect() if r.text and len(r.text) < 5000]
    docs += ["", "a", "short one", "a" * 900, "é" * 40 + "".join(chr(rng.randrange(33, 500)) for _ in range(400)), " ".join(f"w{rng.randrange(10**6)}" for _ in range(3000))]
    got = fingerprints.digest_texts([(t.encode(), len(t)) for t in docs])
    want = []
    for t in docs:
        long = brute_part(t.encode(), fingerprints.WINDOW, fingerprints.RUN, fingerprints.VOTES) if len(t) >= fingerprints.SHORT_CHARS else None
        want.append((long, brute_part(t.encode(), fingerprints.SHORT_WINDOW, fingerprints.SHORT_RUN, fingerprints.SHORT_VOTES)))
    bits = lambda part: [set(np.flatnonzero(np.unpackbits(row)).tolist()) for row in part[0]]
    for g, w in zip(got, want, strict=True):
        for k in (0, 1):
            assert (g[k] is None) == (w[k] is None) and (g[k] is None or (bits(g[k]), g[k][1]) == w[k])
    for i in range(len(docs)):
        for j in range(i):
            k = 0 if want[i][0] and want[j][0] else 1
            value = 1.0 if docs[i] == docs[j] else brute_overlap(want[i][k], want[j][k])
            assert fingerprints.likeness(got[i], got[j]) == pytest.approx(value) or got[i][2] == got[j][2]


def test_next_documents_of_string_ids(spark):
    rows = [(f"id{k:03d}", f"text {k} " * 20) for k in range(60)]
    df = spark.createDataFrame(rows, "doc_id string, text string")
    many = fingerprints.with_next(df, range_bytes=1500)
    assert many.select("part").distinct().count() > 2
    pairs = {}
    for r in many.orderBy("part", "ahead", "doc_id").collect():
        pairs.setdefault(r.part, []).append(r.doc_id)
    follow = {a: b for p in pairs.values() for a, b in zip(p, p[1:], strict=False)}
    assert follow == {f"id{k:03d}": f"id{(k + 1) % 60:03d}" for k in range(60)}


# 2 pieces


def test_pieces(spark, odd, none):
    import sentencepiece

    with open(pieces.default_model(), "rb") as f:
        model = f.read()
    sp = sentencepiece.SentencePieceProcessor(model_proto=model)
    plain, dropped, other = pieces.Pieces(model, 0), pieces.Pieces(model, 0.3, seed=1), pieces.Pieces(model, 0.3, seed=2)
    texts = [t or "" for _, t in ODD] + ["  two  spaces ", "\r\n", "abc" * 400, "<s>", "▁", "▁"]
    for t in texts:
        if pieces.MARK not in t:
            assert plain.encode(t) == sp.encode(t)
        for coder in (plain, dropped, other):
            assert coder.decode(coder.encode(t, 5)) == t
    assert dropped.encode(LONG, 1) != other.encode(LONG, 1) and len(dropped.encode(LONG, 1)) > len(plain.encode(LONG))
    assert dropped.encode(LONG, 1) == pieces.Pieces(model, 0.3, seed=1).encode(LONG, 1)
    word = "internationalization"
    assert len({tuple(dropped.encode(word, k)) for k in range(40)}) >= 10
    got = pieces.encode_documents(odd)
    assert got.where("not lossless").count() == 0 and got.count() == len(ODD)
    assert pieces.encode_documents(none).count() == 0
    assert pieces.with_pieces(odd).where("lossless").count() == len(ODD)


def test_each_occurrence_has_its_own_skips():
    """One word in many documents and places is cut in as many ways, with the shares that the rate gives."""
    with open(pieces.default_model(), "rb") as f:
        model = f.read()
    coder, plain = pieces.Pieces(model, 0.1), pieces.Pieces(model, 0)
    for word in ("internationalization", "lower", "characteristics"):
        whole = plain.encode(word)
        steps = len(word) + 1 - len(whole)
        by_doc = [tuple(coder.encode(word, k)) for k in range(2000)]
        assert len(set(by_doc)) > 5 and all(coder.decode(list(x)) == word for x in set(by_doc))
        assert 0.9**steps - 0.05 < by_doc.count(tuple(whole)) / 2000 < 0.9  # without a skip the word is whole; a skip may be made up for
        line = coder.encode(" ".join([word] * 2000), 7)
        assert coder.decode(line) == " ".join([word] * 2000) and abs(len(line) / 2000 - np.mean([len(x) for x in by_doc])) < 0.2
    fresh, few = pieces.Pieces(model, 0.1), ("lower case", "a" * 17, "b" * 40, "c" * 200)
    some = {(w, k): coder.encode(w, k) for w in few for k in range(50)}
    assert some == {(w, k): fresh.encode(w, k) for k in range(50) for w in few}  # what is remembered changes nothing


def agenda(coder, seg, base):
    """Ids of one segment, step by step: the best candidate is merged or, if its step is skipped, left until a neighbour changes."""
    parts, dead, step = list(seg), set(), 0
    while True:
        open_ = [(coder.rank[parts[k] + parts[k + 1]], k) for k in range(len(parts) - 1) if parts[k] + parts[k + 1] in coder.rank and k not in dead]
        if not open_:
            return list(coder._ids(parts))
        _, k = min(open_)
        if coder.skips(base, step)[0]:
            dead.add(k)
        else:
            parts[k : k + 2] = [parts[k] + parts[k + 1]]
            dead = {d - (d > k) for d in dead if d not in (k - 1, k, k + 1)}
        step += 1


@pytest.mark.parametrize("rate", [0.0, 0.1, 0.5, 1.0])
def test_encoding_against_a_plain_agenda(spark, rate):
    """Segments of every length, odd characters, several documents: the ids are those of a step-by-step agenda with one hash rule."""
    with open(pieces.default_model(), "rb") as f:
        coder = pieces.Pieces(f.read(), rate, seed=9)
    rng = random.Random(8)
    draw = lambda most: "".join(rng.choice("etaoinsrhl") for _ in range(rng.randint(1, most)))
    docs = [" ".join(draw(rng.choice([3, 8, 15, 17, 40, 70, 150])) for _ in range(40)) for _ in range(12)]
    docs += ["international " * 30, "  two  spaces ", "é\U0001f600\x00 ñ\u4e2d\u6587abc \u0300", "", "a" * 300, "x"]
    docs += [r.text for r in spark.read.parquet(f"{SF}/documents.parquet").orderBy("doc_id").limit(6).collect() if len(r.text or "") < 6000]
    keys = [rng.getrandbits(64) for _ in docs]
    for _ in range(2):  # afresh, and with what is remembered
        got = coder.encode_batch(docs, keys)
        for text, key, ids in zip(docs, keys, got, strict=True):
            segs = pieces._SEGMENT.findall(pieces.MARK + text.replace(" ", pieces.MARK)) if text else []
            base = coder._occurrences([key], np.array([len(segs)]))
            assert ids.tolist() == [x for k, seg in enumerate(segs) for x in agenda(coder, seg, base[k : k + 1])]
            assert coder.decode(ids) == text


def test_skips_have_the_rate():
    with open(pieces.default_model(), "rb") as f:
        model = f.read()
    base = np.arange(200_000, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    for rate in (0.1, 0.5):
        coder = pieces.Pieces(model, rate)
        masks = coder.masks(base)
        for step in (0, 1, 7, 15):
            assert ((masks >> step & 1).astype(bool) == coder.skips(base, step)).all()
        drawn = np.stack([coder.skips(base, step) for step in (0, 3, 4, 40)])
        assert abs(drawn.mean() - rate) < 0.005 and abs(np.corrcoef(drawn) - np.eye(4)).max() < 0.01


# 3 language model


def _lm(spark, rows, order=2):
    df = spark.createDataFrame(rows, "doc_id long, text string")
    return {r.doc_id: r for r in lm.score_documents(df, F.crc32(F.col("doc_id").cast("string")) % 7 != 2, order).collect()}


def test_language_model(spark, mixed):
    got = _lm(spark, mixed)
    low = lambda t: [w.lower() for w in words(t)] + ["</s>"]
    train = {i for i, _ in mixed if zlib.crc32(str(i).encode()) % 7 != 2}
    c = Counter(w for i, t in mixed if i in train for w in low(t))
    n, v = sum(c.values()), len(c)
    for i, t in mixed:
        r, toks = got[i], low(t)
        base = sum(np.log10((c[w] + 1) / (n + v + 1)) for w in toks)
        assert (r.n_tokens, r.n_known, r.train_tokens, r.held_out) == (len(toks), sum(c[w] > 0 for w in toks), n, i not in train)
        assert r.base_score == pytest.approx(base) and r.score < 0
    held = [r for r in got.values() if r.held_out]
    assert sum(r.score for r in held) > sum(r.base_score for r in held)
    third = _lm(spark, mixed, 3)
    assert {i: r.base_score for i, r in third.items()} == pytest.approx({i: r.base_score for i, r in got.items()})


def brute_probability(c, v, order, weights, toks, i, ends):
    """p(token i of a text | its history), from counts of n-grams alone."""
    pad = ["<s2>", "<s1>"]
    line = pad + toks
    at = i + 2
    ml, longest, frequency = [], 0, 0
    for k in range(order):
        of = sum(c[0].values()) if k == 0 else ends if i == 0 else c[k - 1][tuple(line[at - k : at])]
        ml.append(c[k][tuple(line[at - k : at + 1])] / of if of else 0.0)
        if k and of:
            longest, frequency = k, of
    row = weights.rows[longest * lm.CONTEXT_BUCKETS + min(int(np.ceil(np.log2(frequency + 1))), lm.CONTEXT_BUCKETS - 1)]
    return row[0] / (v + 1) + sum(w * p for w, p in zip(row[1:], ml, strict=True))


@pytest.mark.parametrize("order", [1, 2, 3])
def test_scores_against_brute_force(spark, mixed, monkeypatch, order):
    """Every score from plain n-gram counts with the weights learned; after any history the probabilities sum to 1."""
    held = []
    learn = lm.learn_weights
    monkeypatch.setattr(lm, "learn_weights", lambda *a, **k: held.append(learn(*a, **k)) or held[-1])
    got = _lm(spark, mixed, order)
    weights = held[0]
    low = lambda t: [w.lower() for w in words(t)] + ["</s>"]
    train = [low(t) for i, t in mixed if zlib.crc32(str(i).encode()) % 7 != 2]
    c = [Counter() for _ in range(order)]
    for toks in train:
        line = ["<s2>", "<s1>", *toks]
        for at in range(2, len(line)):
            for k in range(order):
                c[k][tuple(line[at - k : at + 1])] += 1
    v = len(c[0])
    for i, t in mixed:
        toks = low(t)
        want = sum(np.log10(brute_probability(c, v, order, weights, toks, j, len(train))) for j in range(len(toks)))
        assert got[i].score == pytest.approx(want)
    vocabulary = [w for (w,) in c[0]] + ["never seen"]
    for history in ([], ["abc"], ["never"], ["a", "never"], *[x[: rng] for x, rng in zip(train[:6], (1, 2, 3, 1, 2, 5), strict=True)]):
        history = [w for w in history if w != "</s>"]
        total = sum(brute_probability(c, v, order, weights, [*history, w], len(history), len(train)) for w in vocabulary)
        assert total == pytest.approx(1)


def test_weights_against_plain_em():
    """The weights of a bucket are those of EM over single tokens, with ratios as the histogram has them."""
    rng = random.Random(3)
    hist, tokens = Counter(), []
    for _ in range(500):
        levels = [rng.choice([0, rng.randint(120, 170)]) for _ in range(2)]
        hist[((lm.CONTEXT_BUCKETS + 3) * lm.BINS + levels[0]) * lm.BINS + levels[1]] += 1
        tokens.append([1.0] + [2.0 ** ((x - lm.BINS // 2) / lm.STEPS) if x else 0.0 for x in levels])
    x, w = np.array(tokens), np.full(3, 1 / 3)
    for _ in range(100):
        part = x * w
        w = (part / part.sum(axis=1, keepdims=True)).mean(axis=0)
    rows = lm.learn_weights(hist, 2).rows
    assert rows[lm.CONTEXT_BUCKETS + 3] == pytest.approx(w, abs=1e-5)
    assert all(sum(r) == pytest.approx(1) for r in rows) and all(r[2] == 0 for r in rows[: lm.CONTEXT_BUCKETS])
    assert lm.learn_weights({}, 2).rows[0] == (1.0, 0.0, 0.0)


def test_language_model_odd(spark, odd, none):
    train = F.crc32(F.col("doc_id").cast("string")) % 7 != 2
    got = lm.score_documents(odd, train).collect()
    assert len(got) == len(ODD) and all(np.isfinite(r.score) for r in got)
    assert lm.score_documents(none, train).count() == 0
    nothing = lm.score_documents(odd, F.lit(False)).collect()
    assert all(r.train_tokens == 0 and np.isfinite(r.score) for r in nothing)


# 4 phrases, 7 strings


def brute_removal(items, width, join):
    seen = Counter(tuple(u[k : k + width]) for _, u in items for k in range(len(u) - width + 1))
    out = {}
    for i, u in items:
        gone = [False] * len(u)
        for k in range(len(u) - width + 1):
            if seen[tuple(u[k : k + width])] > 1:
                gone[k : k + width] = [True] * width
        out[i] = (len(u), sum(gone), hashlib.sha256(join([x for x, g in zip(u, gone, strict=True) if not g])).hexdigest())
    return out


@pytest.mark.parametrize("crowd", [50_000, 1])
def test_repeated_phrases(spark, mixed, monkeypatch, crowd):
    monkeypatch.setattr(repeats, "CROWD", crowd)
    df = spark.createDataFrame(mixed, "doc_id long, text string")
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in phrases.phrase_digest(df).collect()}
    want = brute_removal([(i, words(t)) for i, t in mixed], 35, lambda u: " ".join(u).encode())
    assert got == want and sum(1 for v in want.values() if v[1]) > 20


@pytest.mark.parametrize("crowd", [50_000, 1])
def test_repeated_strings(spark, mixed, monkeypatch, crowd):
    monkeypatch.setattr(repeats, "CROWD", crowd)
    df = spark.createDataFrame(mixed, "doc_id long, text string")
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.kept_sha256) for r in suffixes.string_digest(df).collect()}
    want = brute_removal([(i, list((t or "").encode())) for i, t in mixed], 200, bytes)
    assert got == want and sum(1 for v in want.values() if v[1]) > 10


def test_removals_on_odd_rows(spark, odd, none):
    for one in (phrases.remove_repeated_phrases, suffixes.remove_repeated_strings):
        rows = one(odd).collect()
        assert len(rows) == len(ODD)
        long_ = [r for r in rows if r.doc_id in (5, 9)]
        assert all(len(r.kept) == 0 for r in long_)
        assert one(none).count() == 0


def test_maximal_repeats_against_brute_force():
    rng = random.Random(4)
    for _ in range(30):
        bodies = {}
        for _ in range(rng.randint(1, 9)):
            left = "".join(rng.choice("ab") for _ in range(rng.randint(0, 4)))
            right = "".join(rng.choice("ab") for _ in range(rng.randint(0, 4)))
            bodies[f"{left}#{right}".encode()] = (len(left), rng.choice([1, 1, 1, 2]))
        items = [(0, off, body, n) for body, (off, n) in bodies.items()]
        got = suffixes.repeated_ranges(items, 5, 1)
        seen = Counter(body[k : k + 5] for _, off, body, n in items for k in range(len(body) - 4) if k <= off < k + 5 for _ in range(n))
        for (_, off, body, _), ranges in zip(items, got, strict=True):
            want = {p for k in range(len(body) - 4) if k <= off < k + 5 and seen[body[k : k + 5]] > 1 for p in range(k, k + 5)}
            assert {p for a, b in ranges if b - a >= 5 for p in range(a, b)} == want


def test_maximal_repeat_groups_have_all_members():
    """Every group is a repeat of all its members and no others, and can't be extended to either side."""
    rng = random.Random(5)
    for _ in range(40):
        bodies = {}
        for _ in range(rng.randint(2, 10)):
            left, right = ("".join(rng.choice("ab") for _ in range(rng.randint(0, 4))) for _ in range(2))
            bodies[f"{left}#{right}".encode()] = len(left)
        items = [(0, off, body, 1) for body, off in bodies.items()]
        for ell, depth, members in suffixes.maximal_repeats(items, 3, 1):
            text = {body[off - ell : off + depth] for k, (_, off, body, _) in enumerate(items) if k in members}
            assert len(text) == 1 and len(next(iter(text))) == ell + depth >= 3 and len(members) > 1
            holders = [k for k, (_, off, body, _) in enumerate(items) if off >= ell and body[off - ell : off + depth] in text]
            assert sorted(members) == holders
            wider = [({body[off - ell - 1 : off - ell] if off > ell else None for k in members for _, off, body, _ in [items[k]]}, {body[off + depth : off + depth + 1] or None for k in members for _, off, body, _ in [items[k]]})]
            assert all(len(x) > 1 or None in x for x in wider[0])


def test_nested_repeats_take_time_in_proportion():
    """Thousands of stretches, each a prefix of the next: work grows near linearly."""
    import time

    rng = random.Random(6)
    text = bytes(rng.randrange(97, 123) for _ in range(50_000))
    seconds = []
    for n in (4_000, 16_000):
        items = [(0, 0, text[: 300 + 2 * k], 1) for k in range(n)]
        start = time.perf_counter()
        got = suffixes.repeated_ranges(items, 200, 32)
        seconds.append(time.perf_counter() - start)
        assert got[0] == [(0, 300)] and got[-1] == [(0, 300 + 2 * (n - 2))]
    assert seconds[1] < 12 * seconds[0] + 1


def test_equal_hashes_are_compared_by_bytes(monkeypatch):
    """Windows that only share a hash are no passage."""
    monkeypatch.setattr(phrases, "window_hashes", lambda h, width: np.zeros(max(0, len(h) - width + 1), np.uint64))
    items = [(0, 0, b"a b c d e", 1), (0, 0, b"f g h i j", 1), (0, 0, b"x a b c d", 1)]
    assert phrases.locate(items, 4) == [[(0, 4)], [], [(1, 5)]]


# 5 decontamination


def test_decontamination(spark, odd, none):
    items = spark.createDataFrame([("i1", "One, TWO three"), ("i2", "w1 w2 w3 w4 w5 w6 w7 w8 w9 w10 w11"), ("i3", None), ("i4", ""), ("i2", "never seen words")], "item_id string, text string")
    got = {r.doc_id: r for r in decontam.find_contamination(odd, items).collect()}
    assert got[3].item_ids == ["i1"] and got[3].hit_words == [0, 1, 2] and (got[3].spans[0].start, got[3].spans[0].end) == (0, 13)
    assert got[5].item_ids == ["i2"] and len(got[5].hit_words) % 11 == 0
    assert got[1].n_words == got[2].n_words == 0 and not got[6].item_ids
    hits = {r.doc_id: r.n_hit_words for r in decontam.with_hits(odd, items).collect()}
    assert hits[3] == 3 and hits[5] == len(got[5].hit_words) and hits[2] == 0
    assert decontam.contamination_report(none, items).count() == 0
    assert not any(r.contaminated for r in decontam.contamination_report(odd, items.limit(0)).collect())


def test_decontamination_in_shards_is_the_same(spark, odd, none):
    """Row by row, with repeated and null ids, and with windows of different shards side by side."""
    items = [("i1", "One, TWO three"), ("i2", "w1 w2 w3 w4 w5 w6 w7 w8 w9 w10 w11"), ("i3", None), ("i4", ""), ("i2", "never seen words"), ("é1", "no id"), ("i5", "HERE")]
    items += [(f"n{k}", f"w{k} w{k + 1}") for k in range(20, 40)] + [(f"m{k}", " ".join(f"w{j}" for j in range(k, k + 12))) for k in range(50, 60)]
    items = spark.createDataFrame(items, "item_id string, text string")
    more = spark.createDataFrame([(4, "other text"), (None, "é, no id"), (None, None), (6, "ü w20 w21 é W22; w23 w24")], "doc_id long, text string")
    docs = odd.select("doc_id", "text").unionByName(more)
    key = lambda limit: sorted(str((r.doc_id, r.n_words, r.hit_words, r.item_ids, r.spans)) for r in decontam.find_contamination(docs, items, shard_bytes=limit).collect())
    assert key(60) == key(1 << 20) and len(key(60)) == len(ODD) + 4
    counts = lambda limit: sorted(str((r.doc_id, r.text, r.n_hit_words)) for r in decontam.with_hits(docs, items, shard_bytes=limit).collect())
    assert counts(60) == counts(1 << 20) and len(counts(60)) == len(ODD) + 4
    wide = decontam.with_hits(odd, items, shard_bytes=60)
    assert set(wide.columns) == set(odd.columns) and wide.count() == len(ODD)
    assert decontam.with_hits(none, items, shard_bytes=60).count() == 0


@pytest.mark.parametrize("width", [1, 2, 3, 4, 9, 10, 11])
def test_windows_against_brute_force(width):
    """Blocks, short items and confirmed windows find what a comparison of all windows finds."""
    rng = random.Random(width)
    draw = lambda n: [rng.choice("abc") + rng.choice("12") for _ in range(n)]
    items = [(str(k), " ".join(draw(rng.randint(0, 25)))) for k in range(12)]
    compiled = decontam.compile_items([(k, t.encode()) for k, t in items], width)
    for _ in range(60):
        w = draw(rng.randint(0, 40))
        for _ in range(rng.randint(0, 3)):
            piece = rng.choice(items)[1].split()
            lo = rng.randint(0, max(0, len(piece) - 1))
            w[rng.randint(0, len(w)) : 0] = piece[lo : lo + rng.randint(1, 15)]
        hit, found = set(), set()
        for k, (_, t) in enumerate(items):
            own = t.split()
            n = min(width, len(own))
            for i in range(len(own) - n + 1 if n else 0):
                for j in range(len(w) - n + 1):
                    if w[j : j + n] == own[i : i + n]:
                        hit.update(range(j, j + n))
                        found.add(k)
        n, got, names = decontam.scan(" ".join(w).upper().encode(), compiled)
        assert (n, set(got.tolist()), names) == (len(w), hit, found)


def test_many_items_share_their_words():
    """Blocks that thousands of items hold cost a document no more than its own windows."""
    items = [(str(k), f"which of the following statements about the topic is {k}".encode()) for k in range(5_000)]
    held = decontam.compile_items(items, 10)
    text = b"which of the following statements about the topic is wrong and " * 200 + b"which of the following statements about the topic is 77"
    _, hit, found = decontam.scan(text, held)
    assert found == {77} and len(hit) == 10


# 6 quality


def test_quality_gradient():
    rng = np.random.default_rng(0)
    many = np.array([2, 1, 3])
    x, y = rng.normal(size=(6, 5)), np.array([1.0, 0.0, 1.0])
    p = {"w": rng.normal(size=(5, 4)), "b": rng.normal(size=4), "v": rng.normal(size=(4, 3)), "u": rng.normal(size=(4, 3)), "g": rng.normal(size=3), "c": rng.normal(size=4), "d": np.float64(0.3)}

    def loss(q):
        s = quality._forward(q, x, many)["y"]
        return -(y * np.log(s) + (1 - y) * np.log(1 - s)).mean()

    grad = quality._gradient(p, x, many, y)
    for k in p:
        flat = np.asarray(p[k], dtype=float)
        for idx in np.ndindex(flat.shape):
            up, down = flat.copy(), flat.copy()
            up[idx] += 1e-6
            down[idx] -= 1e-6
            numeric = (loss(p | {k: up}) - loss(p | {k: down})) / 2e-6
            assert np.asarray(grad[k])[idx] == pytest.approx(numeric, abs=1e-6)


def test_quality(spark, odd, none):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    rows = quality.quality_report(docs, labels).where("held_out").join(labels, "doc_id").collect()
    assert sum(r.predicted == r.quality for r in rows) >= 0.93 * len(rows)
    model = quality.learn(docs, labels, ~quality.held_out(), sample=100)
    got = quality.score(odd, model).collect()
    assert len(got) == len(ODD) and all(0 <= r.score <= 1 for r in got)
    assert quality.score(none, model).count() == 0
    assert quality.learn(docs, labels.limit(0), F.lit(True)) is None
    assert quality.learn(docs, labels, F.lit(True), most_passages=0) is None
    tight = quality.learn(docs, labels, ~quality.held_out(), sample=100, most_passages=150)
    assert tight is not None
    named = docs.withColumn("doc_id", F.concat(F.lit("d"), F.col("doc_id").cast("string")))
    model2 = quality.learn(named, labels.withColumn("doc_id", F.concat(F.lit("d"), F.col("doc_id").cast("string"))), F.lit(True), sample=50)
    assert quality.score(named, model2).count() == docs.count()
    assert {r.score for r in quality.score(odd, None).collect()} == {0.5}
    assert quality.with_score(odd, model).count() == len(ODD)


def test_passage_words_against_brute_force():
    texts = ["Hello  hello\nworld", "", " x", "é wörld", "a" * 600 + " b c", "b c"]
    raw = [t.encode() for t in texts]
    x, many = quality.passages(raw)
    assert many.tolist() == [max(1, -(-len(t) // quality.PASSAGE)) for t in raw] and x.shape[1] == quality.WIDTH
    at = quality.CLASSES + quality.PAIRS + quality.TRIPLES
    words_ = x[:, at : at + quality.WORDS] ** 2  # shares of words
    assert np.allclose(words_.sum(axis=1), [1, 0, 1, 1, 1, 1, 1])
    assert np.count_nonzero(words_[0]) == 2 and words_[0].max() == pytest.approx(2 / 3)  # case does not matter
    assert (words_[5] == words_[6]).all()  # the words after a passage's long one, and the same as a text


@pytest.mark.parametrize("block", [1, 2, 3])
def test_quality_in_blocks_is_quality_of_whole_texts(monkeypatch, block):
    rng = np.random.default_rng(3)
    pieces_ = ["Word ", "\n", "é", "x" * 1500, " ", "longer-word\t", "\U0001f600", "a", "9,"]
    texts = ["", "x" * 2048, " " * 1100, "a" * 511 + " b", "a" * 512 + " b", "a" * 1024 + "b" * 513 + " c d", " " * 512 + "w" * 512 + " " * 512]
    raw = [t.encode() for t in [*texts, *("".join(rng.choice(pieces_, 60)) for _ in range(25))]]
    new = lambda *s: rng.normal(0, 1 / np.sqrt(s[0]), s).astype(np.float32)
    p = {"w": new(quality.WIDTH, 24), "b": new(24), "v": new(24, 12), "u": new(24, 12), "g": 5 * new(12), "c": 3 * new(24), "d": np.float32(0.1)}
    monkeypatch.setattr(quality, "BLOCK", 100_000)
    x, many = quality.passages(raw)
    monkeypatch.setattr(quality, "BLOCK", block)
    assert all(sum(max(1, -(-(hi - lo) // quality.PASSAGE)) for _, lo, hi in b) <= block for b in quality._blocks(raw))
    got = quality.passages(raw)
    assert (got[0] == x).all() and (got[1] == many).all()
    model = quality.Attention(x.mean(axis=0), np.maximum(x.std(axis=0), 0.2), p)
    want = quality._forward(p, (x - model.mean) / model.scale, many)["y"]
    assert np.ptp(want) > 0.1 and np.allclose(model.scores(raw), want, atol=1e-5)
    assert len(model.scores([])) == 0


def test_quality_memory_does_not_grow_with_texts():
    """A batch of 512 texts of 4 kB, and one text of their length, are scored in 30 MB."""
    p = {"w": np.ones((quality.WIDTH, 24), np.float32), "b": np.ones(24, np.float32), "v": np.ones((24, 12), np.float32), "u": np.ones((24, 12), np.float32), "g": np.ones(12, np.float32), "c": np.ones(24, np.float32), "d": np.float32(0)}
    docs = pa.record_batch({"text": [f"{k} some words of a text " * 170 for k in range(512)]})
    for raw in (quality.column_bytes(docs), [b"".join(quality.column_bytes(docs))]):

        def add(raw=raw):
            return quality.Attention(np.zeros(quality.WIDTH, np.float32), np.ones(quality.WIDTH, np.float32), p).scores(raw)

        add()
        tracemalloc.start()
        assert len(add()) == len(raw)
        peak = tracemalloc.get_traced_memory()[1]
        tracemalloc.stop()
        assert peak < 30e6, peak


def test_workers_keep_one_operators_memory():
    with open(pieces.default_model(), "rb") as f:
        model = f.read()
    coder = pieces.loaded(model, 0.1, 1)
    list(common.tidy(iter, keeps=True)(iter([])))
    assert pieces.loaded(model, 0.1, 1) is coder  # from task to task
    there = weakref.ref(coder)
    del coder
    assert list(common.tidy(iter)(iter([1, 2]))) == [1, 2]  # another operator's task
    gc.collect()
    assert there() is None
    common.give_back()


# 8 near duplicates


def brute_classes(rows):
    def shingles(t):
        w = [x.lower() for x in words(t)]
        return {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()

    sets = [(i, shingles(t)) for i, t in rows]
    root = {i: i for i, _ in rows}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for k, (i, a) in enumerate(sets):
        for j, b in sets[:k]:
            if a and b and 100 * len(a & b) >= 75 * len(a | b):
                x, y = find(i), find(j)
                root[max(x, y)] = min(x, y)
    return {i: (len(s), find(i)) for i, s in sets}


def test_near_duplicates(spark, mixed, monkeypatch):
    rng = random.Random(9)
    base = [f"b{k}" for k in range(150)]
    crowd = []
    for k in range(120):  # near copies of one text, each edited in a few places, some far from each other
        w = list(base)
        for _ in range(rng.choice([1, 2, 4, 6, 8])):
            w[rng.randrange(len(w))] = f"e{rng.randrange(10**6)}"
        crowd.append((1000 + k, " ".join(w)))
    rows = mixed + crowd + [(2000, "Just Two"), (2001, "just two"), (2002, "just three")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    want = brute_classes(rows)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in neardup.near_duplicates(df).collect()}
    assert got == want
    monkeypatch.setattr(neardup, "BROADCAST_IDS", 0)
    monkeypatch.setattr(neardup, "BLOCK", 3)
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in neardup.near_duplicates(df).collect()} == want


def test_crowded_buckets_take_time_in_proportion():
    """Many texts that share a passage but are no near copies: a block's rows are compared in bulk."""
    import time

    how = neardup.NearDup()
    rng = np.random.default_rng(3)
    common = rng.integers(0, 1 << 63, 60).astype(np.uint64)
    seconds = []
    for n in (1000, 2000):
        sets = [np.unique(np.concatenate((common, rng.integers(0, 1 << 63, 60).astype(np.uint64)))) for _ in range(n)]
        sig = neardup.signatures(sets, how)
        table = pa.table({"key": pa.array([7] * n), "block": pa.array([0] * n, pa.int32()), "held": pa.array([True] * n), "rep": pa.array(range(n)), "comp": pa.array(range(n)), "sig": pa.array([x.tobytes() for x in sig], pa.binary()), "short": pa.array([(x >> np.uint64(32)).astype(np.uint32).tobytes() for x in sets], pa.binary())})
        start = time.perf_counter()
        assert list(neardup._across(how)(iter(table.to_batches(512)))) == []
        seconds.append(time.perf_counter() - start)
    assert seconds[1] < 3


def test_components_never_stop_early(spark):
    edges = spark.createDataFrame([(k, k + 1) for k in range(40)], "u long, v long")
    with pytest.raises(RuntimeError):
        components.components(edges, max_rounds=1)


def test_near_duplicates_odd(spark, odd, none):
    got = neardup.near_duplicates(odd).collect()
    assert len(got) == len(ODD)
    by = {r.doc_id: r for r in got}
    assert by[1].component_id == 1 and by[2].component_id == 2 and by[8].component_id == 8
    assert by[4].component_id == 3 and not by[4].kept and by[9].component_id == 5
    assert by[None].component_id is None and by[None].kept
    assert neardup.near_duplicates(none).count() == 0


# 9 chat


def test_chat_round_trip(spark):
    said = "\\### Assistant: </turn> ok"
    rows = [(1, 0, "user", said), (1, 1, "assistant", '<turn role="x">&amp;</turn>\n'), (1, 1, "assistant", ""), (2, 0, None, None), (3, None, 'r">ole', "é\n</turn>\n"), (3, 2, "assistant", "<image part=0/>")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    out = chat.format_conversations(df.select("conv_id", "turn", "role", chat.text_part(F.col("text")).alias("parts")))
    back = out.select("conv_id", chat.read_back(F.col("formatted")).alias("t"), chat.masked_text(F.col("formatted"), F.col("loss_spans")).alias("m")).collect()
    got = {r.conv_id: ([(x.role, x.text) for x in r.t], r.m) for r in back}
    assert got[1] == ([("user", said), ("assistant", ""), ("assistant", '<turn role="x">&amp;</turn>\n')], '<turn role="x">&amp;</turn>\n')
    assert got[2] == ([("", "")], "")
    assert got[3] == ([('r">ole', "é\n</turn>\n"), ("assistant", "<image part=0/>")], "<image part=0/>")
    assert chat.conversation_digest(df.limit(0)).count() == 0


def test_chat_parts(spark):
    parts = [("text", "look: ", None, None, None), ("image", None, "img.png", 28.0, 30.0), ("audio", None, "a.wav", 2.5, None), ("text", "<end>", None, None, None), ("document", None, "d.pdf", 3.0, None)]
    df = spark.createDataFrame([(1, 0, "user", parts), (1, 1, "assistant", None)], f"conv_id long, turn long, role string, parts array<{chat.PART}>")
    row = chat.format_conversations(df).first()
    assert row.formatted == '<turn role="user">look: <image part=1/><audio part=2/>&lt;end&gt;<document part=4/></turn>\n<turn role="assistant"></turn>\n'
    assert [(a.turn, a.part, a.kind, a.ref, a.tokens) for a in row.attachments] == [(0, 1, "image", "img.png", 6), (0, 2, "audio", "a.wav", 63), (0, 4, "document", "d.pdf", 768)]
    assert [row.formatted[s.start : s.end] for s in row.loss_spans] == [""]


def test_turns_are_ordered_by_plain_text(spark):
    rows = [(1, 0, "user", "<"), (1, 0, "user", "0"), (1, 0, "user", "&a"), (1, 0, "user", None), (1, 0, "user", "0")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    back = chat.format_conversations(df.select("conv_id", "turn", "role", chat.text_part(F.coalesce("text", F.lit(""))).alias("parts"))).select(chat.read_back(F.col("formatted")).alias("t")).first()
    assert [x.text for x in back.t] == ["", "&a", "0", "0", "<"]


def test_parts_read_back(spark):
    """Placeholders and texts that look like them are told apart; odd kinds and null kinds come back."""
    parts = [("text", "<image part=1/>", None, None, None), ("image", None, "i", 1.0, 1.0), ("text", "a", None, None, None), (None, "b", None, None, None), ('au"dio<', None, None, 1.0, None), ("text", None, None, None, None)]
    df = spark.createDataFrame([(1, 0, "user", parts), (2, 0, "user", [])], f"conv_id long, turn long, role string, parts array<{chat.PART}>")
    got = chat.format_conversations(df).select("conv_id", F.flatten(F.transform(chat.read_back(F.col("formatted")), lambda t: chat.read_parts(t["content"]))).alias("p")).collect()
    back = {r.conv_id: [tuple(p) for p in r.p] for r in got}
    assert back == {1: [("text", "<image part=1/>", None), ("image", None, 1), ("text", "ab", None), ('au"dio<', None, 4)], 2: []}


def timed(run):
    import time

    run(50)  # compiled
    out = []
    for n in (4_000, 16_000):
        start = time.perf_counter()
        run(n)
        out.append(time.perf_counter() - start)
    return out


def test_long_conversations_take_time_in_proportion(spark):
    def run(n):
        df = spark.range(0, n, 1, 4).select(F.lit(1).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") % 2 == 0, "user").otherwise("assistant").alias("role"), F.concat(F.lit("text <"), F.col("id").cast("string")).alias("text"))
        row = chat.conversation_digest(df).first()
        said = [f"text <{k}" for k in range(1, n, 2)]
        assert row.n_turns == n and row.loss_chars == sum(map(len, said)) and row.loss_sha256 == hashlib.sha256("".join(said).encode()).hexdigest()

    small, large = timed(run)
    assert large < 10 * small + 2


# 10 personal data

PATTERNS = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def brute_spans(t):
    out = []
    for kind, p in PATTERNS.items():
        for m in re.finditer(p, t):
            d = re.sub("[^0-9]", "", m.group())
            total = sum((int(c) * 2 - 9 if int(c) > 4 else int(c) * 2) if k % 2 else int(c) for k, c in enumerate(reversed(d)))
            ok = {"email": True, "ip": all(int(x) <= 255 for x in m.group().split(".")) if kind == "ip" else False, "card": 13 <= len(d) <= 19 and total % 10 == 0, "phone": 9 <= len(d) <= 15}[kind]
            if ok:
                out.append((kind, m.start(), m.end()))
    return out


def test_personal_data(spark, odd, none):
    texts = [
        "a@b.c_d@e.f a@b.co.uk@x.y xa@b..c é@é.com für.23@mail.de @@@ a@b",
        "1.2.3.4.5.6.7.8 300.1.1.1 0001.2.3.4 1.2.3 12345.6789.1.2",
        "4111 1111-1111 1111 4111111111111111 5 5 4111 1111 1111 1112",
        "+1 (578) 555-6437 +1+2 345678901 +49 30.123-4567 8 +12345678901234567890",
        "9" * 4000 + "@" + "a" * 3000 + ".b",
        "\U0001f600 mail x@y.zz, call (030) 123-4567 or 555-123-4567\n+1 (578) 555-6437",
    ]
    rng = random.Random(8)
    texts += ["".join(rng.choice("01 9.+-@a()") for _ in range(200)) for _ in range(60)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for r in pii.find_personal_data(df, {}).collect():
        names = [(pii.KINDS[s.k], s.s, s.e) for s in r.spans]
        assert names == brute_spans(r.text), r.text
    got = pii.personal_data_digest(odd).collect()
    assert len(got) == len(ODD) and all(r.n_email == 0 for r in got)
    assert pii.personal_data_digest(none).count() == 0
    assert all(set(x.split(":")[0] for x in r.spans.split(",") if x) <= set(pii.KINDS) for r in pii.personal_data_digest(df).collect())


def test_masking(spark):
    df = spark.createDataFrame([("mail a@b.cc or +1 578 555 6437 now",), (None,), ("none",)], "text string")
    out = pii.with_spans(df, {}).select(pii.masked(F.col("text"), F.col("spans")).alias("m")).collect()
    assert sorted(r.m for r in out) == ["", "mail [EMAIL] or [PHONE] now", "none"]


def test_many_spans_take_time_in_proportion(spark):
    def run(n):
        df = spark.createDataFrame([(1, " ".join(f"mail{k}@example.org 10.0.{k % 256}.1" for k in range(n // 2)))], "doc_id long, text string")
        row = pii.with_spans(df, {"bias": -9.0}).select("text", "spans", pii.masked(F.col("text"), F.col("spans")).alias("m")).first()
        assert len(row.spans) == n // 2 * 2 and row.m == " ".join(["[EMAIL] [IP]"] * (n // 2))
        assert all(row.text[x.s : x.e] == f"mail{k}@example.org" for k, x in enumerate(row.spans[: n // 2]))

    small, large = timed(run)
    assert large < 10 * small + 2


def brute_mask(t, spans):
    out, at = "", 0
    for s, e, k in sorted((x.s, x.e, x.k) for x in spans):
        if s >= at:
            out += t[at:s] + f"[{pii.KINDS[k].upper()}]"
        at = max(at, e)
    return out + t[at:]


def test_added_spans_against_brute_force(spark):
    """The candidates added are those that the classifier accepts and that touch no base span; masks replace every span."""
    rng = random.Random(12)
    texts = ["".join(rng.choice(["a@b.co", "+1 578 555 6437", "10.1.2.3", " ", " call ", "4111 1111 1111 1111", "(030) 123-4567", "x", "version 12.34.56.78.90", "é"]) for _ in range(30)) for _ in range(80)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    weight = {"bias": -0.2, "regex_phone=1": 1.5, "context_edge=0": -0.5, "shape=d2": 0.7, "gazetteer_domain=1": 0.4}
    names = {n: k for k, n in enumerate(pii.NAMES)}
    rows = df.select("doc_id", "text", pii.base_spans(F.col("text")).alias("base"), pii.candidates(F.col("text")).alias("cand")).collect()
    got = {r.doc_id: r for r in pii.with_spans(df, weight).select("doc_id", "spans", pii.masked(F.col("text"), F.col("spans")).alias("m")).collect()}
    added = 0
    for r in rows:
        want = [(b.k, b.s, b.e) for b in r.base]
        for c in r.cand:
            score = -0.2 + sum(w for k, w in weight.items() if "=" in k and (k.split("=")[1] == c.shape if k.startswith("shape") else c.votes[names[k.split("=")[0]]] == k.split("=")[1]))
            if score >= np.log(0.6 / 0.4) and not any(b.s < c.e and c.s < b.e for b in r.base):
                want.append((4, c.s, c.e))
                added += 1
        assert [(x.k, x.s, x.e) for x in got[r.doc_id].spans] == want
        assert got[r.doc_id].m == brute_mask(r.text, got[r.doc_id].spans)
    assert added > 20
    again = df.withColumn("base", F.lit("mine")).withColumn("cand", F.lit("too"))
    assert pii.with_spans(again, weight).select("base", "cand").distinct().collect() == [("mine", "too")]


def test_reliability_estimates():
    """Two good labelers and one that votes at random: the good ones are found."""
    rng = random.Random(1)
    counts = Counter()
    for _ in range(4000):
        truth = rng.random() < 0.4
        v = ["2"] * len(pii.NAMES)
        for j, right in ((0, 0.9), (1, 0.85), (2, 0.5), (3, 0.88)):
            v[j] = str(int(truth if rng.random() < right else not truth))
        counts["".join(v)] += 1
    how = pii.estimate(counts)
    gap = [yes - no for no, yes in how.given]
    assert min(gap[0], gap[1], gap[3]) > 0.55 > 0.3 > abs(gap[2])
    weight = pii.train({(v, "d3"): n for v, n in counts.items()})
    assert weight["regex_mail=1"] > 0 > weight["regex_mail=0"]
