"""Each operator against a brute-force version on small tables, and the odd cases that its docstring defines."""

from __future__ import annotations

import hashlib
import itertools
import math
import random
import re
import time

import numpy as np
import pandas as pd
import pytest
import xxhash
from pyspark.sql import functions as F

import corpus_pipeline
from setsel.llm import ann, common, components, fingerprints, induced, licenses, mixing, neardup, packing, quality, queries, sharding, simhash, suffixes, urls

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint, size int, h string, bucket int, keep string, shard int, row int, key int, doc int"


def frame(spark, rows):
    """(doc_id, text[, source]) as documents, with columns whose names clash with the operators' own."""
    full = [(r[0], r[1], "en", r[2] if len(r) > 2 else "a", len(r[1] or ""), 1, "x", 2, "k", 3, 4, 5, 6) for r in rows]
    return spark.createDataFrame(full, DOCS).repartition(3)


def odd(spark):
    long = " ".join(f"w{i % 977}" for i in range(30_000))
    return frame(spark, [(1, None), (2, ""), (3, " \n\t"), (4, "one"), (5, "one"), (5, "one"), (6, long, None), (7, long + " end", "b"), (None, "no id at all", "b"), (8, "日本語 テキスト é", "c")])


@pytest.fixture(scope="module")
def texts():
    """Random prose with exact copies, near copies and shared passages; ids out of order."""
    rng = random.Random(4)
    vocab = ["".join(rng.choice("abcdeéf") for _ in range(rng.randint(2, 8))) for _ in range(300)]
    prose = lambda n: " ".join(rng.choice(vocab) for _ in range(n))
    passage = prose(60)
    out = [prose(rng.randint(0, 120)) for _ in range(60)]
    out += [out[3], out[3], out[10].upper(), prose(20) + passage + prose(10), passage, prose(5) + passage[30:] + prose(9), "x" * 350, "ab" * 200, "short"]
    for i in (5, 6, 7):
        w = (out[i] + " " + prose(80)).split()
        out.append(" ".join(w))
        w[len(w) // 2] = "changed"
        out.append(" ".join(w))
    ids = list(range(0, 10 * len(out), 10))
    rng.shuffle(ids)
    return list(zip(ids, out, strict=True))


# --- 1 mixing


def test_targets_reshare_the_excess():
    assert mixing.targets([100, 100, 100], [3, 1, 2], 450) == [200, 83.33333333333333, 166.66666666666666]
    assert mixing.targets([10, 1000], [3, 1], 1515) == [20, 1495]
    assert mixing.targets([0, 0], [3, 1], 0) == [0, 0]
    assert mixing.targets([5], [1], 100) == [10]


def test_splitting_tree_uses_every_block_once():
    q = np.array([17, 0, 5, 40])
    drawn = [mixing.shard_draw(s, 6, q, 3) for s in range(6)]
    assert (sum(t for t, _ in drawn) == q).all()
    sizes = [int(t.sum()) for t, _ in drawn]
    assert max(sizes) - min(sizes) <= 2
    for g in range(4):
        spans = sorted((int(o[g]), int(o[g] + t[g])) for t, o in drawn if t[g])
        assert [x for span in spans for x in range(*span)] == list(range(q[g]))


@pytest.mark.parametrize("n", [1, 2, 3, 5, 64, 1000, 4097])
def test_the_permutation_is_one(n):
    at = mixing.permuted(np.arange(n), n, 7, 0)
    assert sorted(at.tolist()) == list(range(n)) and (at == mixing.permuted(np.arange(n), n, 7, 0)).all()
    assert n < 64 or ((at != mixing.permuted(np.arange(n), n, 8, 0)).mean() > 0.9 and (np.abs(np.diff(at)) > 1).mean() > 0.9)


def _mix_brute(rows, block, seed):
    """Taken words by document, from streams of words, with the tree's shards."""
    sources = sorted({s for _, _, s in rows}, key=lambda s: (s is None, s or ""))
    size = {i: len((t or "").split()) for i, t, _ in rows}
    total = [sum(size[i] for i, _, x in rows if x == s) for s in sources]
    goal = mixing.targets(total, [(3.0, 1.0, 2.0)[i % 3] for i in range(len(sources))], 1.5 * sum(total))
    taken = dict.fromkeys(size, 0)
    for g, s in enumerate(sources):
        h = lambda i: int(hashlib.sha1(f"mix{seed}|{i}".encode()).hexdigest()[:15], 16)
        stream = [i for _ in range(2) for i in sorted((i for i, _, x in rows if x == s), key=lambda i: (h(i), i)) for _ in range(size[i])]
        blocks = [stream[k : k + block] for k in range(0, len(stream), block)]
        quota = -(-int(goal[g]) // block)
        n = len(blocks) - 1
        order = [*mixing.permuted(np.arange(n), n, seed, g).tolist(), n][:quota] if quota else []
        left = int(goal[g])
        for k in order:
            for i in blocks[k][:left]:
                taken[i] += 1
            left -= len(blocks[k][:left])
    return taken, goal


def test_mix_meets_its_targets(spark, texts):
    rows_ = [(i, t, random.Random(i).choice(["b", "a", None])) for i, t in texts]
    docs = frame(spark, rows_)
    sizes = {i: len(t.split()) for i, t in texts}
    seen = []
    for seed in (7, 8):
        mix = mixing.Mix(docs, block_words=50, blocks_per_shard=4, seed=seed)
        rows = mix.taken().collect()
        assert len(rows) == len(texts)
        assert all(r["size"] == sizes[r["doc_id"]] and 0 <= r["taken"] <= 2 * r["size"] for r in rows)
        assert {r["doc_id"]: r["taken"] for r in rows} == _mix_brute(rows_, 50, seed)[0]
        source = {i: s for i, _, s in rows_}
        for s in ("a", "b", None):
            own = [r for r in rows if source[r["doc_id"]] == s]
            assert sum(r["taken"] for r in own) == int(max(r["target"] for r in own))
        drawn = mix.drawn.collect()
        assert len({(r["gid"], r["block"]) for r in drawn}) == len(drawn) == sum(mix.quotas) and mix.n_shards > 20
        fill = [sum(r["shard"] == k for r in drawn) for k in range(mix.n_shards)]
        assert max(fill) - min(fill) <= 2
        seen.append((mix.quotas, {(r["gid"], r["block"]) for r in drawn}))
    assert seen[0][0] == seen[1][0] and seen[0][1] != seen[1][1]  # another seed draws other blocks to the same quotas
    again = mixing.Mix(docs.repartition(5), block_words=50, blocks_per_shard=4).taken().collect()
    assert sorted(again) == sorted(mixing.Mix(docs, block_words=50, blocks_per_shard=4).taken().collect())


def test_a_mix_of_whole_documents_comes_near_its_targets(spark):
    rng = random.Random(3)
    rows = [(i, " ".join("w" for _ in range(rng.randint(1, 60))), rng.choice("abc")) for i in range(900)]
    source, size = {i: s for i, _, s in rows}, {i: len(t.split()) for i, t, _ in rows}
    out = mixing.mixed(frame(spark, rows), block_words=64, blocks_per_shard=16).select("doc_id").collect()
    goal = _mix_brute(rows, 64, 7)[1]
    for g, s in enumerate("abc"):
        got = sum(size[r["doc_id"]] for r in out if source[r["doc_id"]] == s)
        assert abs(got - goal[g]) < 0.05 * goal[g]
    assert max(sum(1 for r in out if r["doc_id"] == i) for i in range(900)) <= 2


def test_mix_of_odd_rows(spark):
    rows = mixing.Mix(odd(spark)).taken().collect()
    assert len(rows) == 10 and all(r["taken"] <= 2 * r["size"] for r in rows) and sum(r["taken"] for r in rows) > 60_000
    out = mixing.mixed(odd(spark))
    assert out.columns == DOCS.replace(" bigint", "").replace(" string", "").replace(" int", "").split(", ") and out.count() >= 4
    assert mixing.Mix(odd(spark).limit(0)).taken().count() == 0 and mixing.mixed(odd(spark).limit(0)).count() == 0
    wordless = frame(spark, [(1, None), (2, " ")])
    assert [r["taken"] for r in mixing.Mix(wordless).taken().collect()] == [0, 0] and mixing.mixed(wordless).count() == 0


# --- 2 quality


def _graded(n, seed):
    rng = random.Random(seed)
    good = [f"good{i}" for i in range(200)]
    out = []
    for i in range(n):
        words = [rng.choice(good) for _ in range(rng.randint(20, 80))]
        g = rng.choice([0, 1, 2, 2])
        if g == 0:
            words = [words[0]] * 30 + [w.upper() + "!!" for w in words[:10]]
        if g == 1:
            words[rng.randrange(len(words))] = rng.choice(["vile", "nasty"])
        out.append((i, " ".join(words), g))
    return out


def test_quality_held_out(spark):
    rows = _graded(900, 1)
    docs = frame(spark, [(i, t) for i, t, _ in rows])
    labels = spark.createDataFrame([(i, int(g > 0), int(g == 1)) for i, _, g in rows[:600]], "doc_id long, quality int, toxic int")
    model = quality.learn(docs, quality.graded(labels))
    assert (np.diff(model.thresholds) > 0).all()
    got = {r["doc_id"]: r for r in quality.classify(docs, model).select("row.doc_id", "expected_grade", "tail", "keep").collect()}
    held = rows[600:]
    share = {g: np.mean([got[i]["keep"] for i, _, k in held if k == g]) for g in (0, 1, 2)}
    assert share[2] > 0.97 and share[0] < 0.03 and share[1] < 0.3, share
    mean = {g: np.mean([got[i]["expected_grade"] for i, _, k in held if k == g]) for g in (0, 1, 2)}
    assert mean[0] < mean[1] < mean[2]
    again = quality.learn(docs.repartition(7), quality.graded(labels))
    assert np.array_equal(model.weights, again.weights)


def _plain_features(text):
    """quality.features() byte by byte: the hashed features, and some of the properties."""
    two64, base, half = 2**64, int(quality._BASE), quality.BUCKETS // 2
    alnum = lambda b: bytes([b]).isalnum() or b >= 128

    def mixed_(h):
        h = (h ^ (h >> 31)) * 0xBF58476D1CE4E5B9 % two64
        return h ^ (h >> 29)

    def hashed(w):
        return mixed_((sum((b + 1) * pow(base, i, two64) for i, b in enumerate(w)) + len(w)) % two64)

    words, stems = set(), set()
    for w in text.split():
        for _ in range(3):
            if len(w) > 1 and not alnum(w[0]):
                w = w[1:]
            if len(w) > 1 and not alnum(w[-1]):
                w = w[:-1]
        w = w.lower()
        words.add(hashed(w))
        stems |= {hashed(w[:k]) for k in quality.STEMS if len(w) > k}
    return sorted({h % half for h in words} | {half + h % half for h in stems}), len(words)


def test_quality_scores_against_brute_force(spark, texts):
    rows = _graded(400, 1)
    model = quality.fit([(*quality.features(t.encode()), g) for _, t, g in rows], 3)
    odd_texts = ["", " ", "a", "--(A)--", "!!! ,,", "É été «mot» 日本語", "x" * 50, "word, Word; WORD. word"]
    given = [*enumerate([t for _, t, _ in rows[:40]] + odd_texts + [t for _, t in texts[:20]])]
    got = {r["doc_id"]: r for r in quality.classify(frame(spark, given), model).select("row.doc_id", "expected_grade", "tail", "keep").collect()}
    for i, t in given:
        sparse, n = _plain_features(t.encode())
        found, dense = quality.features(t.encode())
        assert found.tolist() == sparse
        words = t.encode().split()
        assert not words or (dense[1] == pytest.approx(np.log1p(len(words)) / 8) and dense[3] == pytest.approx(1 - n / len(words)) and dense[9] == pytest.approx(np.mean([len(w) for w in words]) / 10))
        score = sum(model.weights[k] for k in sparse) / max(1, len(sparse)) ** 0.5 + min([0.0, *(model.weights[k] for k in sparse)]) + sum(d / c * v for d, c, v in zip(dense, model.scale, model.dense, strict=True))
        tails = [1 / (1 + np.exp(x - score)) for x in model.thresholds]
        assert got[i]["expected_grade"] == pytest.approx(sum(tails)) and got[i]["tail"] == pytest.approx(tails[1])
        assert got[i]["keep"] == (bool(sparse) and got[i]["tail"] >= quality.LEAST)


def test_the_fit_lowers_the_ordinal_loss():
    rows = [(*quality.features(t.encode()), g) for _, t, g in _graded(300, 5)]

    def loss(model):
        score = np.array([model.score(x, d) for x, d, _ in rows])
        over = np.concatenate([np.ones((len(rows), 1)), model.tails(score), np.zeros((len(rows), 1))], axis=1)
        p = [over[i, g] - over[i, g + 1] for i, (*_, g) in enumerate(rows)]
        return -np.mean(np.log(np.maximum(p, 1e-9)))

    first, last = loss(quality.fit(rows, 3, epochs=1)), loss(quality.fit(rows, 3))
    share = np.bincount([g for *_, g in rows]) / len(rows)
    assert last < first and last < 0.3 * -(share * np.log(share)).sum()


def test_a_repeated_labelled_id_counts_once(spark):
    rows = _graded(200, 4)
    docs = frame(spark, [(i, t) for i, t, _ in rows] + [(3, f"copy {k}") for k in range(300)])
    labels = spark.createDataFrame([(i, int(g > 0), int(g == 1)) for i, _, g in rows], "doc_id long, quality int, toxic int")
    assert quality.learning_rows(docs, quality.graded(labels), 150).count() == 150
    a, b = (quality.learn(d, quality.graded(labels)) for d in (docs, docs.repartition(5)))
    assert np.array_equal(a.weights, b.weights)


def test_quality_of_odd_rows(spark):
    labels = spark.createDataFrame([(4, 1, None), (4, 0, 0), (6, 1, 0), (7, 1, 1), (None, 1, 1), (8, None, 0)], "doc_id long, quality int, toxic int")
    assert {(r["doc_id"], r["grade"]) for r in quality.graded(labels).collect()} == {(4, 0), (6, 2), (7, 1)}
    model = quality.learn(odd(spark), quality.graded(labels))
    rows = quality.classify(odd(spark), model, columns=tuple(odd(spark).columns)).collect()
    assert len(rows) == 10 and all(not r["keep"] for r in rows if not (r["row"]["text"] or "").split())
    assert quality.learn(odd(spark), quality.graded(labels.limit(0))) is None
    assert all(r["keep"] for r in quality.classify(odd(spark), None).collect())
    assert quality.classify(odd(spark).limit(0), model).count() == 0


def _stemmed(n, seed):
    """Clean and toxic rows; toxic ones hold one inflected form of few stems, most of which occur once only."""
    rng = random.Random(seed)
    out = []
    for i in range(n):
        words = [f"good{rng.randrange(200)}" for _ in range(rng.randint(20, 80))]
        if g := rng.choice([1, 2, 2]) == 1:
            words[rng.randrange(len(words))] = rng.choice(["zlowei", "qostra"]) + "".join(rng.choice("abcdefgh") for _ in range(5))
        out.append((i, " ".join(words), 1 if g else 2))
    return out


def test_toxic_forms_that_the_fit_has_not_seen_go():
    of = lambda rows: [(*quality.features(t.encode()), g) for _, t, g in rows]
    model = quality.fit(of(_stemmed(900, 2)), 3)
    held = of(_stemmed(300, 8))
    tail = model.tails(np.array([model.score(x, d) for x, d, _ in held]))[:, 1]
    kept = {g: np.mean([t >= quality.LEAST for t, (*_, k) in zip(tail, held, strict=True) if k == g]) for g in (1, 2)}
    assert kept[1] < 0.02 and kept[2] > 0.98, kept


# --- 3 packing


def test_bounds_have_the_least_padding():
    rng = random.Random(0)
    for _ in range(60):
        x = sorted(rng.sample(range(30), rng.randint(1, 8)))
        c = [rng.randint(1, 9) for _ in x]
        k = rng.randint(1, 4)
        best = min(
            sum(n * (min(b for b in [*cut, x[-1]] if b >= v) - v) for v, n in zip(x, c, strict=True))
            for m in range(k) for cut in itertools.combinations(x[:-1], m)
        )
        ends, cost = packing.bounds(x, c, k)
        assert cost == best and ends[-1] == x[-1] and len(ends) <= k
        assert sum(n * (min(b for b in ends if b >= v) - v) for v, n in zip(x, c, strict=True)) == best
    assert packing.bounds([], [], 3) == ([], 0)


def test_packing_keeps_every_word_once(spark, texts):
    rows = packing.pack(frame(spark, texts), max_len=32, n_buckets=4, token_budget=100).toPandas()
    got = rows.sort_values("start").groupby("doc_id").apply(lambda g: list(zip(g["start"], g["length"], strict=True)), include_groups=False)
    for i, t in texts:
        n = len(t.split())
        assert got[i] == ([(s, min(32, n - s)) for s in range(0, n, 32)] or [(0, 0)])
    assert not rows.duplicated(["bucket", "batch", "slot"]).any() and rows["bucket"].nunique() <= 4
    for bucket, g in rows.groupby("bucket"):
        each = max(1, 100 // max(1, bucket))
        full = g.groupby("batch").size()
        assert (full.iloc[:-1] == each).all() and g["batch"].max() + 1 == -(-len(g) // each)
    assert (rows["padding"] >= 0).all()


def test_packing_against_brute_force(spark, texts):
    got = {(r["doc_id"], r["piece"]): (r["start"], r["length"], r["bucket"], r["batch"], r["slot"], r["padding"]) for r in packing.pack(frame(spark, texts), max_len=32, n_buckets=4, token_budget=100).collect()}
    pieces = [(i, k, s, min(32, len(t.split()) - s)) for i, t in texts for k, s in enumerate(range(0, max(1, len(t.split())), 32))]
    lengths = sorted({n for *_, n in pieces})
    ends, _ = packing.bounds(lengths, [sum(n == x for *_, n in pieces) for x in lengths], 4)
    want = {}
    for end in ends:
        low = max([e for e in ends if e < end], default=-1)
        h = lambda p: int(hashlib.sha1(f"pack|{p[0]}|{p[2]}".encode()).hexdigest()[:15], 16)
        each = max(1, 100 // max(1, end))
        for at, (i, k, s, n) in enumerate(sorted((p for p in pieces if low < p[3] <= end), key=h)):
            want[i, k] = s, n, end, at // each, at % each, end - n
    assert got == want


def test_packing_of_odd_rows(spark):
    out = packing.pack(odd(spark), columns=("source", "lang"))
    assert out.where("doc_id in (1, 2, 3)").count() == 3 and out.where("doc_id = 6").count() == 15 and out.where("doc_id = 5").count() == 2
    assert packing.pack(odd(spark).limit(0)).count() == 0


# --- 4 URLs


def test_urls(spark):
    rules = [("com", "/", "allow"), ("example.com", "/en/", "block"), ("www.example.com", "/en/", "allow"), ("net", "/es/", "block")]
    given = [None, "", "no scheme.com/en/", "http://A.Example.COM/en/x?q", "https://www.example.com/en/", "http://x.www.example.com/en/#f", "ftp://badexample.com/en/", "http://n.net/es/", "http://n.net/es", "http://net/es/?", "http://a.b://com/", "http://com", "http://É.com/"]
    pages = spark.createDataFrame([(i, u, "allow", "x") for i, u in enumerate(given + given[:4])], "page_id long, url string, verdict string, host string")
    listed = spark.createDataFrame(rules, "host string, path string, verdict string")

    def brute(u):
        host = path = ""
        if u and "://" in u:
            rest = u.split("://", 1)[1]
            host = re.match(r"[^/?#]*", rest)[0]
            path = re.match(r"[^?#]*", rest[len(host) :])[0]
        host = "".join(c.lower() if c.isascii() else c for c in host)
        fit = [(len(h + p), h + p, v) for h, p, v in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
        return host, path, max(fit)[1] if fit else None, max(fit)[2] if fit else "block"

    got = {r["page_id"]: tuple(r)[1:] for r in urls.judge(pages, listed, default="block").collect()}
    assert got == {i: brute(u) for i, u in enumerate(given + given[:4])}
    assert {r["verdict"] for r in urls.judge(pages, listed.limit(0)).collect()} == {"allow"} and urls.judge(pages.limit(0), listed).count() == 0


def test_bloom_filter_has_no_false_negatives(spark):
    keys = spark.range(5000).select(F.concat(F.lit("k"), "id").alias("key"))
    asked = spark.range(20000).select(F.concat(F.lit("k"), "id").alias("key"))
    hits = {r["key"] for r in urls.may_hold(asked, keys, 5000).collect()}
    assert {f"k{i}" for i in range(5000)} <= hits and len(hits) < 5000 + 600


# --- 5 suffix-array dedup


def _repeated(pieces, span):
    seen, out, base = set(), [], 0
    for s in pieces:
        for p in range(len(s) - span + 1):
            w = s[p : p + span]
            if w in seen:
                out.append(base + p)
            seen.add(w)
        base += len(s) + 1
    return out


@pytest.mark.parametrize("memory", [64, 3000, 32 << 20])
def test_induced_sorting_against_a_set(memory):
    """64: all queues and arrays are on disk."""
    rng = np.random.default_rng(1)
    for trial in range(60):
        span, letters = int(rng.integers(1, 12)), int(rng.integers(1, 6))
        pieces = [bytes(rng.integers(0, letters, rng.integers(0, 40)).astype(np.uint8)) for _ in range(rng.integers(1, 8))]
        pieces += [pieces[0] * 3] * (trial % 3 == 0)
        text = np.concatenate([*(np.concatenate([np.frombuffer(s, np.uint8) + 2, np.ones(1, np.uint8)]) for s in pieces), np.zeros(1 + induced.PADDING, np.uint8)])
        valid = np.concatenate([*(np.arange(len(s) + 1) <= len(s) - span for s in pieces), [False]])
        found = induced.suffix_groups(text, len(text) - induced.PADDING, span, lambda at, valid=valid: valid[at], memory)
        assert sorted(np.concatenate([np.zeros(0, np.int64), *found]).tolist()) == sorted(_repeated(pieces, span))


def _cut(rows, span=100):
    seen, out = set(), {}
    for i, t in sorted(rows):
        b = t.encode()
        gone = bytearray(len(b))
        for p in range(len(b) - span + 1):
            if b[p : p + span] in seen:
                gone[p : p + span] = b"\1" * span
            seen.add(b[p : p + span])
        kept = bytes(c for c, g in zip(b, gone, strict=True) if not g)
        out[i] = len(b), sum(gone), len([x for x in bytes(gone).split(b"\0") if x]), hashlib.sha256(kept).hexdigest()
    return out


@pytest.mark.parametrize("memory", [512, induced.IN_MEMORY])
def test_suffix_dedup_against_brute_force(spark, texts, memory):
    """512: less than any shard, whose text, seeds and queues are then files."""
    got = {r["doc_id"]: tuple(r)[1:] for r in suffixes.report(frame(spark, texts), memory=memory).collect()}
    assert got == _cut(texts) and sum(v[1] for v in got.values()) > 1000


@pytest.mark.parametrize(("hot", "wide"), [(0, 0), (2, 64), (2048, 2), (2048, 0)])
def test_suffix_dedup_with_split_anchors(spark, monkeypatch, texts, hot, wide):
    monkeypatch.setattr(suffixes, "HOT", hot)
    monkeypatch.setattr(suffixes, "WIDE", wide)
    line = "one line of seventy bytes that a great many documents hold in common"
    rows = [(5 + i * 7919 % 640 * 10, f"{'abcdefgh'[i % 8] * (i % 5)} {line} {i * i} {'tail' * (i % 9)}. {line * 2} {i % 3} {'x' * 90}{i % 4}") for i in range(60)]
    got = {r["doc_id"]: tuple(r)[1:] for r in suffixes.report(frame(spark, texts + rows)).collect()}
    assert got == _cut(texts + rows) and sum(v[1] for v in got.values()) > 10_000


@pytest.mark.parametrize("hot", [0, 2048])
def test_suffix_dedup_of_repeated_rows(spark, monkeypatch, texts, hot):
    monkeypatch.setattr(suffixes, "HOT", hot)
    rows = suffixes.report(frame(spark, texts + texts[::2] + texts[:9])).collect()
    assert len(rows) == len(texts) + len(texts[::2]) + 9
    want = _cut(texts)
    assert all(tuple(r)[1:] == want[r["doc_id"]] for r in rows)


@pytest.mark.parametrize("hot", [0, 2048])
@pytest.mark.parametrize("same", [None, 7])
def test_suffix_dedup_of_different_texts_under_one_id(spark, monkeypatch, texts, hot, same):
    monkeypatch.setattr(suffixes, "HOT", hot)
    docs = frame(spark, [(same, t) for _, t in texts])
    order = [r["text"] for r in docs.select("text").distinct().orderBy(F.xxhash64("text")).collect()]
    want = sorted(_cut(list(enumerate(order)))[order.index(t)] for _, t in texts)
    assert sorted(tuple(r)[1:] for r in suffixes.report(docs).collect()) == want


def test_suffix_dedup_of_odd_rows(spark):
    got = {r["doc_id"]: r for r in suffixes.report(odd(spark)).collect()}
    assert got[1]["n_bytes"] == 0 and got[1]["kept_sha256"] == hashlib.sha256(b"").hexdigest() and got[7]["n_removed"] > 100_000
    out = suffixes.clean(odd(spark))
    assert out.columns == odd(spark).columns and out.count() == 10 and out.where("doc_id = 1 and text is null").count() == 1
    assert suffixes.report(odd(spark).limit(0)).count() == 0
    assert suffixes.kept_text("aé日b".encode(), [{"lo": 2, "hi": 2}], 3) == "aé".encode() + "日b".encode()


# --- 6 sharding


def test_extendible_shards(spark, texts):
    limit = 2500
    rows = sharding.shard(frame(spark, texts), limit).toPandas()
    assert len(rows) == len(texts)
    total = rows.groupby("shard")["n_bytes"].sum()
    assert (total == rows.groupby("shard")["shard_bytes"].first()).all() and (total <= limit).all() and len(total) > 5
    names = sorted(total.index)
    assert not any(b.startswith(a) for a, b in itertools.pairwise(names))  # no shard lies inside another
    bits = {i: bin(int(hashlib.sha1(f"shard|{i}".encode()).hexdigest()[:15], 16))[2:].zfill(60) for i, _ in texts}
    assert all(bits[r["doc_id"]].startswith(r["shard"]) and len(r["shard"]) == r["depth"] for _, r in rows.iterrows())
    by = {i: len(t.encode()) for i, t in texts}
    for s in names:  # its parent was too large
        assert not s or sum(by[i] for i in by if bits[i].startswith(s[:-1])) > limit


def test_shards_of_odd_rows(spark):
    rows = sharding.shard(odd(spark), 1000).collect()
    assert len(rows) == 10 and {r["doc_id"] for r in rows if r["oversized"]} == {6, 7}
    assert sharding.shard(odd(spark).limit(0)).count() == 0


# --- 7 fingerprints


def test_extensions_by_binary_search():
    rng = random.Random(2)
    for _ in range(200):
        a, b = ("".join(rng.choice("ab") for _ in range(rng.randint(0, 40))) for _ in range(2))
        i, j = rng.randint(0, len(a)), rng.randint(0, len(b))
        n = 0
        while i + n < len(a) and j + n < len(b) and a[i + n] == b[j + n]:
            n += 1
        assert fingerprints.Prefixes(fingerprints.points(a)).extension(i, fingerprints.Prefixes(fingerprints.points(b)), j) == n


def test_fingerprints_against_brute_force(spark, texts):
    rows = {r["doc_id"]: r for r in fingerprints.compare(frame(spark, texts)).collect()}
    order = sorted(texts)
    for k, (i, t) in enumerate(order):
        after = order[(k + 1) % len(order)][1]
        edited = t[: len(t) - len(t) // 4] + after[: len(t) // 4]
        r = rows[i]
        assert r["n_chars"] == len(t) and r["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        assert r["fingerprint"] == fingerprints.fingerprint(fingerprints.points(t)) and r["edited_fingerprint"] == fingerprints.fingerprint(fingerprints.points(edited))
        of = lambda x: fingerprints.fingerprint(fingerprints.points(x))
        assert r["near_edited"] == fingerprints.likeness(of(t), of(edited)) and r["near_next"] == fingerprints.likeness(of(t), of(after))
        assert 0 <= r["near_next"] <= 1 and (not t or r["near_edited"] >= 0.6 or len(t) < 8)
        assert r["near_edited"] >= r["near_next"] or r["near_next"] == 1
    assert len({r["fingerprint"] for r in rows.values()}) == len({t for _, t in texts})


def test_successors_over_many_buckets(spark):
    rows = [(i * i % 1009, f"text {i}") for i in range(504)]
    ids = sorted({i for i, _ in rows})
    docs = spark.createDataFrame([(i, f"t{i}") for i in ids], "doc_id long, text string").repartition(4)
    placed = fingerprints.with_successors(docs, docs_per_bucket=20).toPandas()
    assert placed["bucket"].nunique() > 10
    after = {}
    for _, g in placed.groupby("bucket"):
        g = g.sort_values(["guest", "doc_id"])
        assert g["guest"].sum() == 1
        after |= dict(itertools.pairwise(g["doc_id"].tolist()))
    assert after == dict(zip(ids, [*ids[1:], ids[0]], strict=True))


def test_successors_where_one_id_holds_a_third(spark):
    rows = [(None, f"null {i}") for i in range(200)] + [(2**62 + i, f"far {i}") for i in range(150)] + [(i - 70, f"text {i}") for i in range(150)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    placed = fingerprints.with_successors(docs, docs_per_bucket=20).withColumn("t", F.xxhash64("text")).toPandas()
    own = placed[placed["guest"] == 0].sort_values(["bucket", "doc_id", "t"], na_position="first")
    least = -(2**63)
    want = docs.orderBy(F.col("doc_id").asc_nulls_first(), F.xxhash64("text")).toPandas()["text"].tolist()
    got = docs.sparkSession.createDataFrame([(int(r["bucket"]), r["text"]) for _, r in own.iterrows()], "bucket long, text string").join(docs, "text").orderBy("bucket", F.coalesce("doc_id", F.lit(least)), F.xxhash64("text")).toPandas()
    assert got["text"].tolist() == want and placed[placed["guest"] == 0].groupby("bucket").size().max() < 80
    heads = got.groupby("bucket")["text"].first().tolist()
    guests = placed[placed["guest"] == 1].sort_values("bucket")["text"].tolist()
    assert guests == [*heads[1:], heads[0]]


def test_likeness_against_brute_force():
    """Common prefix and suffix over the longer length, within a step of the grid."""
    rng = random.Random(11)
    for _ in range(300):
        a = "".join(rng.choice("abé") for _ in range(rng.randint(0, 200)))
        cut = rng.randint(0, len(a))
        b = rng.choice([a, a[:cut] + "zzz" + a[cut:], a[cut:], a[:cut], a[:cut] + "q" + a[cut + 1 :], "other"])
        got = fingerprints.likeness(*(fingerprints.fingerprint(fingerprints.points(x)) for x in (a, b)))
        if a == b:
            assert got == 1
            continue
        n = min(len(a), len(b))
        ahead = next((i for i in range(n) if a[i] != b[i]), n)
        behind = next((i for i in range(n) if a[-1 - i] != b[-1 - i]), n)
        grid = lambda x: max([g for g in fingerprints.grid(max(1, n)) if g <= x], default=0)
        assert got == min(n, grid(ahead) + grid(behind)) / max(len(a), len(b))


def test_fingerprints_of_odd_rows(spark):
    rows = fingerprints.compare(odd(spark)).collect()
    assert len(rows) == 10 and {r["n_chars"] for r in rows if r["doc_id"] in (1, 2)} == {0}
    one = fingerprints.compare(odd(spark).where("doc_id = 4")).first()
    assert one["near_next"] == 1
    assert fingerprints.compare(odd(spark).limit(0)).count() == 0


# --- 8 licences


def test_licences_against_brute_force(spark):
    given = [
        "Licensed under the Apache License, Version 2.0 (the \"License\")", "MIT License mit license; MIT-License", "GNU General Public License v3 or later", "cc-by-sa 4.0 and CC BY 3.0",
        "nothing here", None, "", "mitlicense apache  license", "CC\nBY", "see LGPL 2.1 and the gnu lesser general public license version 3", "É cc by ñ apache_license",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software", "SPDX-License-Identifier: Apache-2.0",
    ]
    docs = frame(spark, list(enumerate(given)))
    rows = {r["doc_id"]: r for r in licenses.scan(docs).collect()}
    for i, t in enumerate(given):
        low = "".join(c.lower() if c.isascii() else c for c in t or "")
        w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low)
        hits = [(k, label) for phrase, label in licenses.BASE for k in range(len(w)) if w[k : k + len(phrase.split())] == phrase.split()]
        r = rows[i]
        assert (r["n_words"], r["n_base"]) == (len(w), len(hits)), (t, r)
        assert r["first_word"] == min((k for k, _ in hits), default=None) and r["last_word"] == max((k for k, _ in hits), default=None)
        assert r["base_labels"] == ",".join(sorted({x for _, x in hits})) and set(filter(None, r["base_labels"].split(","))) <= set(r["labels"].split(","))
        assert 0 <= r["score"] <= 1
    labels = {i: set(r["labels"].split(",")) for i, r in rows.items()}
    assert "apache-2.0" in labels[0] and "gpl-3.0-or-later" in labels[2] and "gpl-3.0" not in labels[2]
    assert labels[3] == {"cc-by", "cc-by-sa-4.0", "cc-by-3.0"} and {"lgpl-2.1", "lgpl-3.0"} <= labels[9] and labels[11] == {"mit"} and "spdx:apache-2-0" in labels[12]
    assert len(licenses.rules()) > 200
    assert licenses.scan(docs.limit(0)).count() == 0 and licenses.scan(odd(spark)).count() == 10


def _detections(text, rules):
    """(surviving detections as (label, confidence)) by Python's own expressions: all rules, then suppression."""
    low = "".join(c.lower() if c.isascii() else c for c in text or "")
    norm = " " + " ".join(re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low)) + " "
    found = []
    for rank, (label, keyword, regex, sure) in enumerate(rules):
        if f" {keyword}" in norm:
            for m in re.finditer(f"(?<= )(?:{regex})(?= )", norm):
                s = norm[: m.start()].count(" ") - 1
                found.append((s, -(s + m[0].count(" ") + 1), rank, label, sure))
    kept = []
    for s, e, rank, label, sure in sorted(found):
        if not any(a <= s and b >= -e and r <= rank for a, b, r, *_ in kept):
            kept.append((s, -e, rank, label, sure))
    return kept


def test_licence_labels_against_brute_force(spark):
    rng = random.Random(6)
    rules = licenses.rules()
    pool = [re.sub(r"\(\?:([^|()]*)[^()]*\)\??|\[sc\]|\\S\+ |\?|\{.*?\}", lambda m: m[1] or ("s" if m[0] == "[sc]" else ""), r) for *_, r, _ in rules]
    pool += ["gnu general public license", "Apache License", "version 2.0", "or later", "CC-BY", "4.0", "MIT License", "lorem", "ipsum", "é", "license", "(c)", "gpl v3", "cc by nc sa 4 0"]
    given = [" ".join(rng.choice(pool) for _ in range(rng.randint(1, 30))) for _ in range(150)]
    rows = {r["doc_id"]: r for r in licenses.scan(frame(spark, list(enumerate(given)))).collect()}
    hits = 0
    for i, t in enumerate(given):
        kept = _detections(t, rules)
        base = set(filter(None, rows[i]["base_labels"].split(",")))
        assert set(filter(None, rows[i]["labels"].split(","))) == base | {k[3] for k in kept} and rows[i]["n_hits"] == len(kept), t
        assert rows[i]["score"] == max([0.5 * bool(base), *(k[4] for k in kept)])
        hits += len(kept)
    assert hits > 500


def test_a_text_with_very_many_licence_phrases(spark):
    n = 100_000
    row = licenses.scan(frame(spark, [(1, "MIT License, " * n + "apache license")])).first()
    assert (row["n_words"], row["n_base"], row["first_word"], row["last_word"], row["labels"]) == (2 * n + 2, n + 1, 0, 2 * n, "apache,mit")


def test_every_licence_rule_passes_the_gate(spark):
    for label, keyword, regex, _ in licenses.rules():
        needed = re.sub(r"\(\?:[^()]*\)\?", "", regex)
        assert any(a in x for a in [*licenses.ANCHORS, "cc by"] for x in (keyword, needed)), label
    got = licenses.scan(frame(spark, [(1, "Under Zero Clause BSD."), (2, "zero clauses")])).collect()
    assert {r["doc_id"]: r["labels"] for r in got} == {1: "0bsd", 2: ""}


def test_contained_detections_are_suppressed(spark):
    rules = [("long", "a", "a b c", 1.0), ("inner", "b", "b", 0.5), ("next", "c", "c d", 0.7)]
    got = licenses.scan(frame(spark, [(1, "a b c d"), (2, "x b a b c")]), given=rules).collect()
    assert {r["doc_id"]: (r["labels"], r["n_hits"]) for r in got} == {1: ("long,next", 2), 2: ("inner,long", 2)}


# --- 9 SimHash


def _classes(rows, k=3, radius=3):
    fp = {}
    for i, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if c.isascii() else c for c in t or ""))
        sh = [" ".join(w[a : a + k]) for a in range(len(w) - k + 1)] if len(w) >= k else [" ".join(w)] if w else []
        h = [xxhash.xxh64_intdigest(s.encode(), seed=42) for s in sh]
        fp[i] = sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)) if h else 0
    root = {i: i for i in fp}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, j in itertools.combinations(sorted(fp), 2):
        if (fp[i] ^ fp[j]).bit_count() <= radius:
            a, b = sorted((find(i), find(j)))
            root[b] = a
    return {i: (f"{fp[i]:016x}", find(i)) for i in fp}


def test_simhash_against_brute_force(spark, texts):
    got = {r["doc_id"]: tuple(r)[1:] for r in simhash.classes(frame(spark, texts)).collect()}
    assert got == _classes(texts)


@pytest.mark.parametrize("block", [2, 6])
def test_simhash_with_heavy_keys(spark, monkeypatch, block):
    """Keys that very many rows share get narrower ones, and then blocks; no link is lost."""
    monkeypatch.setattr(simhash, "BLOCK", block)
    rng = random.Random(8)
    fps = set()
    for base in (0, 0xFFFF << 48, rng.getrandbits(64)):
        for _ in range(60):
            fp = base
            for b in rng.sample(range(64), rng.randint(0, 5)):
                fp ^= 1 << b
            fps.add(fp)
    signed = {x - 2**64 if x >= 2**63 else x: x for x in fps}
    distinct = spark.createDataFrame([(x,) for x in signed], "fp long")
    root = {x: x for x in signed}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for x, y in itertools.combinations(sorted(signed), 2):
        if (signed[x] ^ signed[y]).bit_count() <= 3:
            a, b = sorted((find(x), find(y)))
            root[b] = a
    got = {r["node"]: r["root"] for r in components.components(simhash.links(distinct, 10**6)).collect()}
    assert {x: got.get(x, x) for x in signed} == {x: find(x) for x in signed} and len(set(got.values())) > 1


def test_every_plan_finds_every_link():
    rng = np.random.default_rng(3)
    base = rng.integers(0, 2**63, 300, dtype=np.uint64)
    flips = base.copy()
    for i in range(300):
        for b in rng.choice(64, rng.integers(0, 4), replace=False):
            flips[i] ^= np.uint64(1 << int(b))
    for n in (1000, 10**7, 10**10, 10**13):
        parts = simhash.plan(base, n)
        assert sum(t for _, t in parts) + sum(0 for _ in parts) >= 3 - 4 + 1
        hit = np.zeros(300, bool)
        for a, b in zip(simhash.keys_of(base, parts), simhash.keys_of(flips, parts), strict=True):
            hit |= a == b
        assert hit.all()


def test_large_groups_meet_in_blocks(spark, monkeypatch):
    monkeypatch.setattr(simhash, "BLOCK", 8)
    rng = random.Random(1)
    fps = sorted({(0xABCD << 48) | sum(1 << b for b in rng.sample(range(40), 2)) for _ in range(60)})
    node = spark.createDataFrame([(x - 2**63 if x >= 2**63 else x,) for x in fps], "fp long")
    node = node.select(F.col("fp").alias("node"), "fp", F.lit(1).cast("long").alias("key"))
    got = components.components(simhash.connect(node, ["fp"], 4)).select("root").distinct().count()
    assert got == 1


def test_components_of_a_chain_and_a_star(spark):
    links = [(i, i + 1) for i in range(100)] + [(1000, 1001 + i) for i in range(50)] + [(5, 5), (None, 3)]
    got = {r["node"]: r["root"] for r in components.components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert got == {i: 0 for i in range(101)} | {1000 + i: 1000 for i in range(51)}
    assert components.components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_simhash_of_odd_rows(spark):
    rows = simhash.classes(odd(spark)).collect()
    assert len(rows) == 10 and {r["component_id"] for r in rows if r["doc_id"] in (1, 2, 3)} == {1}
    assert {r["fingerprint"] for r in rows if r["doc_id"] in (1, 2, 3)} == {"0" * 16}
    assert simhash.classes(odd(spark).limit(0)).count() == 0


# --- 10 neighbours


def _vectors(n, dim=16, seed=0):
    rng = np.random.default_rng(seed)
    centres = rng.standard_normal((20, dim))
    return [(i, (centres[i % 20] + 0.4 * rng.standard_normal(dim)).astype(np.float32).tolist()) for i in range(n)]


def _nearest(rows, q, k=10):
    x = np.array([v for _, v in rows], float)
    ids = np.array([i for i, _ in rows])
    d = np.sqrt(((x - x[ids == q][0]) ** 2).sum(axis=1))
    o = [j for j in np.lexsort((ids, d)) if ids[j] != q][:k]
    return [(int(ids[j]), float(d[j])) for j in o]


def _recall(got, rows):
    want = {q: {i for i, _ in _nearest(rows, q)} for q in got["query_id"].unique()}
    return np.mean([len(set(g["vec_id"]) & want[q]) / max(1, len(want[q])) for q, g in got.groupby("query_id")])


def test_multiprobe_recall(spark):
    rows = _vectors(4000)
    rows += [(10_000 + i, rows[0][1]) for i in range(300)]  # one very common vector
    t = spark.createDataFrame(rows, "vec_id long, embedding array<float>").repartition(4)
    got = ann.neighbours(t).toPandas()
    assert _recall(got, rows) >= 0.9 and set(got["query_id"]) == {i for i, _ in rows if i % 100 == 0}
    for q, g in got.groupby("query_id"):
        g = g.sort_values("rank")
        assert g["rank"].tolist() == list(range(1, 11)) and (np.diff(g["score"]) >= 0).all()
        x, own = {i: np.array(v, float) for i, v in rows}, q
        assert all(s == np.sqrt(((x[i] - x[own]) ** 2).sum()) for i, s in zip(g["vec_id"], g["score"], strict=True))
        if q == 0:
            assert g["vec_id"].tolist() == list(range(10_000, 10_010)) and (g["score"] == 0).all()


@pytest.mark.parametrize("n", [500, 2000])
def test_projections_are_used_at_every_size(spark, n):
    rows = _vectors(n, seed=n)
    t = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    data = ann.merged(t.select(F.col("vec_id").alias("id"), F.col("embedding").alias("vec")), 11)
    hashes, probes = ann.fit(data, t.where("vec_id % 100 = 0").select(F.col("vec_id").alias("id"), F.col("embedding").alias("vec")), n, 10)
    assert hashes.k >= 4 and probes <= ann.PROBES
    assert _recall(ann.neighbours(t).toPandas(), rows) >= 0.9


def test_large_buckets_and_ties(spark, monkeypatch):
    """A bucket in parts; equal distances in different buckets and parts go by id."""
    monkeypatch.setattr(ann, "BLOCK", 3)
    rows = [(i, [float(i // 40), 1.0]) for i in range(400)] + [(1000 + i, [-1.0 - i, 1.0]) for i in range(30)]
    got = ann.neighbours(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).toPandas()
    for q in (0, 100, 200, 300, 1000):
        g = got[got["query_id"] == q].sort_values("rank")
        assert list(zip(g["vec_id"], g["score"], strict=True)) == _nearest(rows, q)


def test_neighbours_of_odd_rows(spark):
    rows = _vectors(300)
    bad = [(400, None), (500, [0.0] * 16), (600, [None, *[1.0] * 15]), (700, [float("nan"), *[1.0] * 15]), (None, [1.0] * 16), (900, [1.0, 2.0]), (901, [1.0, 2.5]), (300, rows[0][1]), (300, rows[0][1])]
    t = spark.createDataFrame(rows + bad, "vec_id long, embedding array<float>")
    got = ann.neighbours(t).toPandas()
    assert set(got["query_id"]) == {0, 100, 200, 300, 900}
    for q in (100, 200):
        g = got[got["query_id"] == q].sort_values("rank")
        assert list(zip(g["vec_id"], g["score"], strict=True)) == _nearest([*rows, (300, rows[0][1])], q)
    assert got[got["query_id"] == 900]["vec_id"].tolist() == [901]
    assert ann.neighbours(t.limit(0)).count() == 0
    alone = spark.createDataFrame([(0, [1.0, 2.0])], "vec_id long, embedding array<float>")
    assert ann.neighbours(alone).count() == 0


# --- the pipeline


def test_probe_order_is_by_cost():
    frac = np.array([0.1, 0.5, 0.8])
    cost = [sum(frac[i] ** 2 if d < 0 else (1 - frac[i]) ** 2 for i, d in m) for m in ann.probe_order(frac, 27)]
    assert len(cost) == 27 and cost == sorted(cost)


def test_near_dedup_keeps_one_of_each(spark, texts):
    rng = random.Random(9)
    base = [" ".join(f"v{rng.randrange(4000)}" for _ in range(150)) for _ in range(30)]
    rows = [(i, t) for i, t in enumerate(base)]
    for i, t in enumerate(base[:20]):
        w = t.split()
        w[rng.randrange(150)] = "other"
        rows += [(100 + i, " ".join(w)), (200 + i, t)]
    stay = {r["doc_id"] for r in neardup.survivors(frame(spark, rows)).collect()}
    assert {i for i in range(30)} <= stay and not any(i >= 200 for i in stay) and len([i for i in stay if i >= 100]) <= 2
    out = neardup.survivors(odd(spark))
    assert out.columns == odd(spark).columns
    assert {r["doc_id"] for r in out.collect()} == {None, 1, 4, 6, 8} and out.count() == 5
    assert neardup.survivors(odd(spark).limit(0)).count() == 0


def test_near_dedup_decides_by_the_exact_similarity(spark):
    rng = random.Random(12)
    rows = []
    for i in range(60):  # the last m of 100 words differ: (96 - m) / (96 + m) of the shingles are common
        w = [f"v{rng.randrange(10**6)}" for _ in range(100)]
        m = 10 if i % 2 else 13
        rows += [(i, " ".join(w)), (100 + i, " ".join(w[: 100 - m] + [f"o{rng.randrange(10**6)}" for _ in range(m)]))]
    stay = {r["doc_id"] for r in neardup.survivors(frame(spark, rows)).collect()}
    assert set(range(60)) <= stay and {100 + i for i in range(0, 60, 2)} <= stay  # 0.76
    assert len([i for i in range(1, 60, 2) if 100 + i in stay]) <= 3  # 0.81


def test_near_dedup_of_a_large_group_connects_all_of_it(spark, monkeypatch):
    monkeypatch.setattr(simhash, "BLOCK", 40)
    rng = random.Random(13)
    base = [f"v{i}" for i in range(200)]
    rows = [(0, " ".join(base))]
    for i in range(1, 120):
        w = list(base)
        w[rng.randrange(200)] = f"o{i}"
        rows.append((i, " ".join(w)))
    assert [r["doc_id"] for r in neardup.survivors(frame(spark, rows)).collect()] == [0]


def _exact_groups(rows):
    """Groups by all pairs of shingle sets at 0.8 or more."""
    sets = {i: set(neardup.shingles(t.encode()).tolist()) for i, t in rows}
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, j in itertools.combinations(sorted(sets), 2):
        if 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j]):
            a, b = sorted((find(i), find(j)))
            root[b] = a
    return {i: find(i) for i in sets}


@pytest.mark.parametrize("limit", [200, neardup.SETS])
def test_near_dedup_of_a_large_group_below_the_similarity(spark, monkeypatch, limit):
    """Copies of one text, each with a word changed: those changed at one place are similar enough, the others aren't quite.
    What meets grows with the rows, not with the pairs."""
    monkeypatch.setattr(neardup, "SETS", limit)
    rng = random.Random(15)
    base = [f"v{i}" for i in range(88)]
    rows = []
    for i in range(150):
        w = list(base)
        w[6 * rng.randrange(1, 14)] = f"o{i}"
        rows.append((i, " ".join(w)))
    want = _exact_groups(rows)
    docs = frame(spark, rows)
    prints = neardup.written(neardup.fingerprints(docs), "t-prints")
    distinct = neardup.written(prints.groupBy("node").agg(*[F.min(c).alias(c) for c in ("size", "t0", *neardup.WORDS)]), "t-distinct")
    chosen = neardup.parts(distinct.count(), np.ascontiguousarray(distinct.select(*neardup.WORDS).toPandas().to_numpy(np.int64)).view(np.uint64))
    masks = np.array([np.packbits(np.isin(np.arange(neardup.BITS), p), bitorder="little").view(np.uint64) for p in chosen])
    members = neardup.candidates(distinct.withColumn("group", F.col("node")), chosen, neardup._unsettled(masks))
    assert 150 <= members.count() <= 150 * len(chosen)
    got = {r["doc"]: r["root"] for r in neardup.classes(docs).collect()}
    pairs = lambda c: {(i, j) for i, j in itertools.combinations(sorted(c), 2) if c[i] == c[j]}
    assert pairs(got) <= pairs(want) and len(pairs(got)) >= 0.95 * len(pairs(want)) > 50


def _prints(n: int, copies: int = 1, seed: int = 21) -> np.ndarray:
    """Random wide fingerprints, the first bits of which are copies of bit 0."""
    bits = np.random.default_rng(seed).integers(0, 2, (n, neardup.BITS), dtype=np.uint8)
    bits[:, :copies] = bits[:, :1]
    return np.packbits(bits, axis=1, bitorder="little").view(np.uint64)


def test_near_dedup_gives_parts_that_tell_nothing_no_keys():
    """Bits that are copies of each other come together, and the thresholds leave their parts out."""
    base = _prints(1500, copies=64)
    bits = np.unpackbits(base.view(np.uint8), axis=1, bitorder="little")
    for key in neardup.parts(200_000, base):
        assert len(np.unique(bits[:, key], axis=0)) > 64


@pytest.mark.parametrize(("weight", "most"), [(0.05, 64), (20, 1)])  # the second needs thresholds of 1 and more
def test_near_dedup_groupings_find_all_pairs_within_their_radius(monkeypatch, weight, most):
    monkeypatch.setattr(neardup, "WEIGHT", weight)
    monkeypatch.setattr(neardup, "GROUPINGS", most)
    n, base, rng = 60_000, _prints(1500), np.random.default_rng(22)
    groupings = neardup.plan(n, base)
    assert max(t for g in groupings for _, t in g) >= (most == 1)
    assert sum(math.comb(len(p), t) for g in groupings for p, t in g if t >= 0) == len(keys := neardup.parts(n, base))
    for g in groupings:
        assert sorted(b for p, _ in g for b in p) == list(range(neardup.BITS))
        radius = sum(t + 1 for _, t in g) - 1
        for _ in range(300):
            flips = set(rng.choice(neardup.BITS, radius, replace=False).tolist())
            assert any(len(flips & set(p)) <= t for p, t in g)
    apart = rng.random((3000, neardup.BITS)) < neardup.SHARE
    met = np.array([~apart[:, k].any(axis=1) for k in keys]).any(axis=0)
    assert met.mean() >= neardup.RECALL - 0.01


def test_near_dedup_by_keys_that_leave_bits_out(spark, monkeypatch):
    monkeypatch.setattr(neardup, "WEIGHT", 2000)
    monkeypatch.setattr(neardup, "GROUPINGS", 1)
    rng = random.Random(23)
    rows = []
    for i in range(40):
        w = [f"v{rng.randrange(10**6)}" for _ in range(100)]
        rows += [(i, " ".join(w)), (100 + i, " ".join(w[: 100 - 6 - i % 8] + [f"o{rng.randrange(10**6)}" for _ in range(6 + i % 8)]))]
    docs = frame(spark, rows)
    chosen = neardup.plan(len(rows), np.ascontiguousarray(neardup.fingerprints(docs).select(*neardup.WORDS).toPandas().to_numpy(np.int64)).view(np.uint64))
    assert max(t for g in chosen for _, t in g) >= 1
    got, want = {r["doc"]: r["root"] for r in neardup.classes(docs).collect()}, _exact_groups(rows)
    pairs = lambda c: {(i, j) for i, j in itertools.combinations(sorted(c), 2) if c[i] == c[j]}
    assert pairs(got) <= pairs(want) and len(pairs(got)) >= 0.95 * len(pairs(want)) > 20


def test_near_dedup_keeps_different_texts_under_one_id(spark):
    rng = random.Random(14)
    rows = [(None if i % 3 else 5, " ".join(f"v{rng.randrange(10**6)}" for _ in range(60))) for i in range(30)]
    stay = neardup.survivors(frame(spark, [*rows, rows[4], (99, rows[4][1]), (5, rows[4][1] + " end")])).collect()
    assert sorted(r["text"] for r in stay) == sorted(t for _, t in rows)


def _on_disk(spark):
    """Names of the shuffle files that there are."""
    found = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles().mkString("\n")
    return {f.rsplit("/", 1)[-1] for f in found.split("\n") if "/shuffle_" in f}


def test_written_tables_leave_no_shuffle_files(spark):
    before = _on_disk(spark)
    setting = spark.conf.get(common.FREED, None)
    out = common.written(spark.range(5000).repartition(4, "id"), "t-freed")
    for _ in range(50):  # files go in the background
        if _on_disk(spark) <= before:
            break
        time.sleep(0.1)
    assert _on_disk(spark) <= before and out.count() == 5000 and spark.conf.get(common.FREED, None) == setting


def _near_rows():
    rng = random.Random(31)
    rows = [(i, " ".join(f"v{rng.randrange(10**6)}" for _ in range(100))) for i in range(200)]
    for i in range(8):
        w = rows[i][1].split()
        w[10 * i + 5] = "other"
        rows.append((1000 + i, " ".join(w)))
    return rows


def test_near_dedup_meets_in_turns_and_looks_twice_only_at_rows_with_candidates(spark, monkeypatch):
    docs, seen, whole = frame(spark, _near_rows()), [], neardup.candidates
    want = {(r["doc"], r["root"]) for r in neardup.classes(docs).collect()}
    monkeypatch.setattr(neardup, "AT_ONCE", 5)
    monkeypatch.setattr(neardup, "candidates", lambda grouped, *more: seen.append(grouped.count()) or whole(grouped, *more))
    turns, into = [], neardup.written
    monkeypatch.setattr(neardup, "written", lambda df, name, **how: turns.append(name) or into(df, name, **how))
    assert {(r["doc"], r["root"]) for r in neardup.classes(docs).collect()} == want
    assert len({r for _, r in want}) == 200 and seen[0] == 208 and 16 <= seen[1] < 100 and turns.count("wide-turn") >= 4


def test_near_dedup_deletes_its_own_tables(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(common, "shared_dir", lambda _: f"file://{tmp_path}")
    out = neardup.survivors(frame(spark, _near_rows()))
    left = {p.name.rsplit("-", 1)[0] for p in tmp_path.iterdir() if not p.name.startswith(".")}
    assert left == {"wide-classes", "wide-firsts", "wide-gone"} and out.count() == 200


def test_mix_stores_no_texts(spark, monkeypatch):
    stored, into = [], mixing.written
    monkeypatch.setattr(mixing, "written", lambda df, name: stored.append(df.columns) or into(df, name))
    docs = frame(spark, [(i, f"word{i} " * (1 + i % 7), "ab"[i % 2]) for i in range(40)])
    rows = mixing.mixed(docs, block_words=4).collect()
    assert rows and {(r["doc_id"], r["text"]) for r in rows} <= {(r["doc_id"], r["text"]) for r in docs.collect()}
    assert stored == [["doc_id", "source", "size", "h"]]


def test_pipeline_stages(spark, texts, tmp_path):
    rows = _graded(300, 3)
    frame(spark, [(i, t) for i, t, _ in rows] + [(1000, rows[2][1]), (1001, rows[2][1])]).select("doc_id", "text", "lang", "source", "n_chars").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(i, int(g > 0), int(g == 1)) for i, _, g in rows], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    cols, kept = docs.columns, {}
    for name, stage in corpus_pipeline.STAGES:
        docs = corpus_pipeline.written(stage(spark, docs, str(tmp_path)), name)
        kept[name] = docs.count()
        assert name == "pack" or docs.columns == cols
    good = {i for i, _, g in rows if g == 2}
    assert kept["quality"] >= 0.95 * len(good) and kept["near-dedup"] <= kept["quality"] - 2 + (rows[2][2] != 2) * 2 and kept["suffix-dedup"] == kept["near-dedup"]
    assert [s for s, _ in corpus_pipeline.STAGES] == ["quality", "near-dedup", "suffix-dedup", "mix", "pack"]


def test_every_operator_is_registered():
    names = list(queries.queries())
    assert [n for k in range(1, 11) for n in names if n.startswith(f"op{k}_")] and len(names) == 10
    assert set(queries.oracle_sql()) <= set(names)
    assert isinstance(pd.DataFrame(), pd.DataFrame)
