"""Importance resampling against a plain version, and the sampling itself."""

import math
import re
from collections import Counter

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from planpress.llm import quality

M = (1 << 64) - 1


def ngrams(text, bits=18):
    """Counter of buckets, one token and pair at a time."""

    def mixed(h):
        return (h * 0xFF51AFD7ED558CCD & M) >> (64 - bits)

    out, last = Counter(), None
    for token in (text or "").encode().split():
        if token.isalpha() and token.islower():
            word, shape = token, b"a"
        else:
            word = bytes(b + 32 if 65 <= b <= 90 else b for b in token if b >= 128 or chr(b).isalnum())
            shape = "".join("A" if 65 <= b <= 90 else "a" if 97 <= b <= 122 or b >= 128 else "0" if 48 <= b <= 57 else chr(b) for b in token)
            shape = re.sub(r"(.)\1+", r"\1", shape, flags=re.S).encode("latin-1") if len(token) < 64 else b"long"
        h = [xxhash.xxh64_intdigest(x, quality.SEED + k) for k, x in enumerate((token, word, word[:5], shape))]
        out.update(mixed(x) for x in h[1:])
        if last:
            pair = (last[1] * 0x9E3779B97F4A7C15 + h[1] * 0xC2B2AE3D27D4EB4F) & M
            form = (last[3] * 0x9E3779B97F4A7C15 + h[3] * 0xD6E8FEB86659FD93 + (last[0] == h[0]) * 0x94D049BB133111EB) & M
            out.update((mixed(pair ^ pair >> 29), mixed(form ^ form >> 31)))
        last = h
    return out


@pytest.fixture(scope="module")
def corpus(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{small}/labels.parquet")
    return docs, labels


def test_models_and_weights(corpus):
    docs, labels = corpus
    texts = {r.doc_id: r.text for r in docs.collect()}
    found = {d: ngrams(t) for d, t in texts.items()}
    good = {r.doc_id: r.quality == 1 and r.toxic == 0 for r in labels.collect()}
    members = {d for d, g in good.items() if g}
    raw, target = Counter(), Counter()
    for d, grams in found.items():
        raw.update(grams.keys())
        if d in members:
            target.update(grams.keys())
    judge, cut = quality.fit(docs, labels)
    assert {k: v for k, v in enumerate(judge.raw.tolist()) if v} == dict(raw)
    assert {k: v for k, v in enumerate(judge.target.tolist()) if v} == dict(target)
    (z,) = judge.z
    got = {r.doc_id: r for r in quality.weights(docs, judge).collect()}
    scores = []
    for d, grams in found.items():
        total = 0.0
        for g, times in grams.items():
            seen, expected = target[g] - (d in members), judge.share * (raw[g] - 1)
            if abs(expected - seen) / math.sqrt(expected + 1) > z:
                total += times * math.log((seen + 1) / (expected + 1))
        n = sum(grams.values())
        weight = (total - judge.drift[0] * n) / math.sqrt((n + 25) / quality.TYPICAL)
        assert got[d].n_features == n and got[d].log_weight == pytest.approx(weight, abs=1e-9)
        scores.append((weight, good.get(d)))
    tried = [(sum(g is True and w < c for w, g in scores) / len(members) + sum(g is False and w >= c for w, g in scores) / (len(good) - len(members))) for c in [cut, *(w for w, _ in scores)]]
    assert tried[0] == pytest.approx(min(tried))


def test_length_does_not_tell(spark):
    """Good text weighs about nothing, short or long; text that the target never has weighs against a document."""
    import random

    rnd = random.Random(6)
    words = [f"w{rnd.randrange(4000)}x" for _ in range(4000)]
    text = lambda n, bad: " ".join(rnd.choice(words) + ("!!" if bad and rnd.random() < 0.3 else "") for _ in range(n))
    rows = [(k, text(30 * 2 ** (k % 8), k % 4 == 3)) for k in range(600)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    labels = spark.createDataFrame([(k, int(k % 4 != 3), 0) for k in range(0, 600, 3)], "doc_id long, quality int, toxic int")
    kept = {r.doc_id for r in quality.kept(docs, labels).collect()}
    for size in range(8):
        mine = [k for k in range(600) if k % 8 == size]
        share = sum(k in kept for k in mine) / len(mine)
        assert share < 0.1 if size % 4 == 3 else share > 0.9


def test_both_kinds_of_evidence(spark):
    """What the target has too often speaks for a document, what it has too rarely against it."""
    common = " ".join(f"common{k}" for k in range(30))
    rows = [(k, common + (" praised praised" if k < 40 else " scorned scorned" if k < 80 else "")) for k in range(400)]
    labels = spark.createDataFrame([(k, int(k < 40 or k >= 80), 0) for k in range(0, 400, 2)], "doc_id long, quality int, toxic int")
    docs = spark.createDataFrame([*rows, (1000, common + " praised"), (1001, common), (1002, common + " scorned")], "doc_id long, text string")
    judge, _ = quality.fit(docs, labels)
    judge.z, judge.drift = (1.5,), (0.0,)
    # The target has every second document, but all that praise.
    judge.target[[g for g in ngrams("praised praised")]] = 40
    w = {r.doc_id: r.log_weight for r in quality.weights(docs, judge).collect()}
    assert w[1000] > w[1001] > w[1002]


def test_seeds_and_inclusion(spark):
    """Inclusion follows the weights: the chance of a key to be among the k largest, over many seeds."""
    weights = [0.0, 1.0, 2.0, 3.0]
    n, k = 8000, 1200
    base = spark.range(n).withColumns({"log_weight": F.col("id") % 4 * 1.0, "text": F.lit("")})
    times, samples = np.zeros(4), []
    for seed in range(4):
        kept = quality.top_k(base.withColumn("key", F.col("log_weight") + quality.gumbel(F.col("id"), F.col("text"), seed)), k).collect()
        assert len(kept) == k
        samples.append({r.id for r in kept})
        times += np.bincount([r.id % 4 for r in kept], minlength=4)
    assert samples[0] != samples[1]
    share = times / (4 * n / 4)
    assert all(np.diff(share) > 0)
    # Without replacement: 1 - exp(-t * weight) with one t for all.
    t = -np.log(1 - share) / np.exp(weights)
    assert t.max() < 1.4 * t.min()


def test_least_key(spark, monkeypatch):
    monkeypatch.setattr(quality, "EDGE", 10)
    rng = np.random.default_rng(1)
    keys = [*rng.normal(size=500).tolist(), *([0.25] * 300), 1e9, -1e9]
    df = spark.createDataFrame([(x,) for x in keys], "key double").repartition(5)
    order = sorted(keys, reverse=True)
    for k in (1, 2, 100, 250, 400, 600, 801, 802):
        want = None if k >= len(keys) else order[k - 1]
        assert quality.least_key(df, "key", k, 16) == want
    assert quality.top_k(df, 0).count() == 0 and quality.top_k(df, 10**6).count() == len(keys)
    assert quality.top_k(df, 5).count() == 5


def test_stated_share_and_names(spark, corpus):
    docs, labels = corpus
    assert quality.kept(docs, labels, share=0.3).count() == 300
    odd = docs.withColumns({c: F.lit(7) for c in ("key", "log_weight", "N_features", "__bin", "at", "raw")})
    kept = quality.kept_documents(odd, labels)
    assert kept.columns == odd.columns
    assert kept.select("key", "log_weight", "N_features", "raw").distinct().collect() == [(7, 7, 7, 7)]
