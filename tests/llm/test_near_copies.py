"""Stage 2 of the pipeline against all pairs of texts."""

import random

import pytest

from planpress.llm import simhash
from tests.llm import brute


def revisions(rnd, words, count, edits):
    """Each one changes some words of the one before it."""
    out = [words]
    for _ in range(count - 1):
        now = list(out[-1])
        for k in rnd.sample(range(len(now)), edits):
            now[k] = f"new{rnd.randrange(10**9)}"
        out.append(now)
    return out


def text(rnd, n):
    return [f"w{int(rnd.paretovariate(0.6)) % 5000}" for _ in range(n)]


def families(seed):
    rnd = random.Random(seed)
    found = [text(rnd, rnd.randint(60, 300)) for _ in range(60)]
    found += revisions(rnd, text(rnd, 300), 250, 3)
    found += revisions(rnd, text(rnd, 200), 60, 4)
    for _ in range(6):
        # One set of words in other orders: same fingerprint, other shingles; and copies of each order.
        words = [f"v{rnd.randrange(10**6)}" for _ in range(120)]
        for _ in range(4):
            mixed = rnd.sample(words, len(words))
            found += [mixed, mixed[3:] + mixed[:3], mixed[40:] + mixed[:40]]
    found += [[], ["one"], ["one", "two"], ["one", "two"]]
    rnd.shuffle(found)
    return {k: " ".join(x) for k, x in enumerate(found)}


@pytest.mark.parametrize("seed", [1, 2])
def test_no_pair_within_the_net_is_left(spark, seed):
    docs = families(seed)
    df = spark.createDataFrame(list(docs.items()), "doc_id long, text string").repartition(3)
    prints = {t: simhash.fingerprint(t, 1, once=True) for t in docs.values()}
    want = brute.kept_of_copies(docs, lambda a, b: (prints[a] ^ prints[b]).bit_count() <= 6)
    every = brute.kept_of_copies(docs)
    got = sorted(r.doc_id for r in simhash.one_of_each(df).collect())
    assert set(every) <= set(got) <= set(want)


def test_profiles(spark):
    docs = families(3)
    df = spark.createDataFrame(list(docs.items()), "doc_id long, text string")
    for r in simhash.profiles(df).collect():
        assert r.fp % 2**64 == simhash.fingerprint(docs[r.doc_id], 1, once=True)
        assert r.size == len(set(simhash.shingles(docs[r.doc_id], 5)))


def test_cut_and_extended_copies_are_found(spark):
    rnd = random.Random(4)
    rows = []
    for _ in range(60):
        words = text(rnd, rnd.randint(100, 600))
        extra = [f"x{rnd.randrange(3000)}" for _ in words]
        for share in (0.02, 0.08, 0.15, 0.19, 0.3):
            part = int(share * len(words))
            rows.append(rnd.choice([words[: len(words) - part], words + extra[:part], words[part:]]))
    rnd.shuffle(rows)
    docs = {k: " ".join(x) for k, x in enumerate(rows)}
    df = spark.createDataFrame(list(docs.items()), "doc_id long, text string").repartition(3)
    assert sorted(r.doc_id for r in simhash.one_of_each(df).collect()) == brute.kept_of_copies(docs)
