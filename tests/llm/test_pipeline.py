"""Every stage of the pipeline on all that the one before it kept, against plain versions."""

import pytest

import corpus_pipeline as P
from planpress.llm import quality
from planpress.session import stage
from tests.llm import brute
from tests.llm.test_quality import ngrams


@pytest.fixture(scope="module")
def stages(spark, tiny):
    """The documents before the first stage and after each one."""
    now = spark.read.parquet(f"{tiny}/documents.parquet")
    out = [now]
    for name, step in P.STAGES:
        now = stage(step(spark, now, tiny), name)
        out.append(now)
    return out


def rows(df):
    return {r.doc_id: r for r in df.collect()}


def test_names_and_columns(stages):
    assert [name for name, _ in P.STAGES] == [
        "quality classifier", "SimHash near-dedup", "benchmark decontamination", "mixing sources to target weights", "sharding"
    ]
    assert all(df.columns == stages[0].columns for df in stages[:-1]) and stages[-1].columns == [*stages[0].columns, "shard"]


def test_quality(spark, tiny, stages):
    """The k largest keys: weights from plain counts, the documents' own Gumbel numbers."""
    docs = rows(stages[0])
    labels = {r.doc_id: r.quality == 1 and r.toxic == 0 for r in spark.read.parquet(f"{tiny}/labels.parquet").collect()}
    judge, cut = quality.fit(stages[0], spark.read.parquet(f"{tiny}/labels.parquet"))
    grams = {d: ngrams(r.text) for d, r in docs.items()}
    raw, target = brute.counted(grams.values()), brute.counted(g for d, g in grams.items() if labels.get(d))
    weight = {}
    for d, found in grams.items():
        own, total = bool(labels.get(d)), 0.0
        for g, times in found.items():
            seen, expected = target[g] - own, judge.share * (raw[g] - 1)
            if abs(expected - seen) > judge.z[0] * (expected + 1) ** 0.5:
                total += times * brute.math.log((seen + 1) / (expected + 1))
        n = sum(found.values())
        weight[d] = (total - judge.drift[0] * n) / ((n + 25) / quality.TYPICAL) ** 0.5
    k = sum(w >= cut for w in weight.values())
    key = {d: w + brute.gumbel(d, quality.SEED) for d, w in weight.items()}
    assert sorted(rows(stages[1])) == sorted(sorted(key, key=key.get)[-k:])


def test_near_copies(stages):
    docs = {d: r.text for d, r in rows(stages[1]).items()}
    assert sorted(rows(stages[2])) == brute.kept_of_copies(docs)


def test_decontamination(spark, tiny, stages):
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{tiny}/benchmark.parquet").collect()]
    want = {}
    for d, r in rows(stages[2]).items():
        text, hit, n = brute.cut(r.text, items)
        if hit <= 0.8 * n or not hit:
            want[d] = (text, len(text) if hit else r.n_chars)
    assert {d: (r.text, r.n_chars) for d, r in rows(stages[3]).items()} == want


def test_mixing(stages):
    docs, emitted = rows(stages[3]), stages[4].collect()
    size = {d: len(r.text.encode().split()) for d, r in docs.items()}
    times = brute.grouped((r.doc_id, r) for r in emitted)
    assert all(len(x) <= 3 for x in times.values()) and all(tuple(r) == tuple(docs[d]) for d, x in times.items() for r in x)
    total = brute.grouped((r.source, size[d]) for d, r in docs.items())
    want = brute.goals({s: sum(x) for s, x in total.items()})
    taken = brute.grouped((r.source, size[r.doc_id]) for r in emitted)
    assert all(abs(sum(taken[s]) - goal) <= max(total[s]) for s, goal in want.items())


def test_sharding(stages):
    before, after = stages[4].collect(), stages[5].collect()
    assert sorted(map(repr, before)) == sorted(repr(r)[: repr(r).rindex(", shard=")] + ")" for r in after)
    where = brute.grouped((r.doc_id, r.shard) for r in after)
    assert all(len(set(x)) == 1 and 0 <= x[0] < 40 for x in where.values())
