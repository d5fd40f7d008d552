"""The registered queries against plain versions, over whole small tables."""

import hashlib

import pytest

from planpress.llm import queries as Q
from tests.llm import brute


@pytest.fixture(scope="module")
def docs(spark, tiny):
    return {r.doc_id: r for r in spark.read.parquet(f"{tiny}/documents.parquet").collect()}


def test_personal_data(spark, tiny, docs):
    rows = Q.op2_personal_data(spark, tiny).collect()
    assert len(rows) == len(docs)
    for r in rows:
        counts, sha, joined = brute.personal(docs[r.doc_id].text)
        assert (r.n_email, r.n_ip, r.n_card, r.n_phone) == counts
        assert r.base_sha256 == sha
        assert r.spans.startswith(joined)
        assert joined or not r.spans


def test_virtual_slots(spark, tiny, docs):
    rows = Q.op3_virtual_slots(spark, tiny).collect()
    assert sorted(r.doc_id for r in rows) == sorted(docs)
    by = brute.grouped((r.shard, r) for r in rows)
    for shard, held in by.items():
        assert 0 <= shard < 40
        assert sorted(r.slot for r in held) == list(range(len(held)))
    for r in rows:
        text = docs[r.doc_id].text
        assert (r.size, r.text_crc32) == (len(text.encode()) + 16, brute.crc(text))
    loads = [sum(r.size for r in held) for held in by.values()]
    assert max(loads) <= max(1.05 * sum(loads) / 40, max(r.size for r in rows))


def test_seekable_warc(spark, tiny):
    pages = [(r.page_id, r.html) for r in spark.read.parquet(f"{tiny}/pages.parquet").collect()]
    rows = {r.page_id: tuple(r)[1:] for r in Q.op4_seekable_warc(spark, tiny).collect()}
    assert rows == brute.archived(pages)


def test_simhash(spark, tiny, docs):
    rows = {r.doc_id: r for r in Q.op5_simhash_pigeonring(spark, tiny).collect()}
    points = {d: brute.simhash(r.text) for d, r in docs.items()}
    assert {d: int(r.fingerprint, 16) for d, r in rows.items()} == points
    want = brute.roots(points, lambda a, b: (a ^ b).bit_count() <= 2)
    assert {d: r.component_id for d, r in rows.items()} == want


def test_quartile_digest(spark, tiny, docs):
    rows = {r.doc_id: r for r in Q.op6_quartile_digest(spark, tiny).collect()}
    order = sorted(docs, reverse=True)
    found = {d: brute.digest(docs[d].text) for d in docs}
    for d, nxt in zip(order, order[1:] + order[:1], strict=True):
        text, after, r = docs[d].text, docs[nxt].text, rows[d]
        half = len(text) // 2
        changed = text[: len(text) - half] + after[:half]
        other = brute.digest(changed)
        assert r.n_chars == len(text)
        assert r.edited_sha256 == hashlib.sha256(changed.encode()).hexdigest()
        assert (r.fingerprint, r.edited_fingerprint) == (brute.digest_hex(found[d]), brute.digest_hex(other))
        assert r.near_edited == pytest.approx(brute.digest_likeness(found[d], other))
        assert r.near_next == pytest.approx(brute.digest_likeness(found[d], found[nxt]))
    mean = lambda k: sum(r[k] for r in rows.values()) / len(rows)
    assert mean("near_edited") > mean("near_next") + 0.1


def test_systematic_mix(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet").collect()
    rows = {r.doc_id: r for r in Q.op7_systematic_mix(spark, small).collect()}
    assert {tuple(r) for r in Q.op7_systematic_mix(spark, small).collect()} == {tuple(r) for r in rows.values()}
    size = {r.doc_id: len((r.text or "").encode().split()) for r in docs}
    total = brute.grouped((r.source, size[r.doc_id]) for r in docs)
    want = brute.goals({s: sum(v) for s, v in total.items()})
    taken = brute.grouped((r.source, r.taken) for r in rows.values())
    for r in docs:
        out = rows[r.doc_id]
        assert out.size == size[r.doc_id] and out.source_size == sum(total[r.source])
        assert out.target == pytest.approx(want[r.source])
        assert out.taken <= 3 * out.size
    for s, goal in want.items():
        assert abs(sum(taken[s]) - goal) <= max(total[s])


def test_interval_expansion(spark, small):
    docs = {r.doc_id: r.text.encode() for r in spark.read.parquet(f"{small}/documents.parquet").collect()}
    rows = {r.doc_id: tuple(r)[1:] for r in Q.op8_interval_expansion(spark, small).collect()}
    assert rows == brute.repeats(docs)


def test_item_automaton(spark, tiny, docs):
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{tiny}/benchmark.parquet").collect()]
    for r in Q.op9_item_automaton(spark, tiny).collect():
        assert tuple(r)[1:] == brute.leaked(docs[r.doc_id].text, items)


def test_context_range_coder(spark, tiny, docs):
    import zlib

    import numpy as np
    from planpress import _tokenizer_assets
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    rows = {r.doc_id: tuple(r)[1:] for r in Q.op10_context_range_coder(spark, tiny).collect()}
    start = 0
    for d in sorted(docs):
        ids = [*library.encode(docs[d].text, add_special_tokens=False).ids, 0]
        assert rows.pop(d) == (start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += len(ids)
    assert not rows


def test_quality_resampling(spark, small):
    labels = {r.doc_id: r.quality == 1 and r.toxic == 0 for r in spark.read.parquet(f"{small}/labels.parquet").collect()}
    kept = {r.doc_id for r in Q.op1_quality_resampling(spark, small).collect()}
    good = [d for d, g in labels.items() if g]
    bad = [d for d, g in labels.items() if not g]
    assert sum(d in kept for d in good) >= 0.95 * len(good)
    assert sum(d in kept for d in bad) <= 0.25 * len(bad)


@pytest.mark.parametrize("name", list(Q.oracle_sql()))
def test_same_as_sql(spark, small, name):
    from tests import oracle

    assert oracle.differ(spark, small, Q.queries()[name], Q.oracle_sql()[name]) is None
