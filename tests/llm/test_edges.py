"""Nulls, empty and long texts, ties, repeated rows, empty tables, and columns with clashing names."""

import hashlib
import re

import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from planpress.llm import decontaminate, digests, mixing, pii, quality, sharding, simhash, substrings, tokens, warc
from tests.llm import brute

LONG = "lorem ipsum dolor sit amet consectetur " * 3000 + "end a@b.example 4111 1111 1111 1111"
ROWS = [
    (1, None, "s", 1),
    (2, "", None, 2),
    (3, "a@b.co a@b.co_x@y.zz 1.2.3.4.5.6.7.8 +1 (234) 567-8901 4111-1111-1111-1111", "s", 3),
    (3, "a@b.co a@b.co_x@y.zz 1.2.3.4.5.6.7.8 +1 (234) 567-8901 4111-1111-1111-1111", "s", 3),
    (4, LONG, "t", 4),
    (5, LONG, "t", 4),
    (6, "aaaa" * 30, "t", 5),
    (7, "aaaa" * 30 + "b", None, 6),
    (8, "ä\u0000ö  \t\n x y <|endoftext|> 　", "u", 7),
    (None, "no id at all", "u", 8),
    (9, " " * 5, "u", 9),
    (10, "999.1.1.1 1234567890123 +12 12", "u", 9),
    (-5, "negative id", "u", 9),
]
#: Names that the operators use or used inside.
CLASHES = (
    "fp", "size", "slot", "at", "key", "rank", "page", "low", "root", "log_weight", "n_features", "bin", "__bin", "shard", "virtual_slot", "__slot", "__shard",
    "part", "starts", "ends", "items", "__starts", "__ends", "__items", "text_hash", "digest", "length", "found", "clean", "__hash", "__len", "__spans", "__clean",
    "identity", "times", "copies", "__row", "__copy", "class", "bucket", "before", "id", "u", "v", "sketch", "bands", "node",
)
SCHEMA = "doc_id long, text string, source string, n_chars long"


@pytest.fixture(scope="module")
def docs(spark):
    rows = spark.createDataFrame(ROWS, SCHEMA)
    return rows.repartition(3).withColumns({c: F.lit(1) for c in CLASHES})


@pytest.fixture(scope="module")
def none(docs):
    return docs.limit(0)


def texts():
    return [(d, t or "") for d, t, *_ in ROWS]


def test_personal_data(docs, none):
    got = sorted((r.doc_id or 0, r.n_email, r.n_ip, r.n_card, r.n_phone, r.base_sha256) for r in pii.detect(docs).collect())
    assert got == sorted((d or 0, *brute.personal(t)[0], brute.personal(t)[1]) for d, t in texts())
    assert pii.detect(none).collect() == []


def test_terms_that_disclose(spark):
    rows = [(k, f"write to agent zorbax at q{k % 2}@x.org today please") for k in range(6)]
    rows += [(10 + k, f"please write today to nobody number {k}") for k in range(40)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r.spans for r in pii.detect(df).collect()}
    start = rows[0][1].index("zorbax")
    assert f"term:{start}:{start + 6}" in got[0]
    assert "term" not in got[10] and got[10] == ""
    assert f"term:{rows[0][1].index('please')}" not in got[0]
    clean = {r.doc_id: r.text for r in pii.sanitise(df).collect()}
    assert "zorbax" not in clean[0] and "[EMAIL]" in clean[0] and clean[10] == rows[6][1]
    odd = df.withColumns({c: F.lit(1) for c in CLASHES})
    again = pii.sanitise(odd)
    assert again.columns == odd.columns and {r.doc_id: r.text for r in again.collect()} == clean


def test_long_runs_without_a_match(spark):
    hard = ["a" * 200_000, "1." * 100_000, "+" * 50_000 + "1 " * 50_000, "x@" + "a." * 50_000, "1" * 100_000]
    df = spark.createDataFrame(list(enumerate(hard)), "doc_id long, text string")
    for r in pii.detect(df).collect():
        assert r.base_sha256 == brute.personal(hard[r.doc_id])[1] if r.doc_id not in (0, 4) else r.n_email == 0


def test_sharding(docs, none):
    rows = sharding.place(docs, 4).collect()
    assert len(rows) == len(ROWS)
    for held in brute.grouped((r.shard, r.slot) for r in rows).values():
        assert sorted(held) == list(range(len(held)))
    assert sharding.place(none, 4).collect() == []
    kept = sharding.assign(docs, 4)
    assert kept.columns == [*docs.columns, "shard_"] and kept.count() == len(ROWS)
    assert {r.shard_ for r in kept.collect()} <= set(range(4)) and {r.shard for r in kept.collect()} == {1}
    where = {(r.doc_id, r.text_crc32): r.shard for r in rows}
    assert all(where[r.doc_id, brute.crc(r.text)] == r.shard_ for r in kept.collect())


def test_map_is_edited(spark, docs):
    """The map table keeps its versions; another number of shards makes the next one, the same makes none."""
    from planpress.session import scratch

    path = scratch(spark, "maps")
    many = spark.range(3000).select(F.col("id").alias("doc_id"), F.lit("some text").alias("text"))
    first = {r.doc_id: r for r in sharding.place(many, 5, path).collect()}
    again = {r.doc_id: r for r in sharding.place(many, 5, path).collect()}
    assert first == again and {r.map_version for r in first.values()} == {1}
    grown = {r.doc_id: r for r in sharding.place(many, 6, path).collect()}
    assert {r.map_version for r in grown.values()} == {2}
    moved = [d for d in first if first[d].shard != grown[d].shard]
    assert 0 < len(moved) < 900
    assert sharding.SlotMap.load(spark, path, 1).shards == 5 and sharding.SlotMap.load(spark, path).shards == 6


def test_hot_null_ids_spread(spark):
    rows = spark.range(2000).select(F.lit(None).cast("long").alias("doc_id"), F.concat(F.lit("text "), "id").alias("text"))
    got = sharding.place(rows, 4).collect()
    assert len({r.virtual_slot for r in got}) > 1000
    for held in brute.grouped((r.shard, r.slot) for r in got).values():
        assert sorted(held) == list(range(len(held)))


def test_slot_maps(spark):
    loads = {k: (k * 37) % 101 + 1 for k in range(500)}
    one = sharding.first_map(loads, 10)
    held = [sum(v for s, v in loads.items() if one.shard_of[s] == k) for k in range(10)]
    assert max(held) - min(held) <= 2
    two = sharding.rebalance(one, loads, 11)
    moved = [s for s in loads if one.shard_of[s] != two.shard_of[s]]
    assert two.version == 2 and 0 < sum(loads[s] for s in moved) < 0.2 * sum(loads.values())
    from planpress.session import scratch

    path = scratch(spark, "maps")
    one.save(spark, path)
    two.save(spark, path)
    assert sharding.SlotMap.load(spark, path) == two and sharding.SlotMap.load(spark, path, 1) == one


def test_warc(spark):
    pages = [(1, "u", None), (2, None, ""), (3, "u", "x" * 300_000), (4, "a\r\nb", "x" * 300_000), (5, "u", "y"), (6, "u", "y")]
    df = spark.createDataFrame(pages, "page_id long, url string, html string").repartition(3)
    rows = {r.page_id: tuple(r)[1:] for r in warc.round_trip(df).collect()}
    assert rows == brute.archived([(p, h) for p, _, h in pages])
    assert warc.round_trip(df.limit(0)).collect() == []
    index, _, folder = warc.archive(df)
    assert sorted(warc.fetch(index, folder, [3, 6])) == [(3, "response", b"x" * 300_000), (6, "revisit", b"")]


def strict_records(data):
    """Records of a WARC file by the grammar alone: (fields, block); raises where a field that must be there isn't."""
    out, at = [], 0
    while at < len(data):
        end = data.index(b"\r\n\r\n", at)
        version, *lines = data[at:end].split(b"\r\n")
        assert version == b"WARC/1.1"
        fields = {}
        for line in lines:
            name, value = line.decode().split(":", 1)
            assert name not in fields and value.startswith(" ")
            fields[name] = value.strip()
        for name in ("WARC-Record-ID", "Content-Length", "WARC-Date", "WARC-Type"):
            assert name in fields
        assert re.fullmatch(r"<urn:uuid:[0-9a-f-]{36}>", fields["WARC-Record-ID"])
        assert re.fullmatch(r"\d{4}-\d\d-\d\dT\d\d:\d\d:\d\dZ", fields["WARC-Date"])
        stop = end + 4 + int(fields["Content-Length"])
        assert data[stop : stop + 4] == b"\r\n\r\n"
        out.append((fields, data[end + 4 : stop]))
        at = stop + 4
    return out


def test_warc_is_strict(spark):
    """The files as another reader sees them: plain multi-frame Zstandard, then records by the grammar."""
    import zstandard

    pages = [(k, f"http://h/{k}\x01 \n", "same" if k % 3 == 0 else f"page\x00 {k}\r\n\r\nWARC/1.1") for k in range(40)] + [(None, "u", "no id")]
    df = spark.createDataFrame(pages, "page_id long, url string, html string").repartition(3)
    index, _, folder = warc.archive(df)
    ids, payloads, refers = [], {}, []
    for (name,) in index.select("bundle").distinct().collect():
        store, inner = warc.open_store(f"{folder}/{name}")
        packed = store.open_input_stream(inner, compression=None).read()
        data = zstandard.ZstdDecompressor().stream_reader(packed, read_across_frames=True).read()
        first, *records = strict_records(data)
        assert first[0]["WARC-Type"] == "warcinfo"
        for fields, block in records:
            assert not re.search(r"[\x00-\x20]", fields["WARC-Target-URI"]) and fields["Content-Type"] == "application/http;msgtype=response"
            head, body = block.split(b"\r\n\r\n", 1)
            assert head.startswith(b"HTTP/1.1 200 ")
            ids.append(fields["WARC-Record-ID"])
            if fields["WARC-Type"] == "revisit":
                assert fields["WARC-Profile"].endswith("/identical-payload-digest") and not body
                refers.append((fields["WARC-Refers-To"], fields["WARC-Payload-Digest"]))
            else:
                payloads[fields["WARC-Record-ID"]] = fields["WARC-Payload-Digest"]
                assert fields["WARC-Payload-Digest"] == "sha1:" + warc.digest_of(body)
    assert len(ids) == len(set(ids)) == 41 and len(refers) == 13
    assert all(payloads[to] == digest for to, digest in refers)


def test_bundles_are_read_by_many_tasks(spark):
    import os

    pages = [(k, "u", os.urandom(40_000).hex()) for k in range(64)]
    df = spark.createDataFrame(pages, "page_id long, url string, html string").repartition(12)
    _, bundles, _ = warc.archive(df, bundle_bytes=100_000)
    count = lambda batches: (pa.RecordBatch.from_pydict({"n": [b.num_rows]}) for b in batches if b.num_rows)
    sizes = [r.n for r in bundles.mapInArrow(count, "n long").collect()]
    assert sum(sizes) > 8 and max(sizes) <= 2


def test_simhash(docs, none):
    rows = simhash.components(docs).collect()
    assert len(rows) == len(ROWS)
    assert sorted((r.doc_id or 0, int(r.fingerprint, 16)) for r in rows) == sorted((d or 0, brute.simhash(t)) for d, t in texts())
    by = {r.doc_id: r.component_id for r in rows}
    assert by[5] == by[4] == 4 and by[1] == by[2] == by[9] == 1
    assert simhash.components(none).collect() == []


def test_pigeonring_finds_all_links(spark):
    import random

    rnd = random.Random(3)
    base = [rnd.getrandbits(64) for _ in range(40)]
    points = set(base) | {b ^ sum(1 << k for k in rnd.sample(range(64), rnd.randint(0, 8))) for b in base for _ in range(6)}
    signed = [x - (1 << 64) if x >> 63 else x for x in points]
    df = spark.createDataFrame([(x,) for x in signed], "fp long")
    for t, m in ((2, 3), (6, 7), (5, 4), (0, 2)):
        want = {(a, b) for a in signed for b in signed if a < b and ((a ^ b) & (2**64 - 1)).bit_count() <= t}
        assert {tuple(r) for r in simhash.links(df, t, m).collect()} == want


def test_spanning_links_join_what_all_links_join(spark):
    """Few links even in a dense ball, and the components of all of them."""
    import random
    from itertools import combinations

    rnd = random.Random(9)
    centre = rnd.getrandbits(64)
    ball = {centre ^ 1 << a ^ 1 << b for a, b in combinations(range(64), 2) if rnd.random() < 0.3} | {centre}
    chain = [rnd.getrandbits(64)]
    for _ in range(60):
        chain.append(chain[-1] ^ 1 << rnd.randrange(64) ^ 1 << rnd.randrange(64))
    points = ball | set(chain) | {rnd.getrandbits(64) for _ in range(200)}
    want = brute.roots({p: p for p in points}, lambda a, b: (a ^ b).bit_count() <= 2)
    signed = {p: p - (1 << 64) if p >> 63 else p for p in points}
    df = spark.createDataFrame([(x,) for x in signed.values()], "fp long")
    made = [tuple(x % (1 << 64) for x in r) for r in simhash.spanning_links(df).collect()]
    assert all((u ^ v).bit_count() <= 2 for u, v in made) and len(made) < 6 * len(points)
    linked = set(made)
    got = brute.roots({p: p for p in points}, lambda a, b: (a, b) in linked or (b, a) in linked)
    assert got == want


def test_one_of_each(spark, docs):
    words = [f"word{k}" for k in range(200)]
    near = [*words[:100], "other", *words[101:]]
    rows = [(1, " ".join(words)), (2, " ".join(near)), (3, " ".join(words)), (3, " ".join(words)), (4, " ".join(words[::-1])), (5, "short"), (None, "x")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(r.doc_id or 0 for r in simhash.one_of_each(df).collect()) == [0, 1, 4, 5]
    assert simhash.one_of_each(docs.limit(0)).columns == docs.columns


def test_digests(docs, none):
    rows = digests.compare_with_next(docs, 3).collect()
    assert len(rows) == len(ROWS)
    by = brute.grouped((r.doc_id, r.fingerprint) for r in rows)
    assert by[4] == by[5] and by[1] == by[2]
    assert all(0 <= r.near_edited <= 1 and 0 <= r.near_next <= 1 for r in rows)
    assert digests.compare_with_next(none, 3).collect() == []
    alone = digests.compare_with_next(docs.where("doc_id = 6"), 3).first()
    assert alone.near_next == 1.0 and alone.edited_sha256 == hashlib.sha256(("aaaa" * 30).encode()).hexdigest()


def test_mixing(docs, none):
    rows = mixing.mix(docs).collect()
    assert len(rows) == len(ROWS)
    size = {d: len(t.encode().split()) for d, t in texts()}
    want = brute.goals({s: sum(len((t or "").encode().split()) for _, t, x, _ in ROWS if x == s) for s in {x for _, _, x, _ in ROWS}})
    for r in rows:
        assert r.size == size[r.doc_id] and r.target == pytest.approx(want[r.source]) and r.taken <= 3 * r.size
    assert mixing.mix(none).collect() == []
    assert mixing.mixed_documents(docs).columns == docs.columns
    # Emitted as often as planned, repeated rows together.
    wanted = brute.grouped((r.doc_id, r.copies) for r in rows)
    emitted = brute.grouped((r.doc_id, r.text) for r in mixing.mixed_documents(docs).collect())
    assert {d: sum(x) for d, x in wanted.items() if sum(x)} == {d: len(x) for d, x in emitted.items()}


@pytest.mark.parametrize("sizes", [{"a": 5, "b": 0, None: 100}, {"a": 1}, {"a": 100, "b": 1, "c": 1, "d": 1000, "e": 7}, {"a": 0}])
def test_targets(spark, sizes):
    df = spark.createDataFrame(list(sizes.items()), "source string, size long")
    got = {r.source: r.target for r in mixing.targets(df).collect()}
    want = brute.goals(sizes) if sum(sizes.values()) else dict.fromkeys(sizes, 0.0)
    assert got == pytest.approx(want)


def test_substrings(docs, none):
    rows = [r for r in substrings.removed(docs).collect() if r.doc_id not in (3, None)]
    want = brute.repeats({d: t.encode() for d, t in texts() if d not in (3, None)})
    assert {r.doc_id: tuple(r)[1:] for r in rows} == want
    assert substrings.removed(none).collect() == []


def test_interval_expansion_alone():
    import random

    rnd = random.Random(1)
    strings = sorted({"".join(rnd.choice("ab") for _ in range(rnd.randint(6, 40))).encode() for _ in range(60)} | {b"a" * 30, b"abab" * 9})
    import numpy as np

    owners = np.arange(len(strings))[::-1].copy()
    found = substrings.least_owner(strings, owners, 6)
    for s, got in zip(strings, found, strict=True):
        for k, low in enumerate(got):
            assert low == min(o for t, o in zip(strings, owners, strict=True) if s[k : k + 6] in t)


def test_automaton(spark, docs, none):
    items = [(0, "a@b"), (1, "lorem ipsum dolor"), (2, None), (3, "..."), (4, " ".join(f"w{k}" for k in range(25))), (5, "ipsum dolor")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    extra = spark.createDataFrame([(20, "x " + " ".join(f"w{k}" for k in range(3, 20)) + " y W3 w4"), (21, " ".join(f"w{k}" for k in range(9)))], "doc_id long, text string")
    every = docs.select("doc_id", "text").unionByName(extra)
    texts_by = {r.doc_id: r.text for r in every.collect()}
    assert len(list(decontaminate.benchmark_parts(bench, 4))) > 3
    for limit in (decontaminate.MAX_WORDS, 4):
        for r in decontaminate.scan(every, bench, max_words=limit).collect():
            assert tuple(r)[1:] == brute.leaked(texts_by[r.doc_id], [(i, t or "") for i, t in items])
    assert decontaminate.scan(none, bench).collect() == []
    assert all(not r.contaminated for r in decontaminate.scan(docs, bench.limit(0)).collect())
    assert decontaminate.cleaned(docs, bench, max_words=4).columns == docs.columns
    kept = {r.doc_id: r.text for r in decontaminate.cleaned(extra, bench).collect()}
    assert kept == {21: texts_by[21]} or kept[20].split() == ["x", "y", "W3", "w4"]


def test_ids(docs, none):
    from planpress import _tokenizer_assets

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    rows = tokens.round_trip(docs, path, 3).collect()
    assert len(rows) == len(ROWS)
    ends = sorted((r.start, r.start + r.n_tokens) for r in rows)
    assert [a for a, _ in ends] == [0, *[b for _, b in ends[:-1]]]
    assert {r.doc_id: r.n_tokens for r in rows}[2] == 1
    assert tokens.round_trip(none, path, 3).collect() == []


def test_quality(spark, docs, none):
    labels = spark.createDataFrame([(3, 1, 0), (4, 1, 0), (6, 0, 0), (None, 1, 0), (7, None, None)], "doc_id long, quality int, toxic int")
    assert quality.kept(docs, labels).count() <= len(ROWS)
    assert quality.kept_documents(docs, labels).columns == docs.columns
    assert quality.kept(docs, labels.limit(0)).count() == len(ROWS)
    assert quality.kept(none, labels).collect() == []


def test_top_k_is_exact(spark):
    from pyspark.sql import functions as F

    df = spark.range(1000).select(F.col("id").alias("doc_id"), (F.col("id") % 100 / 640).alias("key"))
    for k in (0, 1, 137, 999, 1000):
        got = sorted(((r.key, -r.doc_id) for r in quality.top_k(df, k).collect()), reverse=True)
        assert got == sorted(((r.key, -r.doc_id) for r in df.collect()), reverse=True)[:k]


def test_pipeline_stages(spark, tiny):
    import corpus_pipeline as P

    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    assert [n for n, _ in P.STAGES] == ["quality classifier", "SimHash near-dedup", "benchmark decontamination", "mixing sources to target weights", "sharding"]
    for _, step in P.STAGES[:-1]:
        assert step(spark, docs, tiny).columns == docs.columns
        assert step(spark, docs.limit(0), tiny).columns == docs.columns
    out = P.run(spark, tiny)
    assert out.columns == [*docs.columns, "shard"] and 0 < out.count() <= 3 * docs.count()


def test_nearest_and_least_neighbours(spark):
    import random

    rnd = random.Random(5)
    base = [rnd.getrandbits(64) for _ in range(6)]
    points = sorted({b ^ sum(1 << k for k in rnd.sample(range(64), rnd.randint(0, 5))) for b in base for _ in range(60)})
    signed = {k: x - (1 << 64) if x >> 63 else x for k, x in enumerate(points)}
    df = spark.createDataFrame([(x, k) for k, x in signed.items()], "fp long, id long")
    near, least = {}, {}
    for r in simhash.neighbours(df, 6, 7).collect():
        assert (points[r.a] ^ points[r.b]).bit_count() == r.d <= 6
        near[r.a] = min(near.get(r.a, 99), r.d)
        least[r.a] = min(least.get(r.a, 10**9), r.b)
    for k, x in enumerate(points):
        apart = {j: (x ^ y).bit_count() for j, y in enumerate(points) if j != k and (x ^ y).bit_count() <= 6}
        assert near.get(k) == min(apart.values(), default=None) and least.get(k) == min(apart, default=None)


def test_substrings_in_many_blocks(spark):
    """Small blocks and partitions of other sizes, wider keys: the same bytes go."""
    import random

    rnd = random.Random(8)
    words = ["".join(rnd.choice("abcdefgh") for _ in range(rnd.randint(2, 9))) for _ in range(400)]
    shared = [" ".join(rnd.choice(words) for _ in range(25)) for _ in range(6)]
    rows = [(k, " ".join([*(rnd.choice(words) for _ in range(rnd.randint(0, 60))), *(rnd.choice(shared) for _ in range(rnd.randint(0, 2)))])) for k in range(120)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    want = brute.repeats({d: t.encode() for d, t in rows})
    for block, part in ((4 << 20, 4 << 20), (3000, 9000), (9000, 2000)):
        assert {r.doc_id: tuple(r)[1:] for r in substrings.removed(df, 50, block, part).collect()} == want
    assert [substrings.key_bytes(b) for b in (4 << 20, 64 << 20, 1 << 30, 64 << 30)] == [3, 4, 4, 5]


def test_short_common_words_are_no_candidates():
    """A gram of 16 bytes that two texts share is no candidate without the bytes around it; any window of 50 is."""
    import random

    import numpy as np

    rnd = random.Random(8)
    word = lambda n: bytes(rnd.choices(b"abcdefghij klmnopqrst", k=n))
    for n, shared in ((30, False), (50, True), (51, True), (120, True)):
        for _ in range(50):
            common = word(n)
            one, two = (substrings.Block([word(rnd.randrange(90)) + end + common + end + word(80)]) for end in (b"!", b"?"))
            assert bool(np.intersect1d(one.run_key, two.run_key).size) == shared
