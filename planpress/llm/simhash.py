"""SimHash near-duplicates, searched by pigeonring filtering.

Two fingerprints within distance t, cut into m segments on a ring, always have a chain of consecutive segments whose
running differences stay within the proportional budget: after j segments at most j*t/m. Candidates must show such a
chain before the full Hamming distance is taken.

For t = 2 and m = 3 the chain starts with an equal segment and the next one differs in at most one bit, so one of its
halves is equal too: the key of a candidate is a segment with half of its neighbour, about 32 bits, and the rest of the
chain is checked on the pair. In general the first segment differs in at most t//m bits; its variants are listed.

Copies share a fingerprint and are one vertex from the start, and a bucket of fingerprints gives fewer links than it has
members, so no group is ever expanded into its pairs.

For keeping one document of each group, fingerprints of the sets of single words serve as the net: editing a word
changes one feature in place of five. Copies with a tail cut off or added lie farther apart, so texts meet as well if
the least hashes of their shingles agree in a band. A link counts only if the texts' sets of five-word shingles have a Jaccard
similarity of 0.8 or more. Each text is first held against its nearest and its least neighbour, which joins most of a
large group by few checks; then every pair of the net whose texts aren't joined yet is checked.

Defined results: a null or empty text has fingerprint zero and links like any other; with fewer words than a shingle
has, all words are one shingle; repeated rows fall together; a null doc_id never names a component that has another;
an empty table gives an empty result; extra columns are ignored by `components` and kept by `one_of_each`.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from planpress.session import sliced, stage

SEED = 42
#: 64-bit words of a sketch.
SKETCH = 8
#: Bands of least hashes and their length: at a similarity of 0.8 all bands differ in 3 of 100,000 pairs.
BANDS, ROWS = 20, 4
_mix = np.random.default_rng(SEED).integers(0, 1 << 63, (2, BANDS * ROWS, 1), dtype=np.uint64) * np.uint64(2) + np.uint64(1)
#: Characters of the texts whose shingles a task keeps at once while it checks pairs.
HELD = 1 << 22
LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))


def shingles(text: str | None, n: int = 3) -> list[bytes]:
    """Space-joined runs of n words, repeats included; all words if there are fewer."""
    words = (text or "").encode().translate(LOWER).split()
    if len(words) < n:
        return [b" ".join(words)] if words else []
    return [b" ".join(x) for x in zip(*(words[k:] for k in range(n)), strict=False)]


def fingerprint(text: str | None, n: int = 3, once: bool = False) -> int:
    """64 bits; each is 1 if it is set in over half of the shingles' hashes. once: repeats don't count."""
    found = shingles(text, n)
    if once:
        found = list(dict.fromkeys(found))
    if not found:
        return 0
    total = np.zeros(64, dtype=np.int64)
    for at in range(0, len(found), 65536):
        part = np.array([xxhash.xxh64_intdigest(x, SEED) for x in found[at : at + 65536]], dtype="<u8")
        total += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(total * 2 > len(found), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, n: int = 3, once: bool = False) -> DataFrame:
    """doc_id, fp, the fingerprint as a signed long, and a hash of the text, staged."""

    def run(batches):
        for batch in sliced(batches):
            texts = batch.column(1)
            bits = np.fromiter((fingerprint(t.as_py(), n, once) for t in texts), dtype=np.uint64, count=len(texts))
            own = [batch.column(0).cast(pa.int64()), pa.array(bits.view(np.int64)), batch.column(2)]
            yield pa.RecordBatch.from_arrays(own, names=["doc_id", "fp", "text_hash"])

    rows = docs.select("doc_id", "text", F.xxhash64(F.coalesce("text", F.lit(""))).alias("text_hash"))
    return stage(rows.mapInArrow(run, "doc_id long, fp long, text_hash long"), "simhash_fp")


def _hashed(words: list[bytes], n: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the distinct words and of the distinct n-word shingles, as `shingles` cuts them."""
    own = np.fromiter((xxhash.xxh64_intdigest(w, SEED) for w in words), dtype=np.uint64, count=len(words))
    runs = min(n, len(words))
    held = np.full(len(words) - runs + 1 if runs else 0, runs, dtype=np.uint64)
    for k in range(runs):
        held = held * np.uint64(0x9E3779B97F4A7C15) + own[k : k + len(held)]
        held ^= held >> np.uint64(29)
    held *= np.uint64(0xBF58476D1CE4E5B9)
    return np.unique(own), np.unique(held ^ held >> np.uint64(32))


def _bands(sets: np.ndarray) -> np.ndarray:
    """A negative key for each band: alike in it are texts whose sets have the same least hashes in all its rows."""
    least = np.full((BANDS * ROWS, 1), np.iinfo(np.uint64).max)
    for at in range(0, len(sets), 2048):
        least = np.minimum(least, ((sets[None, at : at + 2048] ^ _mix[0]) * _mix[1]).min(1, keepdims=True))
    keys = np.arange(1, BANDS + 1, dtype=np.uint64)
    for row in least.reshape(BANDS, ROWS).T:
        keys = (keys ^ row) * np.uint64(0x9E3779B97F4A7C15)
        keys ^= keys >> np.uint64(32)
    return (keys | np.uint64(1 << 63)).view(np.int64)


def profiles(docs: DataFrame, n: int = 5) -> DataFrame:
    """doc_id, hash of the text, fp of its set of words, number of its n-word shingles, their sketch and bands, staged.

    A bit of a sketch is the parity of the shingles that fall on it. Two sketches differ in no more bits than the sets
    in shingles, so they tell for certain that two texts are too far apart, and never turn away a similar one.
    """

    def run(batches):
        for batch in sliced(batches):
            fps, sizes, sketches, bands = [], [], [], []
            for text in batch.column(1):
                words, sets = _hashed((text.as_py() or "").encode().translate(LOWER).split(), n)
                set_bits = np.unpackbits(words.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
                fps.append(np.packbits(set_bits * 2 > len(words), bitorder="little").view("<i8")[0] if len(words) else 0)
                sizes.append(len(sets))
                spread = np.bincount((sets >> np.uint64(55)).astype(np.int64), minlength=64 * SKETCH) & 1
                sketches.append(np.packbits(spread.astype(np.uint8)).tobytes())
                bands.append(_bands(sets))
            own = [batch.column(0).cast(pa.int64()), batch.column(2), pa.array(fps, pa.int64()), pa.array(sizes, pa.int64())]
            own += [pa.array(sketches, pa.binary()), pa.array(bands, pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays(own, names=["doc_id", "text_hash", "fp", "size", "sketch", "bands"])

    rows = docs.select("doc_id", "text", F.xxhash64(F.coalesce("text", F.lit(""))).alias("text_hash"))
    return stage(rows.mapInArrow(run, "doc_id long, text_hash long, fp long, size long, sketch binary, bands array<long>"), "near_profiles")


def segments(m: int) -> list[tuple[int, int]]:
    """Shift and width of each of m segments of 64 bits."""
    cuts = [64 * k // m for k in range(m + 1)]
    return [(a, b - a) for a, b in zip(cuts, cuts[1:], strict=False)]


def _bits(fp: Column, shift: int, width: int) -> Column:
    return F.shiftrightunsigned(fp, shift).bitwiseAND(F.lit((1 << width) - 1))


def chain_keys(fp: Column, t: int, m: int) -> tuple[Column, Column]:
    """Keys to store and keys to look up, each an array of (chain, key).

    A chain of two segments has budgets t//m and 2t//m. The second segment is cut into as many parts, plus one, as it
    may have differing bits; one part is equal. The first one's variants are listed on the side that looks up.
    """
    parts = segments(m)
    first, second = t // m, 2 * t // m
    store, look = [], []
    for k in range(m):
        (a, wa), (b, wb) = parts[k], parts[(k + 1) % m]
        cuts = [wb * x // (second + 1) for x in range(second + 2)]
        head = _bits(fp, a, wa)
        masks = [sum(1 << x for x in c) for r in range(first + 1) for c in combinations(range(wa), r)]
        for x, (lo, hi) in enumerate(zip(cuts, cuts[1:], strict=False)):
            tail = _bits(fp, b + lo, hi - lo)
            key = lambda h, tail=tail, w=hi - lo: F.shiftleft(h, w).bitwiseOR(tail)
            name = F.lit(k * (second + 1) + x)
            store.append(F.struct(name.alias("chain"), key(head).alias("key")))
            look += [F.struct(name.alias("chain"), key(head.bitwiseXOR(F.lit(v))).alias("key")) for v in masks]
    return F.array(*store), F.array(*look)


def within_ring(a: Column, b: Column, t: int, m: int) -> Column:
    """Whether some chain of all m segments keeps every running difference within j*t/m."""
    parts = segments(m)
    apart = a.bitwiseXOR(b)
    diff = [F.bit_count(_bits(apart, s, w)) for s, w in parts]
    found = F.lit(False)
    for start in range(m):
        held, ok = F.lit(0), F.lit(True)
        for j in range(1, m + 1):
            held = held + diff[(start + j - 1) % m]
            ok = ok & (held <= j * t // m)
        found = found | ok
    return found


def links(points: DataFrame, t: int = 2, m: int = 3) -> DataFrame:
    """(u, v), u < v, for the distinct fingerprints within distance t. points has a column fp without repeats."""
    store, look = chain_keys(F.col("fp"), t, m)
    left = points.select("fp", F.explode(look).alias("k")).select(F.col("fp").alias("u"), "k.chain", "k.key")
    right = points.select("fp", F.explode(store).alias("k")).select(F.col("fp").alias("v"), "k.chain", "k.key")
    near = within_ring(F.col("u"), F.col("v"), t, m) & (F.bit_count(F.col("u").bitwiseXOR(F.col("v"))) <= t)
    return left.join(right, ["chain", "key"]).where((F.col("u") < F.col("v")) & near).select("u", "v").distinct()


def _spanning(keys: np.ndarray, fps: np.ndarray, t: int, m: int):
    """Links that join all members of a bucket that its links join, one fewer than the members at most.

    The bucket's chain must keep its second budget before the full distance is taken. Works in strips of members against
    those before them, so memory is linear.
    """
    parts, second = segments(m), 2 * t // m
    k = int(keys[0] >> 48) // (second + 1)
    (a, wa), (b, wb) = parts[k], parts[(k + 1) % m]
    head = np.uint64(((1 << wa) - 1 << a) | ((1 << wb) - 1 << b))
    root, us, vs = np.arange(len(fps)), [], []
    for at in range(0, len(fps), 256):
        apart = fps[at : at + 256, None] ^ fps[None, : at + 256]
        row, col = np.nonzero(np.bitwise_count(apart & head) <= second)
        keep = col < row + at
        row, col = row[keep], col[keep]
        near = np.bitwise_count(apart[row, col]) <= t
        row, col = row[near] + at, col[near]
        # The first of each member's neighbours in every component that it touches.
        for one in np.unique(row).tolist():
            others = col[np.searchsorted(row, one) : np.searchsorted(row, one, side="right")]
            found, first = np.unique(root[others], return_index=True)
            for other, place in zip(found.tolist(), first.tolist(), strict=True):
                own = root[one]
                if own == other:
                    continue
                us.append(others[place])
                vs.append(one)
                if own == one:
                    # Members come in order, so none but itself can belong to it yet.
                    root[one] = other
                else:
                    root[root == own] = other
    if us:
        yield fps[us].view(np.int64), fps[vs].view(np.int64)


def spanning_links(points: DataFrame, t: int = 2, m: int = 3) -> DataFrame:
    """(u, v), u < v: links within distance t that lead to the same components as all of them.

    Distinct fingerprints that share a chain's key meet in a bucket, which gives fewer links than it has members however
    dense it is. m must exceed t, so that chains start with an equal segment.
    """
    if m <= t:
        raise ValueError("chains must start with an equal segment")
    store, _ = chain_keys(F.col("fp"), t, m)
    keys = points.select("fp", F.explode(store).alias("k")).select((F.shiftleft(F.col("k.chain").cast("long"), 48) + F.col("k.key")).alias("key"), "fp")

    def run(batches):
        for u, v in _by_key(batches, lambda keys, fps: _spanning(keys, fps.view(np.uint64), t, m)):
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(u, v)), pa.array(np.maximum(u, v))], names=["u", "v"])

    return keys.repartition("key").sortWithinPartitions("key", "fp").mapInArrow(run, "u long, v long").distinct()


def connect(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, root): the least node that each one reaches, by alternating large and small stars.

    Every round is written to the shared folder; nodes outside all edges are left out.
    """
    now = stage(edges.select("u", "v"), "links")
    seen = None
    for _ in range(rounds):
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.join(least, "u").where(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = stage(large.where(F.col("u") != F.col("v")).distinct(), "large_star")
        down = large.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
        low = down.groupBy("u").agg(F.min("v").alias("m"))
        tied = down.join(low, "u")
        small = tied.select(F.col("v").alias("u"), F.col("m").alias("v")).where(F.col("u") != F.col("v")).unionByName(
            low.select("u", F.col("m").alias("v"))
        )
        now = stage(small.distinct(), "small_star")
        mark = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if mark == seen:
            break
        seen = mark
    else:
        raise RuntimeError("the components did not settle")
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(
        now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct()
    )


def with_roots(points: DataFrame, edges: DataFrame) -> DataFrame:
    """points with the root of each fp; a point without links is its own."""
    roots = connect(edges)
    return points.join(roots, points["fp"] == roots["node"], "left").select(
        *points.columns, F.coalesce("root", "fp").alias("root")
    )


def components(docs: DataFrame, n: int = 3, t: int = 2, m: int = 3) -> DataFrame:
    """doc_id, fingerprint and the smallest doc_id that links lead to."""
    fps = fingerprints(docs, n)
    points = stage(fps.groupBy("fp").agg(F.min("doc_id").alias("low")), "simhash_points")
    rooted = with_roots(points, spanning_links(points.select("fp"), t, m))
    # A component's least doc_id, once per fingerprint; fingerprints are as many as different texts at most.
    low = rooted.groupBy("root").agg(F.min("low").alias("component_id"))
    named = stage(rooted.join(low, "root").select("fp", "component_id"), "simhash_named")
    return fps.join(named, "fp").select(
        "doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id"
    )


def jaccard(one: str | None, other: str | None, n: int = 5) -> float:
    """Similarity of the sets of n-word shingles; two texts without words are alike."""
    return _share(set(shingles(one, n)), set(shingles(other, n)))


def _share(a: set, b: set) -> float:
    both = len(a & b)
    return both / (len(a) + len(b) - both) if a or b else 1.0


def alike(docs: DataFrame, pairs: DataFrame, n: int = 5, least: float = 0.8) -> DataFrame:
    """The pairs (u, v) of doc_ids whose texts are similar enough."""
    texts = docs.select("doc_id", "text")

    def run(batches):
        # A text of a large group comes in many pairs.
        sets, held = {}, 0

        def known(text):
            nonlocal held
            if text not in sets:
                if held > HELD:
                    sets.clear()
                    held = 0
                sets[text] = set(shingles(text, n))
                held += len(text or "")
            return sets[text]

        for batch in sliced(batches):
            u, v, one, other = (batch.column(k).to_pylist() for k in range(4))
            kept = [(x, y) for x, y, a, b in zip(u, v, one, other, strict=True) if _share(known(a), known(b)) >= least]
            yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in kept], pa.int64()) for k in (0, 1)], names=["u", "v"])

    first = pairs.join(texts.select(F.col("doc_id").alias("u"), F.col("text").alias("one")), "u")
    both = first.join(texts.select(F.col("doc_id").alias("v"), F.col("text").alias("other")), "v")
    return both.select("u", "v", "one", "other").mapInArrow(run, "u long, v long")


def _nearest(fps: np.ndarray, ids: np.ndarray, t: int):
    """Of the members of a bucket, each one's nearest and its least neighbour within t, and how far the nearest is.

    Members come by growing id, so the first of equals has the least. Works in strips, so memory is linear.
    """
    for at in range(0, len(fps), 256):
        apart = np.bitwise_count(fps[at : at + 256, None] ^ fps[None, :])
        own = np.arange(len(apart))
        apart[own, own + at] = 255
        near = apart.argmin(1)
        far = apart[own, near]
        has = np.flatnonzero(far <= t)
        if len(has):
            least = (apart[has] <= t).argmax(1)
            yield ids[at + has], ids[near[has]], far[has]
            yield ids[at + has], ids[least], apart[has, least]


def neighbours(points: DataFrame, t: int, m: int) -> DataFrame:
    """(a, b, d): for each point, by id, its nearest and its least neighbours among those that share a chain's key.

    points has fp and id. All links of a dense group would be as many as its pairs; this gives two for each point and
    key. m must exceed t, so that a chain starts with an equal segment.
    """
    if m <= t:
        raise ValueError("chains must start with an equal segment")
    store, _ = chain_keys(F.col("fp"), t, m)
    rows = points.select("fp", "id", F.explode(store).alias("k")).select(
        (F.shiftleft(F.col("k.chain").cast("long"), 48) + F.col("k.key")).alias("key"), "fp", "id"
    )

    def run(batches):
        for a, b, d in _by_key(batches, lambda keys, fps, ids: _nearest(fps.view(np.uint64), ids, t)):
            yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b), pa.array(d.astype(np.int32))], names=["a", "b", "d"])

    return rows.repartition("key").sortWithinPartitions("key", "id").mapInArrow(run, "a long, b long, d int")


def _by_key(batches, use):
    """What use(columns) finds in each run of a key of two rows and more, joined; the key is the first column."""
    held = None
    for batch in _with_end(batches):
        if batch is not None:
            new = [_array(batch.column(k)) for k in range(batch.num_columns)]
            held = new if held is None else [np.concatenate(x) for x in zip(held, new, strict=True)]
        if held is None or not len(held[0]):
            continue
        keys = held[0]
        heads = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
        ends = np.append(heads[1:], len(keys))
        # The last run may go on in the next batch.
        whole = len(heads) if batch is None else len(heads) - 1
        many = np.flatnonzero(ends[:whole] - heads[:whole] > 1)
        found, rows = [], 0
        for k in many.tolist():
            for x in use(*(c[heads[k] : ends[k]] for c in held)):
                found.append(x)
                rows += len(x[0])
                if rows > 1 << 16:
                    yield tuple(np.concatenate(y) for y in zip(*found, strict=True))
                    found, rows = [], 0
        done = ends[whole - 1] if whole else 0
        held = [x[done:] for x in held]
        if found:
            yield tuple(np.concatenate(y) for y in zip(*found, strict=True))


def _array(column: pa.Array) -> np.ndarray:
    if pa.types.is_binary(column.type):
        return np.frombuffer(b"".join(column.to_pylist()), dtype=np.uint64).reshape(-1, SKETCH)
    return np.asarray(column)


def _with_end(batches):
    yield from batches
    yield None


def _strips(keys, fps, sizes, sketches, t: int, least: float, differ):
    """Pairs (a, b, distance of sketches) of a bucket that differ() allows and that may be similar enough, in strips.

    Each pair comes once, in the strip of the later one. In a bucket of a chain only pairs within t bits count.
    """
    wide = max(1, min(256, (1 << 21) // len(fps)))
    far = (1 - least) / (1 + least)
    for at in range(0, len(fps), wide):
        to = min(at + wide, len(fps))
        part, before = slice(at, to), slice(0, to)
        ok = differ(part, before) & (np.arange(at, to)[:, None] > np.arange(to)[None, :])
        if keys[0] >= 0:
            ok &= np.bitwise_count(fps[part, None] ^ fps[None, before]) <= t
        ok &= np.minimum(sizes[part, None], sizes[None, before]) >= least * np.maximum(sizes[part, None], sizes[None, before]) - 1e-6
        one, other = np.nonzero(ok)
        one += at
        for k in range(0, len(one), 1 << 16):
            a, b = one[k : k + (1 << 16)], other[k : k + (1 << 16)]
            apart = np.bitwise_count(sketches[a] ^ sketches[b]).sum(1, dtype=np.int64)
            near = apart <= far * (sizes[a] + sizes[b]) + 1e-6
            if near.any():
                yield a[near], b[near], apart[near]


def _some(keys, fps, ids, roots, sizes, sketches, t: int, least: float):
    """For each text of a bucket the earlier and the later one with the nearest sketch, if they may be similar enough."""
    best = np.full((2, len(ids)), 1 << 40)
    whom = np.zeros((2, len(ids)), np.int64)
    every = lambda part, before: np.ones((part.stop - part.start, before.stop), bool)
    for a, b, apart in _strips(keys, fps, sizes, sketches, t, least, every):
        for side, (x, y) in enumerate(((a, b), (b, a))):
            order = np.lexsort((y, apart, x))
            own, first = np.unique(x[order], return_index=True)
            d, to = apart[order][first], y[order][first]
            better = d < best[side, own]
            best[side, own[better]], whom[side, own[better]] = d[better], to[better]
    for side in (0, 1):
        has = np.flatnonzero(best[side] < 1 << 40)
        if len(has):
            yield np.minimum(ids[has], ids[whom[side, has]]), np.maximum(ids[has], ids[whom[side, has]])


def _remaining(keys, fps, ids, roots, sizes, sketches, t: int, least: float):
    """All pairs of a bucket that no link joins yet and that may be similar enough."""
    if (roots == roots[0]).all():
        return
    differ = lambda part, before: roots[part, None] != roots[None, before]
    for a, b, _ in _strips(keys, fps, sizes, sketches, t, least, differ):
        yield ids[b], ids[a]


def bucket_pairs(points: DataFrame, keys: Column, find, t: int, least: float) -> DataFrame:
    """(u, v), u < v, repeated: what find gives for each key's texts. points has fp, id, root, size and sketch."""
    rows = points.select(F.explode(keys).alias("key"), "fp", "id", "root", "size", "sketch")

    def run(batches):
        use = lambda keys, fps, *rest: find(keys, fps.view(np.uint64), *rest, t, least)
        for u, v in _by_key(batches, use):
            yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], names=["u", "v"])

    return rows.repartition("key").sortWithinPartitions("key", "id").mapInArrow(run, "u long, v long")


def one_of_each(docs: DataFrame, t: int = 6, m: int = 7, n: int = 5, least: float = 0.8) -> DataFrame:
    """docs without all but the smallest doc_id of each group of copies and near copies.

    Rows without a doc_id stay. Rows that repeat a doc_id are copies, the first of them stays.
    """
    named = docs.where(F.col("doc_id").isNotNull())
    own = F.min(F.struct("doc_id", "size", "sketch", "bands")).alias("own")
    texts = stage(
        profiles(named, n).groupBy("fp", "text_hash").agg(own).select("fp", F.col("own.doc_id").alias("id"), "own.size", "own.sketch", "own.bands"), "near_texts"
    )
    points = stage(texts.groupBy("fp").agg(F.min("id").alias("id")), "near_points")
    # First the links that join most of a group, as many as its texts.
    chosen = neighbours(points, t, m).groupBy("a").agg(F.min(F.struct("d", "b")).alias("near"), F.min("b").alias("low"))
    pairs = chosen.select("a", F.col("near.b").alias("b")).unionByName(chosen.select("a", F.col("low").alias("b")))
    same = texts.join(points.select("fp", F.col("id").alias("low")), "fp").where("id <> low").select(F.col("id").alias("a"), F.col("low").alias("b"))
    netted = pairs.unionByName(same).select(F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v"))
    some = bucket_pairs(texts.withColumn("root", F.col("id")), F.col("bands"), _some, t, least)
    wanted = stage(netted.unionByName(some).distinct(), "near_pairs")
    sure = stage(alike(named, wanted, n, least), "near_sure")
    roots = connect(sure).where("node <> root")
    # Then every other pair of the net whose texts aren't joined yet.
    placed = texts.join(roots.select(F.col("node").alias("id"), "root"), "id", "left").withColumn("root", F.coalesce("root", "id"))
    chains = F.transform(chain_keys(F.col("fp"), t, m)[0], lambda k: F.shiftleft(k["chain"].cast("long"), 48) + k["key"])
    every = bucket_pairs(placed, F.concat(chains, "bands"), _remaining, t, least)
    rest = stage(every.distinct().join(wanted, ["u", "v"], "left_anti"), "near_rest")
    roots = connect(sure.unionByName(alike(named, rest, n, least))).where("node <> root")
    # A text stays if no link leads to a smaller one; its first document stands for it.
    stays = texts.join(roots.select(F.col("node").alias("id")), "id", "left_anti").select(F.col("id").alias("doc_id"))
    kept = named.join(stage(stays, "near_stays"), "doc_id", "left_semi").dropDuplicates(["doc_id"])
    return kept.select(*docs.columns).unionByName(docs.where(F.col("doc_id").isNull()))
