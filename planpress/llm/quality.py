"""Quality classification by importance resampling.

Two generative models over hashed n-grams, one of target text and one of raw text, give each document the importance
weight target(x) / raw(x). Documents are then sampled without replacement in proportion to their weights: the log
weight plus a Gumbel number is a document's key, and the k largest keys are kept.

The raw model counts every document. The target model counts labelled documents that are good and not toxic, up to a
documented bound. n-grams are counted once per document, so that a text which repeats itself doesn't look like a
common one, and a document is judged without its own share of the counts. Both kinds of evidence count, n-grams that the
target has too often and too rarely; ratios that chance explains, by less than z standard deviations, are taken as one:
most n-grams are rare, and their noise would drown the few that tell. The models are set on one scale twice: by the median
ratio of the n-grams that the target commonly has, so that what both share weighs nothing, and by a constant for each
n-gram, the median of the labelled good documents, so that good text weighs nothing however long it is. A document's log
weight is the sum over its n-grams, tempered to the noise of `TYPICAL` n-grams: the noise of a sum grows with its root, and
a long document would otherwise be sampled more sharply than a short one.

The keys' Gumbel numbers have scale one, so documents near the edge are drawn by chance in proportion to their weights.
The number k of documents to keep is a parameter, as a share of all; by default z and k are fitted on the labelled sample: k is
the number of documents whose log weight is above the cut that separates good from bad best.

Features are words, pairs of words, beginnings of words, and the shapes of tokens and of pairs of tokens.

Defined results: a null or empty text has no features and log weight zero; repeated rows have equal weights and keys
and stay or go together, so that ties at the edge may make the sample larger than k; without labelled good text every
document is kept; a document without an id gets its key from its text; an empty table gives an empty result; extra
columns, whatever their names, are kept by `kept_documents` and ignored by `kept`.
"""

from __future__ import annotations

import re
from array import array
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from planpress.llm.names import unused
from planpress.session import sliced, stage

BUCKETS = 1 << 18
#: Labelled rows that are used at most: the bound of the sample the classifier is fitted on.
LABELLED = 50_000
#: Prior count of a ratio.
PRIOR = 1.0
#: Deviations to choose from.
DEVIATIONS = (2.0, 3.0, 4.0, 5.0, 6.0, 7.0, 8.0, 10.0)
#: n-grams of the document whose log weight is the plain sum.
TYPICAL = 1000.0
#: n-grams from which a good document tells the constant of an n-gram.
LONG = 500
#: Buckets of a row of counts on their way, and rows that one bucket's counts are spread over first.
WIDTH, SPREAD = 256, 16
#: Keys at the edge of the sample that are looked at one by one.
EDGE = 4096
SEED = 20
#: Tokens a task remembers.
MEMORY = 400_000

# Letters and digits, lower-cased; the bytes of non-ASCII characters count as letters.
_LETTERS = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
_MARKS = bytes(b for b in range(128) if not (48 <= b <= 57 or 65 <= b <= 90 or 97 <= b <= 122))
_SHAPE = bytes(65 if 65 <= b <= 90 else 97 if 97 <= b <= 122 or b >= 128 else 48 if 48 <= b <= 57 else b for b in range(256))
_REPEATS = re.compile(rb"(.)\1+", re.DOTALL)
_U = np.uint64


class _Tokens(dict):
    """Token to its place in a table of four hashes each: of the token, its word, the word's beginning, its shape."""

    def __init__(self):
        super().__init__()
        self.table = array("Q")

    def clear(self) -> None:
        super().clear()
        self.table = array("Q")

    def __missing__(self, token: bytes) -> int:
        if token.isalpha() and token.islower():
            word, shape = token, b"a"
        else:
            word = token.translate(_LETTERS, _MARKS)
            shape = _REPEATS.sub(rb"\1", token.translate(_SHAPE)) if len(token) < 64 else b"long"
        row = self[token] = len(self)
        h = xxhash.xxh64_intdigest
        self.table.extend((h(token, SEED), h(word, SEED + 1), h(word[:5], SEED + 2), h(shape, SEED + 3)))
        return row

    def rows(self, places: np.ndarray) -> np.ndarray:
        """Copies, so that the table may grow again."""
        return np.frombuffer(self.table, dtype=np.uint64).reshape(-1, 4)[places]


@lru_cache(maxsize=1)
def _tokens() -> _Tokens:
    """One for each worker process: tasks that follow find its tokens."""
    return _Tokens()


class Features:
    """Buckets of texts' n-grams and how often each text has them."""

    def __init__(self, buckets: int = BUCKETS):
        self.tokens, self.shift = _tokens(), _U(64 - (buckets.bit_length() - 1))

    def _rows(self, split: list[bytes]) -> np.ndarray:
        """Rows of the table for tokens; it has room for those of a stretch, whatever they are."""
        parts = []
        for at in range(0, len(split), MEMORY // 4):
            part = split[at : at + MEMORY // 4]
            if len(self.tokens) + len(part) > MEMORY:
                self.tokens.clear()
            rows = np.fromiter(map(self.tokens.__getitem__, part), dtype=np.int64, count=len(part))
            parts.append(self.tokens.rows(rows))
        return np.concatenate(parts) if parts else np.zeros((0, 4), np.uint64)

    def __call__(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Document numbers, buckets, and how often the document has the bucket; each pair once."""
        split = [(t or "").encode().split() for t in texts]
        sizes = np.fromiter(map(len, split), dtype=np.int64, count=len(split))
        token, word, begin, shape = self._rows([x for tokens in split for x in tokens]).T
        doc = np.repeat(np.arange(len(split), dtype=np.int64), sizes)
        inside = np.flatnonzero(doc[1:] == doc[:-1])
        after = inside + 1
        same = (token[after] == token[inside]).astype(np.uint64)
        pair = word[inside] * _U(0x9E3779B97F4A7C15) + word[after] * _U(0xC2B2AE3D27D4EB4F)
        form = shape[inside] * _U(0x9E3779B97F4A7C15) + shape[after] * _U(0xD6E8FEB86659FD93) + same * _U(0x94D049BB133111EB)
        every = np.concatenate([word, pair ^ pair >> _U(29), begin, shape, form ^ form >> _U(31)])
        owner = np.concatenate([doc, doc[inside], doc, doc, doc[inside]])
        bits = 64 - int(self.shift)
        # A few dozen documents make narrow keys, which sort much faster.
        kind = np.int32 if len(split) << bits < 1 << 31 else np.int64
        key = owner.astype(kind) << bits | (every * _U(0xFF51AFD7ED558CCD) >> self.shift).astype(kind)
        found, times = np.unique(key, return_counts=True)
        return found >> bits, found & ((1 << bits) - 1), times


def labelled_sample(labels: DataFrame, bound: int = LABELLED) -> dict[int, bool]:
    """doc_id to good or bad, for at most `bound` labelled rows: those with the smallest hashes."""
    rows = (
        labels.where(F.col("doc_id").isNotNull() & F.col("quality").isNotNull())
        .select("doc_id", ((F.col("quality") == 1) & (F.coalesce("toxic", F.lit(0)) == 0)).alias("good"))
        .orderBy(F.xxhash64("doc_id"), "doc_id", "good")
        .limit(bound)
        .collect()
    )
    return {r.doc_id: r.good for r in rows}


def count_models(docs: DataFrame, target_ids: set[int], buckets: int = BUCKETS) -> tuple[np.ndarray, np.ndarray]:
    """Counts of raw and target n-grams: `buckets` numbers each, whatever the input."""
    shared = docs.sparkSession.sparkContext.broadcast(target_ids)

    def run(batches):
        from pyspark import TaskContext

        features, raw, target = Features(buckets), np.zeros(buckets, np.int64), np.zeros(buckets, np.int64)
        for batch in sliced(batches, 64):
            doc, found, _ = features(batch.column(1).to_pylist())
            mine = np.array([d in shared.value for d in batch.column(0).to_pylist()], dtype=bool)
            raw += np.bincount(found, minlength=buckets)
            target += np.bincount(found[mine[doc]], minlength=buckets)
        if raw.any():
            yield rows_of(TaskContext.get().partitionId() % SPREAD, {k: (raw[k : k + WIDTH], target[k : k + WIDTH]) for k in range(0, buckets, WIDTH)})

    def rows_of(spread: int, sums: dict) -> pa.RecordBatch:
        columns = [pa.array([k for k in sums], pa.int32()), pa.array([spread] * len(sums), pa.int32())]
        columns += [pa.array([both[j].tobytes() for both in sums.values()], pa.binary()) for j in (0, 1)]
        return pa.RecordBatch.from_arrays(columns, names=["at", "spread", "raw", "target"])

    def add(batches):
        """Sums of what comes by, range by range: at most two numbers a bucket are held."""
        sums = {}
        for batch in batches:
            for at, raw, target in zip(*(batch.column(c).to_pylist() for c in ("at", "raw", "target")), strict=True):
                mine = sums.setdefault(at, (np.zeros(WIDTH, np.int64), np.zeros(WIDTH, np.int64)))
                mine[0][:] += np.frombuffer(raw, np.int64)
                mine[1][:] += np.frombuffer(target, np.int64)
        if sums:
            yield rows_of(0, sums)

    kind = "at int, spread int, raw binary, target binary"
    raw, target = np.zeros(buckets, np.int64), np.zeros(buckets, np.int64)
    parts = docs.select("doc_id", "text").mapInArrow(run, kind)
    for r in parts.repartition("at", "spread").mapInArrow(add, kind).repartition("at").mapInArrow(add, kind).collect():
        raw[r["at"] : r["at"] + WIDTH] = np.frombuffer(r["raw"], np.int64)
        target[r["at"] : r["at"] + WIDTH] = np.frombuffer(r["target"], np.int64)
    return raw, target


def target_share(raw: np.ndarray, target: np.ndarray) -> float:
    """Target documents per raw document, as the n-grams that the target commonly has see it: their median ratio."""
    common = np.flatnonzero((target >= 20) & (raw >= 20))
    if not len(common):
        return float(target.sum() / max(1, raw.sum()))
    ratio, weight = target[common] / raw[common], target[common]
    order = np.argsort(ratio)
    return float(ratio[order][np.searchsorted(np.cumsum(weight[order]), weight.sum() / 2)])


def gumbel(doc_id: Column, text: Column, seed: int = SEED) -> Column:
    """A Gumbel number that depends on the document and the seed alone."""
    h = F.xxhash64(F.coalesce(doc_id.cast("string"), text, F.lit("")), F.lit(seed))
    uniform = (F.pmod(h, F.lit(1 << 40)).cast("double") + 0.5) / float(1 << 40)
    return -F.log(-F.log(uniform))


def root_of(sizes: np.ndarray) -> np.ndarray:
    """How much wider than that of a typical document the noise of documents with so many n-grams is."""
    return np.sqrt((sizes + 25) / TYPICAL)


class Judge:
    """The fitted models: two arrays of `buckets` counts, whatever the input, and the share, the z and their constants."""

    def __init__(self, raw: np.ndarray, target: np.ndarray, members: set[int], z: tuple[float, ...]):
        self.raw, self.target, self.members, self.z = raw.astype(np.int64), target.astype(np.int64), members, z
        self.share, self.drift = target_share(raw, target), (0.0,) * len(z)

    def __call__(self, features: Features, ids: list[int | None], texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """Log weights, a row for each document and a column for each z, and the documents' numbers of n-grams."""
        doc, found, times = features(texts)
        own = np.array([d in self.members for d in ids], dtype=np.int64)
        seen = self.target[found] - own[doc]
        expected = self.share * (self.raw[found] - 1)
        apart = (expected - seen) / np.sqrt(expected + 1)
        worth = times * np.log((seen + PRIOR) / (expected + PRIOR))
        sizes = np.bincount(doc, weights=times, minlength=len(texts))
        sums = [np.bincount(doc, weights=np.where(np.abs(apart) > z, worth, 0.0), minlength=len(texts)) - d * sizes for z, d in zip(self.z, self.drift, strict=True)]
        return np.stack(sums, axis=1) / root_of(sizes)[:, None], sizes.astype(np.int64)


def weights(docs: DataFrame, judge: Judge, names: tuple[str, str] = ("log_weight", "n_features")) -> DataFrame:
    """docs with two more columns, named by `names`: log weights (of the judge's first z) and numbers of n-grams."""
    shared = docs.sparkSession.sparkContext.broadcast(judge)
    at, key = docs.columns.index("text"), docs.columns.index("doc_id")

    def run(batches):
        features = Features(len(shared.value.raw))
        for batch in sliced(batches, 64):
            found, sizes = shared.value(features, batch.column(key).to_pylist(), batch.column(at).to_pylist())
            yield pa.RecordBatch.from_arrays(
                [*batch.columns, pa.array(np.ascontiguousarray(found[:, 0])), pa.array(sizes)],
                names=[*batch.schema.names, *names],
            )

    more = [T.StructField(names[0], T.DoubleType()), T.StructField(names[1], T.LongType())]
    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, *more]))


def best_cut(scores: np.ndarray, kept: np.ndarray) -> tuple[float, float]:
    """The cut with the least sum of the two error rates, and that sum; minus infinity without both kinds.

    Between two neighbouring weights the cut is the one of the better kind of error: just above the bad one.
    """
    good, bad = np.sort(scores[kept]), np.sort(scores[~kept])
    if not len(good) or not len(bad):
        return -np.inf, 1.0
    cuts = np.unique(np.concatenate([good, bad, [-np.inf]]))
    lost = np.searchsorted(good, cuts, side="left") / len(good)
    let = 1 - np.searchsorted(bad, cuts, side="left") / len(bad)
    best = int(np.argmin(lost + let))
    return float(cuts[best]), float(lost[best] + let[best])


def least_key(scored: DataFrame, key: str, k: int, bins: int = 4096) -> float | None:
    """The k-th largest key; None where there are no more than k.

    Rows are counted in bins, then those of the bin at the edge in finer ones, until few different keys are left to look
    at: nothing is sorted, and what comes to the driver doesn't grow with the rows.
    """
    left, rows, whole = k, scored.select(F.col(key).alias("key")), True
    while True:
        ends = rows.agg(F.min("key").alias("low"), F.max("key").alias("high"), F.count("key").alias("n")).first()
        if ends.n <= left:
            return None if whole else ends.low
        if ends.low == ends.high:
            return ends.low
        if ends.n <= EDGE:
            return sorted((r.key for r in rows.collect()), reverse=True)[left - 1]
        width = (ends.high - ends.low) / bins
        found = F.floor((F.col("key") - ends.low) / width)
        for r in sorted(rows.groupBy(found.alias("bin")).count().collect(), key=lambda r: -r["bin"]):
            if r["count"] >= left:
                break
            left -= r["count"]
        rows, whole = rows.where(found == r["bin"]), False


def top_k(scored: DataFrame, k: int, key: str = "key") -> DataFrame:
    """The rows with the k largest keys, and any that tie with the last of them."""
    if k <= 0:
        return scored.limit(0)
    least = least_key(scored, key, k)
    return scored if least is None else scored.where(F.col(key) >= least)


def fit(docs: DataFrame, labels: DataFrame, bound: int = LABELLED, buckets: int = BUCKETS) -> tuple[Judge, float]:
    """The judge with its z, and the cut between the sample's good and bad documents."""
    sample = labelled_sample(labels, bound)
    members = {d for d, good in sample.items() if good}
    judge = Judge(*count_models(docs, members, buckets), members, DEVIATIONS)
    shared = docs.sparkSession.sparkContext.broadcast((judge, sample))

    def score(batches):
        judge, sample = shared.value
        features = Features(buckets)
        for batch in sliced(batches, 64):
            batch = batch.filter(pa.array([d in sample for d in batch.column(0).to_pylist()], pa.bool_()))
            if batch.num_rows:
                ids = batch.column(0).to_pylist()
                found, sizes = judge(features, ids, batch.column(1).to_pylist())
                yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(found.tolist(), pa.list_(pa.float64())), pa.array(sizes)], names=["doc_id", "w", "n"])

    # One row for each document of the bounded sample.
    rows = docs.select("doc_id", "text").mapInArrow(score, "doc_id long, w array<double>, n long").collect()
    if not rows:
        judge.z, judge.drift = DEVIATIONS[:1], (0.0,)
        return judge, -np.inf
    good = np.array([sample[r.doc_id] for r in rows])
    sizes = np.array([r.n for r in rows], dtype=np.float64)
    sums = np.array([r.w for r in rows]) * root_of(sizes)[:, None]
    telling = good & (sizes >= LONG)
    drift = np.median(sums[telling] / sizes[telling, None], axis=0) if telling.any() else np.zeros(len(DEVIATIONS))
    scores = (sums - drift * sizes[:, None]) / root_of(sizes)[:, None]
    options = [(*best_cut(scores[:, k], good), z, d) for k, (z, d) in enumerate(zip(DEVIATIONS, drift.tolist(), strict=True))]
    cut, _, z, d = min(options, key=lambda x: (x[1], x[2]))
    judge.z, judge.drift = (z,), (d,)
    return judge, cut


def _sampled(docs: DataFrame, labels: DataFrame, bound: int, share: float | None, seed: int, names: list[str], columns: list) -> DataFrame:
    """The sample of docs with its log weights, numbers of n-grams and keys under these names; `columns` are staged."""
    weight, features, key = names
    judge, cut = fit(docs, labels, bound)
    scored = weights(docs, judge, (weight, features)).withColumn(key, F.col(weight) + gumbel(F.col("doc_id"), F.col("text"), seed))
    held = stage(scored.select(*columns), "quality_scores")
    k = held.where(F.col(weight) >= cut).count() if share is None else round(share * held.count())
    return top_k(held, k, key)


def kept(docs: DataFrame, labels: DataFrame, bound: int = LABELLED, share: float | None = None, seed: int = SEED) -> DataFrame:
    """The resampled documents, with log_weight, n_features and key. share: of all documents, or as fitted."""
    names = ["log_weight", "n_features", "key"]
    return _sampled(docs.select("doc_id", "text"), labels, bound, share, seed, names, ["doc_id", *names])


def kept_documents(docs: DataFrame, labels: DataFrame, bound: int = LABELLED, share: float | None = None, seed: int = SEED) -> DataFrame:
    """docs without the rejected rows: the columns of docs."""
    names = unused(docs, "log_weight", "n_features", "key")
    return _sampled(docs, labels, bound, share, seed, names, [*docs.columns, *names]).select(*docs.columns)
