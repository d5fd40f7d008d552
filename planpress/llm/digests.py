"""Quartile bucket digests of documents.

Byte triplets inside a sliding window of five bytes are hashed into 128 buckets. A bucket is written with two bits: how
many of the three quartiles of all bucket counts it exceeds. A length code and the ratios of the quartiles go in front.
Two digests are compared by a difference score that is cut off at a bound, so a likeness from 0 to 1 follows. The length code
has eight steps for each doubling and grows up to four gigabytes.

The edited text of a document ends with the beginning of the next document, by falling doc_id. One range exchange
brings neighbours together; only the documents at the edges of partitions, two for each, meet in a second step.

Defined results: a null text counts as empty; the empty text has the digest of no triplets; among equal doc_ids the
order is by a hash of the text, and null doc_ids come last; a single document is its own next one; an empty table gives an empty
result; extra columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from planpress.session import stage

BUCKETS = 128
#: Differences of bodies, length codes and quartile ratios add up; unrelated texts reach the bound.
BOUND = 160
#: Length codes for each doubling of the bytes: the largest code stands for four gigabytes.
LENGTHS = 8
#: Documents are digested together up to so many bytes.
CHUNK = 1 << 20
# Offsets of the second and third byte of each triplet from the window's first byte.
TRIPLETS = ((1, 2), (1, 3), (2, 4))

_spread = (np.arange(256, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(31)).astype(np.uint32)


def counts_of(texts: list[bytes]) -> np.ndarray:
    """Bucket counts of each text, one row each."""
    sizes = np.fromiter(map(len, texts), dtype=np.int64, count=len(texts))
    data = np.frombuffer(b"".join(texts), dtype=np.uint8)
    total = np.zeros(len(texts) * BUCKETS, dtype=np.int64)
    if len(data) >= 3:
        owner = np.repeat(np.arange(len(texts), dtype=np.int64), sizes)
        mixed = _spread[data]
        for salt, (second, third) in enumerate(TRIPLETS):
            if len(data) <= third:
                continue
            n = len(data) - third
            h = mixed[:n] * np.uint32(3) + mixed[second : second + n] * np.uint32(0x85EBCA6B) + mixed[third:] * np.uint32(0xC2B2AE35)
            h += np.uint32(0x27D4EB2F * salt & 0xFFFFFFFF)
            h ^= h >> np.uint32(15)
            h *= np.uint32(0x2C1B3C6D)
            inside = owner[:n] == owner[third:]
            at = owner[:n] * BUCKETS + (h >> np.uint32(25)).astype(np.int64)
            total += np.bincount(at[inside], minlength=len(total))
    return total.reshape(len(texts), BUCKETS)


def digest_all(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bucket codes (0 to 3), length codes and quartile ratios of each text."""
    counts = counts_of(texts)
    ordered = np.sort(counts, axis=1)
    q1, q2, q3 = (ordered[:, BUCKETS * k // 4 - 1] for k in (1, 2, 3))
    codes = sum((counts > q[:, None]).astype(np.uint8) for q in (q1, q2, q3))
    sizes = np.fromiter(map(len, texts), dtype=np.float64, count=len(texts))
    length = np.minimum(255, (LENGTHS * np.log2(sizes + 1)).astype(np.int64))
    top = np.maximum(q3, 1)
    ratios = (q1 * 15 // top).clip(0, 15) * 16 + (q2 * 15 // top).clip(0, 15)
    return codes, length, ratios


def hex_of(codes: np.ndarray, length: np.ndarray, ratios: np.ndarray) -> list[str]:
    """Digests as 68 hexadecimal digits: length code, ratios, body."""
    quads = codes.reshape(len(codes), BUCKETS // 4, 4)
    body = (quads[:, :, 0] << 6 | quads[:, :, 1] << 4 | quads[:, :, 2] << 2 | quads[:, :, 3]).astype(np.uint8)
    head = np.stack([length, ratios], axis=1).astype(np.uint8)
    return [row.tobytes().hex() for row in np.concatenate([head, body], axis=1)]


def likeness(a: tuple, b: tuple) -> np.ndarray:
    """1 for equal digests, 0 at the bound or beyond."""
    body = np.abs(a[0].astype(np.int64) - b[0].astype(np.int64)).sum(1)
    length = np.minimum(2 * np.abs(a[1] - b[1]), 32)
    ratio = np.abs((a[2] >> 4) - (b[2] >> 4)) + np.abs((a[2] & 15) - (b[2] & 15))
    return 1.0 - np.minimum(body + length + ratio, BOUND) / BOUND


def parse(digest: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """A digest as digest_all() has it, for one text."""
    raw = np.frombuffer(bytes.fromhex(digest), dtype=np.uint8)
    body = np.stack([raw[2:] >> 6 & 3, raw[2:] >> 4 & 3, raw[2:] >> 2 & 3, raw[2:] & 3], axis=1).reshape(1, -1)
    return body, raw[:1].astype(np.int64), raw[1:2].astype(np.int64)


def compare(one: str, other: str) -> float:
    """The likeness of two digests, from 0 to 1."""
    return float(likeness(parse(one), parse(other))[0])


def edited(text: str, after: str) -> str:
    """text with its last half replaced by as many code points, or all, of the next document."""
    half = len(text) // 2
    return text[: len(text) - half] + after[:half]


ROW = pa.schema(
    [
        ("part", pa.int32()),
        ("edge", pa.int32()),
        ("doc_id", pa.int64()),
        ("n_chars", pa.int64()),
        ("edited_sha256", pa.string()),
        ("fingerprint", pa.string()),
        ("edited_fingerprint", pa.string()),
        ("near_edited", pa.float64()),
        ("near_next", pa.float64()),
        ("text", pa.string()),
    ]
)
DDL = (
    "part int, edge int, doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string,"
    " near_edited double, near_next double, text string"
)
COLUMNS = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]


def _rows(part: int, pairs: list[tuple[int | None, str, str]]) -> pa.RecordBatch:
    """Finished rows for (doc_id, text, text of the next document)."""
    own = [t.encode() for _, t, _ in pairs]
    new = [edited(t, after) for _, t, after in pairs]
    after = [x.encode() for _, _, x in pairs]
    # Within a partition the next document is mostly the following pair: digest it once.
    every = digest_all([*own, after[-1]])
    chained = all(after[k] == own[k + 1] for k in range(len(own) - 1))
    nexts = tuple(x[1:] for x in every) if chained else digest_all(after)
    mine = tuple(x[:-1] for x in every)
    changed = digest_all([x.encode() for x in new])
    n = len(pairs)
    return pa.RecordBatch.from_arrays(
        [
            pa.array([part] * n, pa.int32()),
            pa.array([0] * n, pa.int32()),
            pa.array([d for d, _, _ in pairs], pa.int64()),
            pa.array([len(t) for _, t, _ in pairs], pa.int64()),
            pa.array([hashlib.sha256(x.encode()).hexdigest() for x in new], pa.string()),
            pa.array(hex_of(*mine), pa.string()),
            pa.array(hex_of(*changed), pa.string()),
            pa.array(likeness(mine, changed), pa.float64()),
            pa.array(likeness(mine, nexts), pa.float64()),
            pa.nulls(n, pa.string()),
        ],
        schema=ROW,
    )


def _edge(part: int, edge: int, doc_id: int | None, text: str) -> pa.RecordBatch:
    values = {"part": part, "edge": edge, "doc_id": doc_id, "text": text}
    return pa.RecordBatch.from_pylist([{name: values.get(name) for name in ROW.names}], ROW)


def compare_with_next(docs: DataFrame, partitions: int | None = None) -> DataFrame:
    """Digest of each document and of its edited text, and their likeness; also to the next document."""
    spark = docs.sparkSession
    partitions = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))

    def along(batches):
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        last, pairs, held = None, [], 0
        for batch in batches:
            for doc_id, text in zip(batch.column(0), batch.column(1), strict=True):
                now = (doc_id.as_py(), text.as_py())
                if last is None:
                    yield _edge(part, 1, *now)
                else:
                    pairs.append((*last, now[1]))
                    held += len(now[1])
                    if held > CHUNK:
                        yield _rows(part, pairs)
                        pairs, held = [], 0
                last = now
        if pairs:
            yield _rows(part, pairs)
        if last is not None:
            yield _edge(part, 2, *last)

    def meet(batches):
        for batch in batches:
            for doc_id, text, after in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                yield _rows(0, [(doc_id, text, after)])

    # Bounds of the ranges are drawn from these keys on the driver: a hash stands for the text.
    order = [F.col("doc_id").desc_nulls_last(), F.xxhash64("text")]
    lined = (
        docs.select("doc_id", F.coalesce(F.col("text"), F.lit("")).alias("text"))
        .repartitionByRange(partitions, *order)
        .sortWithinPartitions(*order)
    )
    made = stage(lined.mapInArrow(along, DDL), "digests")
    # One number for each partition that has rows; the partitions stand in the order of the documents.
    parts = sorted(r.part for r in made.where(F.col("edge") == 1).select("part").collect())
    ring = spark.createDataFrame(list(zip(parts, parts[1:] + parts[:1], strict=True)), "part int, follows int")
    tails = made.where(F.col("edge") == 2).select("part", "doc_id", "text")
    heads = made.where(F.col("edge") == 1).select(F.col("part").alias("follows"), F.col("text").alias("after"))
    last = tails.join(F.broadcast(ring), "part").join(heads, "follows").select("doc_id", "text", "after")
    return made.where(F.col("edge") == 0).select(*COLUMNS).unionByName(last.mapInArrow(meet, DDL).select(*COLUMNS))
