"""Token ids in files, by an adaptive context-mixing range coder.

Texts become ids by the tokenizers library (`pieces`), and ids go into blocks that are modelled anew, coded and checked by
themselves (`rangecoder`).

File layout: magic, then blocks, then the documents' ids and lengths, then a footer with the places of the blocks.

Defined results: a null text counts as empty, and so does an empty one: its only id is the end id 0; rows with equal
doc_ids stand in the order of a hash of their texts; null doc_ids come first; an empty table gives no file and an empty result;
extra columns are ignored; a tokenizer with more than 65,536 ids is refused.
"""

from __future__ import annotations

import re
import struct
import uuid
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from planpress.llm.pieces import encoder_of
from planpress.llm.rangecoder import LANES, STEPS, decode_block, encode_block
from planpress.llm.warc import open_store, qualified
from planpress.session import scratch, stage

MAGIC = b"PPIDS2\0\0"
END_ID = 0
BLOCK = LANES * STEPS
#: Bytes of text that are split and merged at once; a longer text goes in parts.
STRETCH = 4_000_000
#: No piece crosses from a letter to a space.
_SAFE = re.compile(r"(?<=[A-Za-z]) ")


class IdWriter:
    """Streams ids into a file; holds one block at most."""

    def __init__(self, store, path: str, block: int = BLOCK):
        self.out, self.block = store.open_output_stream(path, compression=None), block
        self.out.write(MAGIC)
        self.at, self.held, self.count, self.total = len(MAGIC), [], 0, 0
        self.places: list[tuple[int, int]] = []
        self.docs: list[np.ndarray] = []

    def add(self, doc_ids: list[int | None], sizes: np.ndarray, ids: np.ndarray) -> None:
        """Documents, their numbers of ids, and the ids one after another."""
        rows = np.empty((len(doc_ids), 3), dtype="<i8")
        rows[:, 0], rows[:, 1], rows[:, 2] = [d or 0 for d in doc_ids], [d is None for d in doc_ids], sizes
        self.docs.append(rows)
        self.held.append(ids)
        self.count += len(ids)
        self.total += len(ids)
        if self.count >= self.block:
            every, at = np.concatenate(self.held), 0
            while len(every) - at >= self.block:
                self._write(every[at : at + self.block])
                at += self.block
            self.held, self.count = [every[at:].copy()], len(every) - at

    def _write(self, ids: np.ndarray) -> None:
        data = encode_block(ids)
        self.out.write(data)
        self.places.append((self.at, len(data)))
        self.at += len(data)

    def close(self) -> int:
        """Writes what is left and the directory; returns the number of ids."""
        if self.count:
            self._write(np.concatenate(self.held))
        rows = sum(len(d) for d in self.docs)
        index = zstandard.ZstdCompressor(level=3).compress(np.concatenate(self.docs).tobytes()) if rows else b""
        table = b"".join(struct.pack("<QQ", *place) for place in self.places)
        self.out.write(index + table + struct.pack("<QQQ", rows, len(index), len(self.places)) + MAGIC)
        self.out.close()
        return self.total


def read_ids(path: str):
    """(doc_id, ids) of each document of a file, in order; a block and a document are in memory at a time."""
    store, inner = open_store(path)
    with store.open_input_file(inner) as f:
        size = f.size()
        f.seek(size - 32)
        n_docs, index_bytes, n_blocks = struct.unpack("<QQQ", f.read(24))
        if f.read(8) != MAGIC:
            raise ValueError(f"{path} is not a file of ids")
        f.seek(size - 32 - 16 * n_blocks - index_bytes)
        index = f.read(index_bytes)
        places = iter([struct.unpack("<QQ", f.read(16)) for _ in range(n_blocks)])
        docs = np.frombuffer(zstandard.ZstdDecompressor().decompress(index), "<i8").reshape(-1, 3) if n_docs else np.zeros((0, 3))
        held, at = np.zeros(0, dtype=np.uint16), 0
        for doc_id, is_null, n in docs.tolist():
            parts, wanted = [], n
            while wanted > len(held) - at:
                parts.append(held[at:])
                wanted -= len(held) - at
                where, length = next(places)
                f.seek(where)
                try:
                    held, at = decode_block(f.read(length)), 0
                except ValueError as damage:
                    raise ValueError(f"{path}: {damage}, at byte {where}") from None
            parts.append(held[at : at + wanted])
            at += wanted
            yield (None if is_null else doc_id), parts[0] if len(parts) == 1 else np.concatenate(parts)


def _stretches(batch: pa.RecordBatch):
    """Places of rows that are taken together: about STRETCH bytes of text; a longer text is alone."""
    sizes = pc.binary_length(batch.column(1)).fill_null(0).to_numpy(zero_copy_only=False)
    start, held = 0, 0
    for k, size in enumerate(sizes.tolist()):
        if k > start and held + size > STRETCH:
            yield start, k
            start, held = k, 0
        held += size
    if len(sizes):
        yield start, len(sizes)


def _encoded(encoder, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Ids of texts with their ends, and the texts' numbers of ids; one very long text is cut where no piece is."""
    if len(texts) > 1 or len(texts[0].as_py() or "") <= STRETCH:
        return encoder.encode(texts, END_ID)
    text, parts, at = texts[0].as_py(), [], 0
    while at < len(text):
        cut = _SAFE.search(text, min(at + STRETCH, len(text)))
        upto = cut.start() if cut else len(text)
        found, _ = encoder.encode(pa.array([text[at:upto]]), END_ID)
        parts.append(found if upto == len(text) else found[:-1])
        at = upto
    ids = np.concatenate(parts)
    return ids, np.array([len(ids)])


def write_files(docs: DataFrame, folder: str, tokenizer: str, partitions: int | None = None) -> DataFrame:
    """Files of ids in ascending doc_id order; returns part, file and ids of each, staged."""
    partitions = partitions or int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def write(batches):
        from pyspark import TaskContext

        task = TaskContext.get()
        store, root = open_store(folder)
        store.create_dir(root, recursive=True)
        name = f"part-{task.partitionId():06d}-{task.taskAttemptId()}-{uuid.uuid4().hex[:8]}.ids"
        encoder, writer = encoder_of(tokenizer), None
        for batch in batches:
            ids, texts = batch.column(0).to_pylist(), batch.column(1)
            for start, stop in _stretches(batch):
                writer = writer or IdWriter(store, f"{root}/{name}")
                found, sizes = _encoded(encoder, texts.slice(start, stop - start))
                writer.add(ids[start:stop], sizes, found)
        if writer:
            yield pa.RecordBatch.from_pydict({"part": pa.array([task.partitionId()], pa.int32()), "file": [name], "n": pa.array([writer.close()], pa.int64())})

    # Bounds of the ranges are drawn from these keys on the driver: a hash stands for the text.
    order = [F.col("doc_id"), F.xxhash64("text")]
    lined = (
        docs.select("doc_id", F.coalesce(F.col("text"), F.lit("")).alias("text"))
        .repartitionByRange(partitions, *order)
        .sortWithinPartitions(*order)
    )
    return stage(lined.mapInArrow(write, "part int, file string, n long"), "token_files")


def read_files(spark: SparkSession, files: DataFrame, folder: str) -> DataFrame:
    """Per document: its place among all ids, the number of its ids and their checksum, from the files."""

    def read(batches):
        for batch in batches:
            for file, before in zip(batch.column("file").to_pylist(), batch.column("before").to_pylist(), strict=True):
                rows, start = [], before
                for doc_id, ids in read_ids(f"{folder}/{file}"):
                    rows.append((doc_id, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes())))
                    start += len(ids)
                columns = list(zip(*rows, strict=True))
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    # One row for each file: the files before it are summed in one task.
    upto = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    placed = files.withColumn("before", F.coalesce(F.sum("n").over(upto), F.lit(0))).select("file", "before")
    return placed.repartition(max(1, files.count())).mapInArrow(read, "doc_id long, start long, n_tokens long, ids_crc32 long")


def round_trip(docs: DataFrame, tokenizer: str, partitions: int | None = None) -> DataFrame:
    """Write the ids of docs, then read the files back."""
    folder = qualified(docs.sparkSession, scratch(docs.sparkSession, "ids"))
    return read_files(docs.sparkSession, write_files(docs, folder, tokenizer, partitions), folder)
