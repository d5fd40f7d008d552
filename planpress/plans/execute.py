"""Running plans: results into pages of compressed blocks, and back.

One range exchange brings a result into its order (none if order doesn't matter); everything after it is one
`mapInArrow` stage, so all operators of a plan run page by page without another shuffle. The serial mode materialises
after each operator and exists to show that both give the same bytes.

A page holds one binary column for each column of the result and one for each run operator's bitmap of first rows.
"""

from __future__ import annotations

import functools
import json
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from planpress.operators import methods as M
from planpress.operators import packing as P
from planpress.plans.plan import BlockSchema, CompressionPlan, Operator, parse_plan

PAGE_ROWS = 4096
#: Methods whose codes are strings.
TEXT_CODES = frozenset({"suppress_zeros", "nibble", "char_code", "huffman", "arithmetic"})
#: Rows of a page whose blocks reach over whole columns: one stream of the general tool for each.
CHAIN_ROWS = 1 << 18
#: A page's number holds its place within its part below this bit, the part above.
PART_SHIFT = 20


def kind_of(t: T.DataType) -> str:
    """The block type of a column: what methods see."""
    if isinstance(t, (T.ByteType, T.ShortType, T.IntegerType)):
        return "int32"
    if isinstance(t, (T.LongType, T.BooleanType)):
        return "int64"
    if isinstance(t, T.DateType):
        return "date"
    if isinstance(t, (T.TimestampType, T.TimestampNTZType)):
        return "timestamp"
    if isinstance(t, T.DecimalType) and t.precision <= 18:
        return f"decimal({t.scale})"
    if isinstance(t, (T.FloatType, T.DoubleType)):
        return "double"
    return "string" if isinstance(t, T.StringType) else "binary"


def plan_type(kind: str) -> str:
    """The type check's name of a block type."""
    return {"int32": "int", "int64": "int"}.get(kind, kind.split("(")[0])


def block_schema(schema: T.StructType) -> BlockSchema:
    return BlockSchema.of({f.name: plan_type(kind_of(f.dataType)) for f in schema.fields})


def to_vector(column: pa.Array, kind: str) -> tuple[np.ndarray | list, np.ndarray]:
    """Values and nulls; a null's value is zero or empty."""
    nulls = np.asarray(column.is_null())
    if kind == "string":
        return [x.encode() if x is not None else b"" for x in column.to_pylist()], nulls
    if kind == "binary":
        if pa.types.is_binary(column.type) or pa.types.is_large_binary(column.type):
            return [x if x is not None else b"" for x in column.to_pylist()], nulls
        sink = [pa.RecordBatch.from_arrays([column.slice(k, 1)], names=["x"]) for k in range(len(column))]
        return [x.serialize().to_pybytes() if not n else b"" for x, n in zip(sink, nulls, strict=True)], nulls
    if kind.startswith("decimal"):
        # Sixteen bytes each, the low ones first; up to 18 digits fit the low eight.
        words = np.frombuffer(column.buffers()[1], "<i8")[2 * column.offset : 2 * (column.offset + len(column)) : 2]
        return np.where(nulls, 0, words), nulls
    if kind == "double":
        bits = column.cast(pa.float64()).fill_null(0.0).to_numpy(zero_copy_only=False)
        return bits.astype(np.float64).view(np.int64), nulls
    if pa.types.is_boolean(column.type):
        column = column.cast(pa.int8())
    if kind == "date":
        column = column.cast(pa.int32())
    if kind == "timestamp":
        column = column.cast(pa.timestamp("us", column.type.tz)).cast(pa.int64())
    return column.cast(pa.int64()).fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64), nulls


def from_vector(v, nulls: np.ndarray, kind: str, want: pa.DataType) -> pa.Array:
    mask = nulls if nulls.any() else None
    if kind == "string":
        return pa.array([None if n else x.decode() for x, n in zip(v, nulls, strict=True)], pa.string()).cast(want)
    if kind == "binary":
        if pa.types.is_binary(want):
            return pa.array([None if n else x for x, n in zip(v, nulls, strict=True)], want)
        field = pa.schema([pa.field("x", want)])
        parts = [pa.nulls(1, want) if n else pa.ipc.read_record_batch(pa.py_buffer(x), field).column(0) for x, n in zip(v, nulls, strict=True)]
        return pa.concat_arrays(parts) if parts else pa.array([], want)
    if kind.startswith("decimal"):
        words = np.stack([v, v >> 63], axis=1).astype("<i8")
        valid = None if mask is None else pa.py_buffer(np.packbits(~nulls, bitorder="little").tobytes())
        return pa.Array.from_buffers(want, len(v), [valid, pa.py_buffer(words.tobytes())])
    if kind == "double":
        return pa.array(v.view(np.float64), pa.float64(), mask=mask).cast(want)
    base = pa.array(v, pa.int64(), mask=mask)
    if kind == "date":
        return base.cast(pa.int32()).cast(want)
    if kind == "timestamp":
        return base.cast(pa.timestamp("us", want.tz)).cast(want)
    if pa.types.is_boolean(want):
        return base.cast(pa.int8()).cast(want)
    return base.cast(want)


# --- pages -----------------------------------------------------------------------------------------------------------


def _take(v, index: np.ndarray | None):
    if index is None:
        return v
    return v[index] if isinstance(v, np.ndarray) else [v[k] for k in index.tolist()]


def run_starts(vectors: dict, nulls: dict, keys: tuple[str, ...], n: int) -> np.ndarray:
    """First rows of runs of equal keys; a page's first row always is one, so pages stand alone."""
    starts = np.zeros(n, dtype=bool)
    starts[:1] = True
    for c in keys:
        v = vectors[c]
        if isinstance(v, np.ndarray):
            starts[1:] |= v[1:] != v[:-1]
        else:
            starts[1:] |= np.fromiter((a != b for a, b in zip(v[1:], v, strict=False)), dtype=bool, count=n - 1)
        starts[1:] |= nulls[c][1:] != nulls[c][:-1]
    return starts


@dataclass(frozen=True)
class PageCodec:
    """A plan bound to a schema; does pages of any size."""

    plan: CompressionPlan
    schema: T.StructType

    @property
    def names(self) -> list[str]:
        return self.schema.names

    @property
    def kinds(self) -> dict[str, str]:
        return {f.name: kind_of(f.dataType) for f in self.schema.fields}

    def run_ops(self) -> list[Operator]:
        return [op for op in self.plan.ops if op.kind == "run"]

    def encode(self, columns: list[pa.Array], pool: ThreadPoolExecutor | None = None) -> dict[str, bytes]:
        """The binary columns of one page. With a pool the columns, which don't wait for each other, are done side by side."""
        kinds, n = self.kinds, len(columns[0])
        vectors, nulls, out, index = {}, {}, {}, {}
        for c, array in zip(self.names, columns, strict=True):
            vectors[c], nulls[c] = to_vector(array, kinds[c])
        for k, op in enumerate(self.run_ops()):
            starts = run_starts(vectors, nulls, op.get("keys") or op.columns, n)
            coarse = any(self.plan.of_column(c, "coarse") for c in op.columns)
            out[f"__starts_{k}"] = M.pack_starts(starts, coarse)
            for c in op.columns:
                index[c] = np.flatnonzero(starts)
        each = lambda c: self._encode_column(c, vectors, nulls, index.get(c), kinds)
        out |= dict(zip(self.names, (pool.map if pool else map)(each, self.names), strict=True))
        single = [op for op in self.plan.ops if op.kind == "coarse" and len(op.columns) == 1]
        if pool and not any(op.kind == "coarse" and len(op.columns) > 1 for op in self.plan.ops):
            chains = {op.columns[0]: [o for o in single if o.columns == op.columns] for op in single}
            squeeze = lambda c: functools.reduce(M.coarse, chains[c], out[c])
            return out | dict(zip(chains, pool.map(squeeze, chains), strict=True))
        for op in self.plan.ops:
            if op.kind == "coarse":
                if len(op.columns) > 1:
                    out[op.columns[0]] = P.join_parts(*(out[c] for c in op.columns))
                    out |= dict.fromkeys(op.columns[1:], b"")
                out[op.columns[0]] = M.coarse(out[op.columns[0]], op)
        return out

    def _planes(self, c: str) -> bool:
        """Whole bytes are better where another codec follows."""
        return bool(self.plan.of_column(c, "coarse"))

    def _encode_column(self, c, vectors, nulls, index, kinds) -> bytes:
        v, kind, null = _take(vectors[c], index), kinds[c], nulls[c] if index is None else nulls[c][index]
        sides, done = [], False
        for op in self.plan.of_column(c, "value"):
            ref = _take(vectors[op.get("ref")], index) if op.get("ref") else None
            v, side = M.ENCODE[op.method](v, op, kind if not done else "code", ref)
            sides.append(side)
            done = done or op.method not in ("identity", "suppress_spaces")
        coded = done and isinstance(v, np.ndarray)
        body = M.pack_codes(v, self._planes(c)) if coded else M.pack_plain(v, kind)
        return P.join_parts(P.bitmap(null) if null.any() else b"", *sides, body)

    def decode(self, blobs: dict[str, bytes], n: int, wanted: list[str]) -> dict[str, pa.Array]:
        """The wanted columns of a page of n rows."""
        blobs, known = dict(blobs), {}
        for op in reversed(self.plan.ops):
            if op.kind == "coarse" and set(op.columns) & set(self._needed(wanted)):
                data = M.uncoarse(blobs[op.columns[0]], op)
                if len(op.columns) > 1:
                    blobs |= dict(zip(op.columns, P.split_parts(data, len(op.columns)), strict=True))
                else:
                    blobs[op.columns[0]] = data
        starts = {c: np.cumsum(M.unpack_starts(blobs[f"__starts_{k}"], n)) - 1 for k, op in enumerate(self.run_ops()) for c in op.columns if c in self._needed(wanted)}
        first = {c: np.flatnonzero(np.diff(s, prepend=-1)) for c, s in starts.items()}
        for c in self._needed(wanted):
            known[c] = self._decode_column(c, blobs[c], known, n, starts.get(c), first.get(c))
        want = to_arrow_schema(self.schema)
        return {c: from_vector(*known[c], self.kinds[c], want.field(c).type) for c in wanted}

    def _needed(self, wanted: list[str]) -> list[str]:
        """The columns and, before them, those that they refer to."""
        out: list[str] = []

        def add(c: str) -> None:
            for op in self.plan.of_column(c, "value"):
                if op.get("ref") and op.get("ref") not in out:
                    add(op.get("ref"))
            if c not in out:
                out.append(c)

        for c in wanted:
            add(c)
        return out

    def blobs_of(self, wanted: list[str]) -> list[str]:
        """The binary columns that decoding needs."""
        needed = self._needed(wanted)
        runs = [f"__starts_{k}" for k, op in enumerate(self.run_ops()) if set(op.columns) & set(needed)]
        shared = [op.columns[0] for op in self.plan.ops if op.kind == "coarse" and len(op.columns) > 1 and set(op.columns) & set(needed)]
        return list(dict.fromkeys([*needed, *shared, *runs]))

    def decode_at(self, blobs: dict[str, bytes], n: int, wanted: list[str], slots: np.ndarray) -> dict[str, pa.Array]:
        """The wanted columns at some rows: a block that no coarse codec holds gives its values one by one."""
        whole = [c for c in self._needed(wanted) if self.plan.of_column(c, "coarse") or any(op.method not in M.SINGLE for op in self.plan.of_column(c, "value"))]
        known = self.decode(blobs, n, [c for c in whole if c in wanted]) if any(c in wanted for c in whole) else {}
        runs = {c: np.flatnonzero(M.unpack_starts(blobs[f"__starts_{k}"], n)) for k, op in enumerate(self.run_ops()) for c in op.columns if c in self._needed(wanted)}
        want = to_arrow_schema(self.schema)
        out = {}
        for c in wanted:
            if c in whole:
                out[c] = known[c].take(pa.array(slots))
            else:
                out[c] = from_vector(*self._values_at(c, blobs, n, slots, runs), self.kinds[c], want.field(c).type)
        return out

    def _values_at(self, c: str, blobs: dict[str, bytes], n: int, slots: np.ndarray, runs: dict[str, np.ndarray]):
        """Values and nulls of a column at some rows, and before them those that it refers to."""
        kind, ops = self.kinds[c], self.plan.of_column(c, "value")
        if self.plan.of_column(c, "coarse") or any(op.method not in M.SINGLE for op in ops):
            vector, nulls = to_vector(self.decode(blobs, n, [c])[c], kind)
            return _take(vector, slots), nulls[slots]
        positions = slots
        if c in runs:
            positions = np.searchsorted(runs[c], slots, side="right") - 1
        null, *sides, body = P.split_parts(blobs[c], len(ops) + 2)
        coded = [op for op in ops if op.method not in ("identity", "suppress_spaces")]
        if coded and coded[-1].method in TEXT_CODES:
            v = P.strings_at(body, positions)
        else:
            v = M.codes_at(body, positions) if coded else M.plain_at(body, kind, positions)
        for k in range(len(ops) - 1, -1, -1):
            op = ops[k]
            before = any(o.method not in ("identity", "suppress_spaces") for o in ops[:k])
            ref = self._values_at(op.get("ref"), blobs, n, runs[c][positions] if c in runs else slots, runs)[0] if op.get("ref") else None
            v = M.DECODE[op.method](v, op, "code" if before else kind, M.side_at(op, sides[k], positions), ref)
        count = len(runs[c]) if c in runs else n
        nulls = P.flags_of(null, count)[positions] if null else np.zeros(len(slots), dtype=bool)
        return v, nulls

    def _decode_column(self, c, blob, known, n, runs, first):
        kind, ops = self.kinds[c], self.plan.of_column(c, "value")
        null, *sides, body = P.split_parts(blob, len(ops) + 2)
        coded = [op for op in ops if op.method not in ("identity", "suppress_spaces")]
        if coded and coded[-1].method in TEXT_CODES:
            v = P.unpack_strings(body)
        elif coded:
            v = M.unpack_codes(body, self._planes(c))
        else:
            v = M.unpack_plain(body, kind)
        for k in range(len(ops) - 1, -1, -1):
            op = ops[k]
            before = any(o.method not in ("identity", "suppress_spaces") for o in ops[:k])
            ref = None
            if op.get("ref"):
                ref = known[op.get("ref")][0]
                ref = ref if first is None else ref[first]
            v = M.DECODE[op.method](v, op, "code" if before else kind, sides[k], ref)
        nulls = P.flags_of(null, len(v)) if null else np.zeros(len(v), dtype=bool)
        return (v, nulls) if runs is None else (_take(v, runs), nulls[runs])


# --- tables ----------------------------------------------------------------------------------------------------------


def page_schema(codec: PageCodec) -> T.StructType:
    fields = [T.StructField("page_id", T.LongType()), T.StructField("n_rows", T.IntegerType())]
    blobs = [*codec.names, *(f"__starts_{k}" for k in range(len(codec.run_ops())))]
    return T.StructType([*fields, *(T.StructField(f"b:{c}", T.BinaryType()) for c in blobs)])


def page_rows_of(plan: CompressionPlan) -> int:
    """Blocks of whole columns or of the whole result take long chains of rows as their pages."""
    wide = any(op.granularity in ("COLUMN", "RELATION") for op in plan.ops)
    return CHAIN_ROWS if wide else PAGE_ROWS


@dataclass(frozen=True)
class CompressedTable:
    """Pages, the plan, and the relational schema that no operator changes."""

    pages: DataFrame
    plan: CompressionPlan
    schema: T.StructType

    @property
    def codec(self) -> PageCodec:
        return PageCodec(self.plan, self.schema)

    @property
    def blobs(self) -> list[str]:
        return [c for c in self.pages.columns if c.startswith("b:")]

    def stats(self) -> DataFrame:
        """Rows, pages and bytes; metadata of the plan counts once."""
        size = sum((F.octet_length(f"b:{c[2:]}") for c in self.blobs), F.lit(0))
        return self.pages.agg(
            F.coalesce(F.sum("n_rows"), F.lit(0)).cast("long").alias("n_rows"),
            F.count(F.lit(1)).alias("n_pages"),
            (F.coalesce(F.sum(size), F.lit(0)) + len(self.plan.render().encode())).cast("long").alias("compressed_bytes"),
        )


def in_order(df: DataFrame, order: tuple[str, ...], partitions: int | None = None) -> DataFrame:
    """Rows sorted by the order and then all other columns, over range partitions: the same pages on every retry.

    Bounds of the ranges are drawn on the driver from the order's columns and one hash of the others, so they stay small
    however wide rows are, and a hot key is split. Rows that tie in the order and fall into different ranges stand by
    the hash.
    """
    kinds = {f.name: f.dataType for f in df.schema.fields}
    rest = [c for c in df.columns if c not in order and not isinstance(kinds[c], (T.MapType, T.VariantType))]
    bounds = [*(F.col(c) for c in order), *([F.xxhash64(*rest)] if rest else [])]
    ranged = df.repartitionByRange(partitions, *bounds) if partitions else df.repartitionByRange(*bounds)
    return ranged.sortWithinPartitions(*order, *rest)


def cut_pages(batches, rows: int):
    """Arrow batches anew, `rows` each, whatever their bounds were."""
    held: list[pa.RecordBatch] = []
    count = 0
    for batch in batches:
        while batch.num_rows:
            part = batch.slice(0, rows - count)
            held.append(part)
            count += part.num_rows
            batch = batch.slice(part.num_rows)
            if count == rows:
                yield pa.Table.from_batches(held)
                held, count = [], 0
    if count:
        yield pa.Table.from_batches(held)


def execute(
    plan: CompressionPlan,
    df: DataFrame,
    order: tuple[str, ...] | None = None,
    page_rows: int | None = None,
    mode: str = "pipelined",
    partitions: int | None = None,
) -> CompressedTable:
    """Compress df. order=None keeps rows where they are.

    mode is pipelined (all operators of a page after each other), serial (each operator on its own, over decoded pages) or
    bushy (the branches of a plan side by side, which pays where a task has several cores). All give the same bytes.
    """
    plan.check(block_schema(df.schema))
    rows = df if order is None else in_order(df, order, partitions)
    codec = PageCodec(plan, df.schema)
    size, schema = page_rows or page_rows_of(plan), page_schema(codec)
    fields = to_arrow_schema(schema)

    def run(batches):
        from pyspark import TaskContext

        base = TaskContext.get().partitionId() << PART_SHIFT
        pool = ThreadPoolExecutor(len(plan.branches()) or 1) if mode == "bushy" else None
        for number, table in enumerate(cut_pages(batches, size)):
            columns = [c.combine_chunks() for c in table.columns]
            columns = [c.chunk(0) if isinstance(c, pa.ChunkedArray) else c for c in columns]
            blobs = encode_serially(codec, columns) if mode == "serial" else codec.encode(columns, pool)
            values = [[base + number], [table.num_rows], *([blobs[f.name[2:]]] for f in fields if f.name.startswith("b:"))]
            yield pa.RecordBatch.from_arrays([pa.array(v, f.type) for v, f in zip(values, fields, strict=True)], schema=fields)

    return CompressedTable(rows.mapInArrow(run, schema), plan, df.schema)


def encode_serially(codec: PageCodec, columns: list[pa.Array]) -> dict[str, bytes]:
    """One operator at a time: every prefix of the plan is run from a decoded page and replaces the one before."""
    state, done = columns, CompressionPlan()
    blobs = replace(codec, plan=done).encode(columns)
    for op in codec.plan.ops:
        step = replace(codec, plan=done)
        state = list(step.decode(blobs, len(columns[0]), codec.names).values())
        done = CompressionPlan((*done.ops, op))
        blobs = replace(codec, plan=done).encode(state)
    return blobs


def decompress(table: CompressedTable, columns: list[str] | None = None) -> DataFrame:
    """The rows, or some of their columns; only the blocks of those are read."""
    codec = table.codec
    wanted = list(columns or codec.names)
    schema = T.StructType([table.schema[c] for c in wanted])
    blobs = codec.blobs_of(wanted)
    fields = to_arrow_schema(schema)

    def run(batches):
        for batch in batches:
            for row in batch.to_pylist():
                found = codec.decode({c: row[f"b:{c}"] for c in blobs}, row["n_rows"], wanted)
                yield pa.RecordBatch.from_arrays([found[c].cast(fields.field(c).type) for c in wanted], schema=fields)

    return table.pages.select("page_id", "n_rows", *[f"`b:{c}`" for c in blobs]).mapInArrow(run, schema)


def write_compressed(table: CompressedTable, path: str) -> None:
    """Pages as Parquet without a codec of its own, and the plan beside them."""
    table.pages.write.option("compression", "none").parquet(f"{path}/pages")
    spec = json.dumps({"plan": table.plan.render(), "schema": table.schema.jsonValue()})
    table.pages.sparkSession.createDataFrame([(spec,)], "spec string").coalesce(1).write.text(f"{path}/plan")


def read_compressed(spark: SparkSession, path: str) -> CompressedTable:
    spec = json.loads(spark.read.text(f"{path}/plan", wholetext=True).first()[0])
    return CompressedTable(
        spark.read.parquet(f"{path}/pages"), parse_plan(spec["plan"]), T.StructType.fromJson(spec["schema"])
    )


def verify(table: CompressedTable, df: DataFrame) -> DataFrame:
    """ok, and the rows that are missing or too many."""
    back = decompress(table)
    missing, extra = df.exceptAll(back).count(), back.exceptAll(df).count()
    return df.sparkSession.createDataFrame([(missing + extra == 0, missing, extra)], "ok boolean, missing long, extra long")


def fetch(table: CompressedTable, rows: DataFrame, columns: list[str] | None = None) -> DataFrame:
    """The tuples at (page_id, slot) pairs: only their pages are read, of those only the wanted columns, and of a column
    only the asked values, unless a codec over the whole page holds them.

    The pairs are spread to their pages by a join, so few or many may be asked for.
    """
    codec = table.codec
    wanted = list(columns or codec.names)
    schema = T.StructType([T.StructField("page_id", T.LongType()), T.StructField("slot", T.IntegerType()), *(table.schema[c] for c in wanted)])
    blobs, fields = codec.blobs_of(wanted), to_arrow_schema(schema)

    def run(batches):
        for batch in batches:
            for row in batch.to_pylist():
                slots = np.array(row["slots"], dtype=np.int64)
                found = codec.decode_at({c: row[f"b:{c}"] for c in blobs}, row["n_rows"], wanted, slots)
                page = pa.array(np.full(len(slots), row["page_id"]), pa.int64())
                values = [page, pa.array(slots, pa.int32()), *(found[c].cast(fields.field(c).type) for c in wanted)]
                yield pa.RecordBatch.from_arrays(values, schema=fields)

    asked = rows.groupBy("page_id").agg(F.collect_list(F.col("slot").cast("int")).alias("slots"))
    return table.pages.select("page_id", "n_rows", *[f"`b:{c}`" for c in blobs]).join(asked, "page_id").mapInArrow(run, schema)
