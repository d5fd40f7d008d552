"""SQL access to the byte codecs, and pages as tables.

Scalar functions take Arrow batches; the table functions turn a page's blobs into blocks and list plans.
"""

from __future__ import annotations

import json
from collections import Counter

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from planpress.operators import entropy
from planpress.operators import methods as M
from planpress.operators import packing as P


def _each(values: pd.Series, use) -> pd.Series:
    return values.map(lambda x: None if x is None else use(bytes(x)))


@pandas_udf(T.BinaryType())
def pp_lz77(data: pd.Series) -> pd.Series:
    return _each(data, entropy.lz77_deflate)


@pandas_udf(T.BinaryType())
def pp_unlz77(data: pd.Series) -> pd.Series:
    return _each(data, entropy.lz77_inflate)


@pandas_udf(T.BinaryType())
def pp_lz78(data: pd.Series) -> pd.Series:
    return _each(data, entropy.lz78)


@pandas_udf(T.BinaryType())
def pp_unlz78(data: pd.Series) -> pd.Series:
    return _each(data, entropy.lz78_back)


def _coded(use):
    def run(data: pd.Series, table: pd.Series) -> pd.Series:
        weights = [entropy.weights_of({int(k): int(v) for k, v in (t.items() if isinstance(t, dict) else t)}) for t in table]
        return pd.Series([None if x is None else use(bytes(x), w) for x, w in zip(data, weights, strict=True)])

    run.__annotations__ = {"data": pd.Series, "table": pd.Series, "return": pd.Series}
    return pandas_udf(run, T.BinaryType())


#: The table is a map from byte values to counts.
pp_huffman = _coded(entropy.huffman)
pp_unhuffman = _coded(entropy.huffman_back)
pp_arith = _coded(entropy.arithmetic)
pp_unarith = _coded(entropy.arithmetic_back)


@pandas_udf(T.BinaryType())
def pp_pack(values: pd.Series, width: pd.Series) -> pd.Series:
    import numpy as np

    return pd.Series([P.pack_bits(np.asarray(v, dtype=np.int64), int(w)) for v, w in zip(values, width, strict=True)])


@pandas_udf(T.ArrayType(T.LongType()))
def pp_unpack(data: pd.Series, width: pd.Series, count: pd.Series) -> pd.Series:
    return pd.Series([P.unpack_bits(bytes(d), int(w), int(n)).tolist() for d, w, n in zip(data, width, count, strict=True)])


@pandas_udf(T.DoubleType())
def pp_entropy(data: pd.Series) -> pd.Series:
    """Bits per byte that a table of a text's own byte counts can't beat."""
    return data.map(lambda x: 0.0 if not x else entropy.entropy_bits({b: bytes(x).count(b) for b in set(bytes(x))}))


@udtf(returnType=T.StructType([T.StructField("position", T.IntegerType()), T.StructField("code", T.LongType())]))
class PpCodes:
    """The codes of a packed vector, one row each."""

    def eval(self, data: bytes):
        if data is not None:
            for k, code in enumerate(M.unpack_codes(bytes(data)).tolist()):
                yield k, code


@udtf(returnType=T.StructType([T.StructField("plan", T.StringType()), T.StructField("cost", T.DoubleType())]))
class PpPlans:
    """Plans of a catalogue of offset, dictionary and LZ operators over (column, low, high, distinct) facts as JSON."""

    def eval(self, facts_json: str):
        from planpress.operators.packing import width_of
        from planpress.plans import cost, optimize
        from planpress.plans.knowledge import ColumnFacts, Facts
        from planpress.plans.plan import BlockSchema, CompressionPlan, Operator

        raw = json.loads(facts_json)
        columns = {c: ColumnFacts(c, "int64", low=x["low"], high=x["high"], distinct=x.get("distinct"), avg_bytes=8.0) for c, x in raw["columns"].items()}
        catalog = [op for c, x in columns.items() for op in (Operator.of("offset", c, base=x.low, width=width_of(x.high - x.low)), Operator.of("lz77", c))]
        problem = optimize.Problem(Facts(raw["rows"], columns), BlockSchema.of(dict.fromkeys(columns, "int")), cost.ClientProfile(), cost.Network(), cost.Weights.network())
        level, seen = [CompressionPlan()], set()
        while level:
            wider = []
            for plan in level:
                mark = plan.canonical().ops
                if mark in seen:
                    continue
                seen.add(mark)
                yield plan.canonical().short(), float(problem.cost(plan).cost)
                wider += [p for op in catalog if op not in plan.ops for p in [CompressionPlan((*plan.ops, op))] if p.is_valid(problem.types)]
            level = wider


@udtf(returnType="col_set string, n_bytes long, payload binary")
class PpBlocks:
    """The blocks of a page, given as a map from column sets to bytes: one row each."""

    def eval(self, blobs: dict):
        for name, data in (blobs or {}).items():
            if data is not None:
                yield name, len(data), bytes(data)


@udtf(returnType="slot int, column_name string, value string")
class PpDecode:
    """The values of a page in long form: of the named columns, as texts. spec is what `page_spec` gives."""

    def eval(self, spec: str, n_rows: int, blobs: dict, columns: list):
        from planpress.plans.execute import PageCodec
        from planpress.plans.plan import parse_plan

        raw = json.loads(spec)
        codec = PageCodec(parse_plan(raw["plan"]), T.StructType.fromJson(raw["schema"]))
        found = codec.decode({k: bytes(v) for k, v in blobs.items()}, n_rows, list(columns))
        for c, values in found.items():
            for slot, value in enumerate(values.to_pylist()):
                yield slot, c, None if value is None else str(value)


def page_spec(table) -> str:
    """Plan and schema of a compressed table, as pp_decode wants them."""
    return json.dumps({"plan": table.plan.render(), "schema": table.schema.jsonValue()})


def page_blobs(table):
    """A page's blocks as a map column."""
    return F.create_map(*[x for c in table.blobs for x in (F.lit(c[2:]), F.col(f"`{c}`"))]).alias("blobs")


@pandas_udf(T.DoubleType())
def pp_group_entropy(data: pd.Series) -> float:
    """Bits per byte of a group's bytes under one table; for groups of a page's size, as each is held whole."""
    counts: Counter = Counter()
    for x in data:
        counts.update(bytes(x) if x is not None else b"")
    return float(entropy.entropy_bits(dict(counts))) if counts else 0.0


@pandas_udf(T.LongType())
def pp_run_count(data: pd.Series) -> int:
    """Runs of equal neighbours in a group whose rows come in order."""
    return int((data.ne(data.shift()) | (data.isna() != data.shift().isna())).sum()) if len(data) else 0


def encode_pages(df, plan, page: str, schema=None):
    """A page for each group of `page`: for groups that are pages already, as each is held whole.

    Columns are page_id and n_rows, then the blocks, as execute() makes them.
    """
    import pyarrow as pa
    from pyspark.sql.pandas.types import to_arrow_schema

    from planpress.plans.execute import CompressedTable, PageCodec, block_schema, page_schema

    rows = df.drop(page)
    plan.check(block_schema(rows.schema))
    codec = PageCodec(plan, rows.schema)
    out = page_schema(codec)
    fields = to_arrow_schema(out)

    def encode(table: pa.Table) -> pa.Table:
        columns = [table.column(c).combine_chunks() for c in codec.names]
        columns = [c.chunk(0) if isinstance(c, pa.ChunkedArray) else c for c in columns]
        blobs = codec.encode(columns)
        values = [[table.column(page)[0].as_py()], [table.num_rows], *([blobs[f.name[2:]]] for f in fields if f.name.startswith("b:"))]
        return pa.table([pa.array(v, f.type) for v, f in zip(values, fields, strict=True)], schema=fields)

    return CompressedTable(df.groupBy(page).applyInArrow(encode, out), plan, rows.schema)


FUNCTIONS = {
    "pp_lz77": pp_lz77,
    "pp_unlz77": pp_unlz77,
    "pp_lz78": pp_lz78,
    "pp_unlz78": pp_unlz78,
    "pp_huffman": pp_huffman,
    "pp_unhuffman": pp_unhuffman,
    "pp_arith": pp_arith,
    "pp_unarith": pp_unarith,
    "pp_pack": pp_pack,
    "pp_unpack": pp_unpack,
    "pp_entropy": pp_entropy,
    "pp_group_entropy": pp_group_entropy,
    "pp_run_count": pp_run_count,
}


def register(spark: SparkSession) -> None:
    from planpress.functions.exprs import register_sql

    for name, function in FUNCTIONS.items():
        spark.udf.register(name, function)
    spark.udtf.register("pp_codes", PpCodes)
    spark.udtf.register("pp_plans", PpPlans)
    spark.udtf.register("pp_blocks", PpBlocks)
    spark.udtf.register("pp_decode", PpDecode)
    register_sql(spark)


def char_table(text_column):
    """A map from byte values to counts of one text, by built-in functions: one pass over the text."""
    codes = F.transform(F.regexp_extract_all(F.hex(F.encode(text_column, "UTF-8")), F.lit("(..)"), 1), lambda h: F.conv(h, 16, 10).cast("int"))
    ordered = F.array_sort(codes)
    starts = F.filter(F.sequence(F.lit(1), F.size(ordered)), lambda k: (k == 1) | (F.get(ordered, k - 1) != F.get(ordered, k - 2)))
    ends = F.concat(F.slice(starts, 2, F.greatest(F.size(starts), F.lit(1))), F.array(F.size(ordered) + 1))
    pairs = F.zip_with(starts, ends, lambda a, b: F.struct(F.get(ordered, a - 1), b - a))
    return F.when(F.size(ordered) > 0, F.map_from_entries(pairs)).otherwise(F.map_from_entries(F.array().cast("array<struct<a:int,b:int>>")))
