"""The plan families that are compared, and the five plans of the supplier query.

Names: WHOLE_LZ and COLUMN_LZ are the general tool on rows and on columns; FINE keeps every attribute addressable;
FINE_COLUMN_LZ adds the tool per column; the NOGROUP forms drop grouping and sorted normalisation.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from planpress.operators.packing import width_of
from planpress.plans.execute import CHAIN_ROWS, CompressedTable, execute
from planpress.plans.knowledge import Facts
from planpress.plans.plan import CompressionPlan, Operator
from planpress.sources.workloads import Workload

FAMILIES = ("WHOLE_LZ", "COLUMN_LZ", "FINE", "FINE_COLUMN_LZ", "FINE_NOGROUP", "FINE_COLUMN_LZ_NOGROUP")
ROW = "__row"
#: Rows of a page of the general tool's page form, and of a device's own page compression.
TEXT_PAGES = {"PAGE_LZ": 1024, "DEVICE_PAGE": 80}
#: Families that need nothing to be known.
PLAIN = frozenset({"NONE", "WHOLE_LZ", "COLUMN_LZ", "PAGE_LZ", "DEVICE_PAGE"})
# Cells are delimited by one control character, another escapes; a null is an escape that no text has.
DELIMITER, ESCAPE, NULL = "\u001f", "\u001e", "\u001eN"

O = Operator.of  # noqa: E741


def run_operators(workload: Workload | None, columns: list[str]) -> list[Operator]:
    """Sorted normalisation if a dependency leads the order, else nested grouping of the order's prefix."""
    if workload is None:
        return []
    if workload.fd:
        lhs, rhs = workload.fd
        return [O("sorted_normalize", lhs, *rhs, keys=[lhs])]
    return [O("group", c, keys=workload.runs[: k + 1]) for k, c in enumerate(workload.runs) if c in columns]


def value_operators(facts: Facts, column: str, estimated: bool = False) -> list[Operator]:
    """The fine method that should take the fewest bits for a value of a column."""
    x = facts.of(column)
    for p in facts.pairs:
        if p.column == column and x.kind == "date":
            return [O("calendar", column, ref=p.ref, months=p.months)]
    options: list[tuple[float, list[Operator]]] = []
    if x.values is not None and len(x.values):
        table = sum(len(str(v)) + 4 for v in x.values) * 8 / max(1, facts.rows)
        options.append((width_of(len(x.values) - 1) + table, [O("dictionary", column, values=x.values)]))
    if x.low is not None and x.high is not None and x.kind not in ("string", "binary", "double"):
        width = width_of(x.high - x.low)
        options.append((width, [O("offset", column, base=x.low, width=width)]))
    if x.kind == "string" and x.prefix is not None and x.high is not None:
        options.append((width_of(x.high), [O("affix_int", column, prefix=x.prefix, digits=x.digits or 0)]))
    if x.alphabet and x.kind == "string":
        options.append((4.0 * (x.max_chars or x.avg_bytes), [O("nibble", column, alphabet=x.alphabet)]))
    if x.kind == "string":
        options.append((8 * x.avg_bytes + 8, [O("suppress_spaces", column)]))
    return min(options, key=lambda o: o[0])[1] if options else []


def plan_fine(df: DataFrame, facts: Facts, workload: Workload | None, grouping: bool = True, column_lz: bool = False) -> CompressionPlan:
    ops = run_operators(workload, df.columns) if grouping else []
    for c in df.columns:
        ops += value_operators(facts, c)
    if column_lz:
        ops += [O("lz77", c, granularity="COLUMN") for c in df.columns]
    return CompressionPlan(tuple(ops))


def plan_column_lz(df: DataFrame) -> CompressionPlan:
    return CompressionPlan(tuple(O("lz77", c, granularity="COLUMN") for c in df.columns))


def _text(c: str, t: T.DataType) -> Column:
    """A cell as the text that a general tool sees; every text leads back to its value."""
    column = F.col(f"`{c}`")
    if isinstance(t, T.BinaryType):
        return F.base64(column)
    if isinstance(t, (T.ArrayType, T.StructType, T.MapType)):
        return F.to_json(F.struct(column.alias("x")), {"ignoreNullFields": "false"})
    if isinstance(t, T.TimestampType):
        return F.unix_micros(column).cast("string")
    return column.cast("string")


def _value(text: Column, t: T.DataType, null: Column) -> Column:
    if isinstance(t, T.BinaryType):
        return F.unbase64(text)
    if isinstance(t, (T.ArrayType, T.StructType, T.MapType)):
        return F.when(~null, F.from_json(text, T.StructType([T.StructField("x", t)]))["x"])
    if isinstance(t, T.TimestampType):
        return F.timestamp_micros(text.cast("long"))
    return text.cast(t)


def as_text_rows(df: DataFrame) -> DataFrame:
    """One text for each row: what a general tool sees. The delimiter and the escape within a cell are escaped."""
    cells = []
    for f in df.schema.fields:
        safe = F.replace(F.replace(_text(f.name, f.dataType), F.lit(ESCAPE), F.lit(ESCAPE + "0")), F.lit(DELIMITER), F.lit(ESCAPE + "1"))
        cells.append(F.when(F.col(f"`{f.name}`").isNull(), F.lit(NULL)).otherwise(safe))
    return df.select(F.concat_ws(DELIMITER, *cells).alias(ROW))


def from_text_rows(rows: DataFrame, schema: T.StructType) -> DataFrame:
    """The rows again, with other columns of `rows` kept. No escape is part of a cell, so two replacements undo them."""
    parts, out = F.split(F.col(ROW), DELIMITER, -1), [c for c in rows.columns if c != ROW]
    for k, f in enumerate(schema.fields):
        null = parts[k] == NULL
        plain = F.replace(F.replace(F.when(~null, parts[k]), F.lit(ESCAPE + "1"), F.lit(DELIMITER)), F.lit(ESCAPE + "0"), F.lit(ESCAPE))
        out.append(_value(plain, f.dataType, null).alias(f.name))
    return rows.select(*out)


def as_text_columns(df: DataFrame) -> DataFrame:
    return df.select(*[_text(f.name, f.dataType).alias(f.name) for f in df.schema.fields])


def from_text_columns(texts: DataFrame, schema: T.StructType) -> DataFrame:
    return texts.select(*[_value(F.col(f"`{f.name}`"), f.dataType, F.col(f"`{f.name}`").isNull()).alias(f.name) for f in schema.fields])


def row_plan(page_bytes: str = "RELATION", backend: str = "deflate") -> CompressionPlan:
    return CompressionPlan.of(O("lz77", ROW, granularity=page_bytes, backend=backend, level=1 if backend == "fixed" else 6))


class Compressed:
    """A compressed result with the way back to its own rows."""

    def __init__(self, table: CompressedTable, back, raw: DataFrame):
        self.table, self._back, self.schema = table, back, raw.schema

    def rows(self) -> DataFrame:
        return self._back()

    def stats(self) -> DataFrame:
        return self.table.stats()


def sorted_rows(df: DataFrame, order: tuple[str, ...] | None) -> DataFrame:
    """df in its order; None for rows that already are."""
    from planpress.plans.execute import in_order

    return df if order is None else in_order(df, order)


def fetched(family: str, built: Compressed, rows: DataFrame, columns: list[str] | None = None) -> DataFrame:
    """row_no and columns of the tuples with these numbers, from any family's pages."""
    from planpress.plans.access import fetch_rows

    if family in TEXT_PAGES:
        found = from_text_rows(fetch_rows(built.table, rows, [ROW], TEXT_PAGES[family]), built.schema)
        return found.select("row_no", *columns) if columns else found
    return fetch_rows(built.table, rows, columns)


def build(
    family: str,
    df: DataFrame,
    facts: Facts | None,
    workload: Workload | None,
    order: tuple[str, ...] | None,
) -> Compressed:
    """A family's plan, run on a result."""
    from planpress.plans.execute import decompress

    if family == "NONE":
        table = execute(CompressionPlan(), df, order)
        return Compressed(table, lambda: decompress(table), df)
    if family in ("WHOLE_LZ", "PAGE_LZ", "DEVICE_PAGE"):
        plan = row_plan({"WHOLE_LZ": "RELATION"}.get(family, "PAGE_COLUMN"), "fixed" if family == "DEVICE_PAGE" else "deflate")
        rows = {"WHOLE_LZ": CHAIN_ROWS, **TEXT_PAGES}[family]
        table = execute(plan, as_text_rows(sorted_rows(df, order)), None, rows)
        return Compressed(table, lambda: from_text_rows(decompress(table), df.schema), df)
    if family == "COLUMN_LZ":
        table = execute(plan_column_lz(df), as_text_columns(sorted_rows(df, order)), None)
        return Compressed(table, lambda: from_text_columns(decompress(table), df.schema), df)
    plan = plan_fine(df, facts, workload, "NOGROUP" not in family, "COLUMN_LZ" in family)
    table = execute(plan, df, order)
    return Compressed(table, lambda: decompress(table), df)


# --- the supplier query ----------------------------------------------------------------------------------------------


def plan_supplier_fine(facts: Facts, normalize: bool = True, column_lz: bool = False) -> CompressionPlan:
    """Sorted normalisation by supplier; nation by dictionary, phone and revenue by half bytes, ship date by calendar."""
    dates = facts.of("o_orderdate")
    ops = [O("sorted_normalize", "s_suppkey", "n_name", "s_phone", keys=["s_suppkey"])] if normalize else []
    ops += [
        O("offset", "s_suppkey", base=facts.of("s_suppkey").low or 0),
        O("dictionary", "n_name", values=facts.of("n_name").values or ()),
        O("nibble", "s_phone", alphabet="0123456789-"),
        O("offset", "o_orderdate", base=dates.low or 0, width=width_of((dates.high or 0) - (dates.low or 0))),
        O("calendar", "l_shipdate", ref="o_orderdate", months=3),
        O("nibble", "revenue", alphabet="0123456789."),
    ]
    if column_lz:
        ops += [O("lz77", c, granularity="COLUMN") for c in ("s_suppkey", "n_name", "s_phone", "o_orderdate", "l_shipdate", "revenue")]
    return CompressionPlan(tuple(ops))


SUPPLIER_PLANS = {
    "a": ("SUPPLIER_FINE", {}),
    "b": ("SUPPLIER_FINE_LZ", {"column_lz": True}),
    "c": ("SUPPLIER_FINE_NONORM", {"normalize": False}),
    "d": ("DEVICE_PAGE", None),
    "e": ("PAGE_LZ", None),
}


def build_supplier(letter: str, df: DataFrame, facts: Facts, order: tuple[str, ...]) -> Compressed:
    from planpress.plans.execute import decompress

    name, options = SUPPLIER_PLANS[letter]
    if options is None:
        return build(name, df, facts, None, order)
    table = execute(plan_supplier_fine(facts, **options), df, order)
    return Compressed(table, lambda: decompress(table), df)


def stack_device(table: CompressedTable, page_bytes: int = 4096) -> DataFrame:
    """Bytes that the device's own page compression keeps of a stored table's pages."""
    from planpress.operators.entropy import lz77_deflate

    blobs = table.blobs

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            sizes = []
            for row in zip(*(batch.column(k).to_pylist() for k in range(batch.num_columns)), strict=True):
                data = b"".join(row)
                pages = [data[k : k + page_bytes] for k in range(0, len(data), page_bytes)]
                sizes.append(sum(min(len(p), len(lz77_deflate(p, 1, True))) for p in pages))
            yield pa.RecordBatch.from_arrays([pa.array(sizes, pa.int64())], names=["bytes"])

    return table.pages.select(*[f"`{c}`" for c in blobs]).mapInArrow(run, "bytes long").agg(F.sum("bytes").alias("stacked_bytes"))
