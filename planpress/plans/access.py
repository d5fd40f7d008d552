"""Access to single tuples and stretches of a compressed result, and what an access touches."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from planpress.plans.execute import PAGE_ROWS, PART_SHIFT, CompressedTable, decompress, fetch


def part_directory(table: CompressedTable) -> DataFrame:
    """First row number and rows of each partition of pages: one row for each task that wrote."""
    parts = table.pages.groupBy(F.shiftright("page_id", PART_SHIFT).alias("part")).agg(F.sum("n_rows").alias("part_rows"))
    before = F.sum("part_rows").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1))
    return parts.withColumn("first_row", F.coalesce(before, F.lit(0)))


def locate(table: CompressedTable, rows: DataFrame, page_rows: int = PAGE_ROWS) -> DataFrame:
    """row_no to page and slot: a range join with the few partitions, then arithmetic, as pages but the last are full."""
    parts = part_directory(table)
    inside = (F.col("row_no") >= F.col("first_row")) & (F.col("row_no") < F.col("first_row") + F.col("part_rows"))
    at = F.col("row_no") - F.col("first_row")
    return rows.join(F.broadcast(parts), inside).select(
        "row_no",
        (F.shiftleft("part", PART_SHIFT) + F.floor(at / page_rows)).cast("long").alias("page_id"),
        (at % page_rows).cast("int").alias("slot"),
    )


def fetch_rows(table: CompressedTable, rows: DataFrame, columns: list[str] | None = None, page_rows: int = PAGE_ROWS) -> DataFrame:
    """row_no and the wanted columns of the tuples with these numbers in the result's order."""
    places = locate(table, rows, page_rows)
    found = fetch(table, places.select("page_id", "slot").distinct(), columns)
    return places.join(found, ["page_id", "slot"]).select("row_no", *(columns or table.codec.names))


def scan(table: CompressedTable, start: int, count: int, columns: list[str] | None = None, page_rows: int = PAGE_ROWS) -> DataFrame:
    """The tuples start to start + count - 1: each of their pages is decoded once."""
    rows = table.pages.sparkSession.range(start, start + count).select(F.col("id").alias("row_no"))
    return fetch_rows(table, rows, columns, page_rows)


def range_join(points: DataFrame, ranges: DataFrame, at: str, low: str, high: str, width: int) -> DataFrame:
    """points with the ranges that hold them. A range is listed in each bin of `width` that it touches, a point has one bin."""
    spread = ranges.select("*", F.explode(F.sequence(F.expr(f"{low} div {width}"), F.expr(f"{high} div {width}"))).alias("__bin"))
    binned = points.withColumn("__bin", F.expr(f"{at} div {width}"))
    return binned.join(spread, "__bin").where(F.col(at).between(F.col(low), F.col(high))).drop("__bin")


def access_footprint(table: CompressedTable, rows: DataFrame, page_rows: int = PAGE_ROWS) -> DataFrame:
    """Accesses, the pages they touch, and the rows and bytes of those pages."""
    places = locate(table, rows, page_rows)
    size = sum((F.octet_length(f"`{c}`") for c in table.blobs), F.lit(0))
    pages = table.pages.select("page_id", "n_rows", size.alias("bytes"))
    touched = pages.join(places.groupBy("page_id").agg(F.count(F.lit(1)).alias("n")), "page_id")
    return touched.agg(
        F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("accesses"),
        F.count(F.lit(1)).alias("pages_touched"),
        F.coalesce(F.sum("n_rows"), F.lit(0)).cast("long").alias("rows_decoded"),
        F.coalesce(F.sum("bytes"), F.lit(0)).cast("long").alias("bytes_decoded"),
    )


def block_relation(table: CompressedTable) -> DataFrame:
    """Long form: a row for each block of each page, with its column and bytes."""
    blocks = F.array(
        *[F.struct(F.lit(c[2:]).alias("col_set"), F.octet_length(f"`{c}`").alias("bytes"), F.col(f"`{c}`").alias("payload")) for c in table.blobs]
    )
    return table.pages.select("page_id", "n_rows", F.explode(blocks).alias("b")).select("page_id", "n_rows", "b.*")


def column_of(table: CompressedTable, column: str) -> DataFrame:
    """One column; the others' blocks are not read."""
    return decompress(table, [column])


def starts_of(table: CompressedTable, number: int = 0) -> DataFrame:
    """page_id, slot and 1 for the first rows of a run operator's runs."""
    import numpy as np
    import pyarrow as pa

    from planpress.operators.methods import unpack_starts

    def run(batches):
        for batch in batches:
            for row in batch.to_pylist():
                flags = unpack_starts(row[f"b:__starts_{number}"], row["n_rows"])
                n = len(flags)
                columns = [pa.array(np.full(n, row["page_id"])), pa.array(np.arange(n, dtype=np.int32)), pa.array(flags.astype(np.int32))]
                yield pa.RecordBatch.from_arrays(columns, names=["page_id", "slot", "starts"])

    return table.pages.select("page_id", "n_rows", f"`b:__starts_{number}`").mapInArrow(run, "page_id long, slot int, starts int")


def run_directory(table: CompressedTable, column: str, number: int = 0) -> DataFrame:
    """page_id, value and rows of each run of a run operator's column, from the pages: runs end with their page."""
    import numpy as np
    import pyarrow as pa
    from pyspark.sql import types as T
    from pyspark.sql.pandas.types import to_arrow_schema

    from planpress.operators.methods import unpack_starts

    codec = table.codec
    schema = T.StructType([T.StructField("page_id", T.LongType()), T.StructField("value", table.schema[column].dataType), T.StructField("run_rows", T.LongType())])
    fields, blobs = to_arrow_schema(schema), list(dict.fromkeys([*codec.blobs_of([column]), f"__starts_{number}"]))

    def run(batches):
        for batch in batches:
            for row in batch.to_pylist():
                n, found = row["n_rows"], {c: row[f"b:{c}"] for c in blobs}
                first = np.flatnonzero(unpack_starts(found[f"__starts_{number}"], n))
                values = codec.decode_at(found, n, [column], first)[column].cast(fields.field("value").type)
                columns = [pa.array(np.full(len(first), row["page_id"])), values, pa.array(np.diff(np.append(first, n)))]
                yield pa.RecordBatch.from_arrays(columns, schema=fields)

    return table.pages.select("page_id", "n_rows", *[f"`b:{c}`" for c in blobs]).mapInArrow(run, schema)


def class_directory(table: CompressedTable, column: str) -> DataFrame:
    """page_id, value, members, first and last slot of each class of equal values of a grouped column."""
    import numpy as np
    import pyarrow as pa
    from pyspark.sql import types as T
    from pyspark.sql.pandas.types import to_arrow_schema

    codec = table.codec
    value = T.StructField("value", table.schema[column].dataType)
    schema = T.StructType([T.StructField("page_id", T.LongType()), value, *(T.StructField(c, T.LongType()) for c in ("members", "first_slot", "last_slot"))])
    fields, blobs = to_arrow_schema(schema), codec.blobs_of([column])

    def run(batches):
        for batch in batches:
            for row in batch.to_pylist():
                found = codec.decode({c: row[f"b:{c}"] for c in blobs}, row["n_rows"], [column])[column].dictionary_encode()
                codes = found.indices.fill_null(len(found.dictionary)).to_numpy(zero_copy_only=False)
                known, first, members = np.unique(codes, return_index=True, return_counts=True)
                last = len(codes) - 1 - np.unique(codes[::-1], return_index=True)[1]
                values = pa.concat_arrays([found.dictionary, pa.nulls(1, found.dictionary.type)]).take(pa.array(known)).cast(fields.field("value").type)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(known), row["page_id"])), values, pa.array(members), pa.array(first), pa.array(last)], schema=fields)

    return table.pages.select("page_id", "n_rows", *[f"`b:{c}`" for c in blobs]).mapInArrow(run, schema)


def row_numbers(table: CompressedTable, places: DataFrame, slot: str, page_rows: int = PAGE_ROWS) -> DataFrame:
    """places (page_id and a slot column) with row_no: the other way of locate()."""
    parts = part_directory(table).select(F.col("part").alias("__part"), F.col("first_row").alias("__first"))
    part, page = F.shiftright("page_id", PART_SHIFT), F.col("page_id").bitwiseAND(F.lit((1 << PART_SHIFT) - 1))
    placed = places.withColumn("__part", part).join(F.broadcast(parts), "__part")
    return placed.withColumn("row_no", F.col("__first") + page * page_rows + F.col(slot)).drop("__part", "__first")
