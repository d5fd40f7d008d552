"""Value-level encodings as Catalyst expressions: they stay inside whole-stage code generation.

The page codecs do the same work with packing; these forms serve SQL users, checks against another engine, and plans
that store codes in plain Parquet.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def bits(low: Column, high: Column) -> Column:
    """Bits for the whole numbers from low to high."""
    span = high - low
    return F.when(span == 0, F.lit(0)).otherwise(F.length(F.bin(span)))


def offset(c: Column, base) -> Column:
    return c - F.lit(base)


def offset_bytes(c: Column, base: int, size: int) -> Column:
    """The offset in whole bytes."""
    return F.unhex(F.lpad(F.hex((c - base).cast("long")), 2 * size, "0"))


def offset_back(b: Column, base: int) -> Column:
    return F.conv(F.hex(b), 16, 10).cast("long") + base


def offset_patched(c: Column, base: int, width: int) -> tuple[Column, Column]:
    """The code, zero where it doesn't fit, and the value where it doesn't."""
    fits = (c - base).between(0, (1 << width) - 1)
    return F.when(fits, c - base).otherwise(0), F.when(~fits, c)


def delta_rows(c: str, page: str, row: str) -> Column:
    """Difference to the value before; the first of a page is kept whole."""
    return F.col(c) - F.coalesce(F.lag(c).over(Window.partitionBy(page).orderBy(row)), F.lit(0))


def delta_rows_back(d: str, page: str, row: str) -> Column:
    return F.sum(d).over(Window.partitionBy(page).orderBy(row).rowsBetween(Window.unboundedPreceding, 0))


def delta_days(c: Column, ref: Column) -> Column:
    return F.datediff(c, ref)


def calendar(c: Column, ref: Column) -> Column:
    """Month gap times 32 plus day of the month from zero."""
    gap = (F.year(c) * 12 + F.month(c)) - (F.year(ref) * 12 + F.month(ref))
    return gap * 32 + F.dayofmonth(c) - 1


def calendar_back(code: Column, ref: Column) -> Column:
    first = F.add_months(F.trunc(ref, "MM"), F.shiftright(code, 5))
    return F.date_add(first, (code.bitwiseAND(F.lit(31))).cast("int"))


def suppress_zeros(c: Column) -> Column:
    """Bytes without leading zeros; for values from zero up."""
    digits = F.hex(c)
    return F.when(c == 0, F.lit(b"")).otherwise(F.unhex(F.when(F.length(digits) % 2 == 1, F.concat(F.lit("0"), digits)).otherwise(digits)))


def suppress_zeros_back(b: Column) -> Column:
    return F.when(F.octet_length(b) == 0, F.lit(0).cast("long")).otherwise(F.conv(F.hex(b), 16, 10).cast("long"))


def suppress_spaces(c: Column) -> tuple[Column, Column, Column]:
    """Spaces before, text, spaces after."""
    core = F.ltrim(F.rtrim(c))
    lead = F.length(c) - F.length(F.ltrim(c))
    return lead, core, F.length(c) - lead - F.length(core)


def suppress_spaces_back(lead: Column, core: Column, trail: Column) -> Column:
    return F.concat(F.call_function("repeat", F.lit(" "), lead), core, F.call_function("repeat", F.lit(" "), trail))


def dictionary(c: Column, values: list) -> Column:
    """Code of a value in a small fixed table."""
    return F.element_at(F.create_map(*[x for k, v in enumerate(values) for x in (F.lit(v), F.lit(k))]), c)


def dictionary_table(df: DataFrame, c: str) -> DataFrame:
    """(value, code) over a large domain: for a join in place of a literal map. Codes follow the order of values.

    The rank runs over distinct values, range partition by range partition, not in one task.
    """
    values = df.select(c).where(F.col(c).isNotNull()).distinct().repartitionByRange(c).withColumn("part", F.spark_partition_id())
    counted = values.groupBy("part").agg(F.count(F.lit(1)).alias("n"))
    before = counted.withColumn("before", F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    rank = F.row_number().over(Window.partitionBy("part").orderBy(c))
    return values.withColumn("rank", rank).join(F.broadcast(before), "part").select(F.col(c).alias("value"), (F.col("before") + F.col("rank") - 1).alias("code"))


def nibble(c: Column, alphabet: str = "0123456789-.") -> Column:
    """Half a byte for each of up to fifteen characters, f for the rest of the last byte."""
    hexed = F.translate(c, alphabet, "0123456789abcde"[: len(alphabet)])
    return F.unhex(F.when(F.length(hexed) % 2 == 1, F.concat(hexed, F.lit("f"))).otherwise(hexed))


def nibble_back(b: Column, alphabet: str = "0123456789-.") -> Column:
    return F.translate(F.rtrim(F.lower(F.hex(b)), F.lit("f")), "0123456789abcde"[: len(alphabet)], alphabet)


def char_code(c: Column, alphabet: str) -> Column:
    """Places in the alphabet, as bits of equal width."""
    width = len(alphabet).bit_length()
    place = F.create_map(*[x for k, ch in enumerate(alphabet) for x in (F.lit(ch), F.lit(format(k + 1, f"0{width}b")))])
    return F.array_join(F.transform(F.filter(F.split(c, ""), lambda x: x != ""), lambda x: F.element_at(place, x)), "")


def affix_int(c: Column, prefix: str) -> Column:
    return F.substring(c, len(prefix) + 1, 1 << 20).cast("long")


def run_starts(keys: list[str], page: str, row: str) -> Column:
    """1 for the first row of each run of equal keys inside a page."""
    window = Window.partitionBy(page).orderBy(row)
    same = F.lit(True)
    for k in keys:
        same = same & F.coalesce(F.col(k).eqNullSafe(F.lag(k).over(window)), F.lit(False))
    return F.when((F.row_number().over(window) > 1) & same, 0).otherwise(1)


def fill_runs(c: str, starts: str, page: str, row: str) -> Column:
    """The value at the start of each row's run."""
    kept = F.when(F.col(starts) == 1, F.struct(F.col(c)))
    window = Window.partitionBy(page).orderBy(row).rowsBetween(Window.unboundedPreceding, 0)
    return F.last(kept, ignorenulls=True).over(window)[c]


def normalize(df: DataFrame, lhs: str, rhs: list[str]) -> tuple[DataFrame, DataFrame]:
    """Two relations: the left side with what it determines, once each, and the rest."""
    return df.select(lhs, *rhs).distinct(), df.drop(*rhs)


def denormalize(ab: DataFrame, ac: DataFrame, lhs: str, columns: list[str]) -> DataFrame:
    return ac.join(ab, lhs).select(*columns)


def register_sql(spark: SparkSession) -> None:
    """Functions for SQL users, as expressions."""
    for text in (
        "pp_width(lo BIGINT, hi BIGINT) RETURNS INT RETURN CASE WHEN hi = lo THEN 0 ELSE length(bin(hi - lo)) END",
        "pp_nibble(s STRING) RETURNS BINARY RETURN unhex(rpad(translate(s, '-.', 'ab'), 2 * int(ceil(length(s) / 2)), 'f'))",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {text}")
