"""Every family gives back exactly what it was given, whatever the values."""

import datetime
import random
from decimal import Decimal

import numpy as np
import pytest
from pyspark.sql import functions as F

from planpress.operators import packing as P
from planpress.plans import families, knowledge
from planpress.plans.execute import execute, fetch
from planpress.plans.plan import CompressionPlan, Operator

O = Operator.of  # noqa: E741
ODD = ["a\u001fb", "\u001e", "\u001e0", "\u001e1\u001f", "\u001eN", "\\N", "\\", "", None, " x ", "äé\u0000", "1", "0"]


@pytest.fixture(scope="module")
def odd(spark):
    rows = []
    for k, t in enumerate(ODD):
        when = datetime.datetime(2020, 3, 29, 1, 59, 59, 999_999) + datetime.timedelta(hours=k)
        rows.append((k, t, bytes([31, 30, 0, 255, k]) if k % 3 else None, [1.5, float("nan"), None] if k % 2 else None, ("\u001f", k) if k % 4 else None,
                     when, Decimal("-12.30") if k else None, float(k) / 3 if k != 2 else float("-inf"), bool(k % 2)))
    return spark.createDataFrame(
        rows, "k int, t string, b binary, a array<float>, s struct<x:string,y:int>, w timestamp, d decimal(12,2), f double, g boolean"
    ).repartition(2)


def same(a, b):
    # NaN isn't itself, so arrays are compared by their texts.
    both = [x.withColumn("a", F.to_json(F.struct("a"))) for x in (a, b)]
    return both[0].exceptAll(both[1]).isEmpty() and both[1].exceptAll(both[0]).isEmpty() and a.schema.simpleString() == b.schema.simpleString()


@pytest.mark.parametrize("family", ["NONE", "WHOLE_LZ", "COLUMN_LZ", "PAGE_LZ", "DEVICE_PAGE"])
def test_plain_families(odd, family):
    assert same(families.build(family, odd, None, None, ("k",)).rows(), odd)


@pytest.mark.parametrize("family", ["FINE", "FINE_COLUMN_LZ"])
def test_fine_families(odd, family):
    assert same(families.build(family, odd, knowledge.facts_from_data(odd), None, ("k",)).rows(), odd)


def test_codes_at_positions():
    rng = np.random.default_rng(2)
    for width in (0, 1, 3, 7, 8, 13, 31, 33, 57, 60, 63, 64):
        values = rng.integers(0, 1 << 63, 200, dtype=np.uint64) >> np.uint64(1)
        values = (values if width > 62 else values & np.uint64((1 << width) - 1)).view(np.int64)
        at = rng.integers(0, 200, 300)
        wide = 63 if width > 62 else width
        assert (P.unpack_bits_at(P.pack_bits(values, wide), wide, at) == values[at]).all()
        assert (P.planes_at(P.pack_planes(values, wide), wide, 200, at) == values[at]).all()


PLANS = {
    "offset": [O("offset", "x", base=100, width=6)],
    "delta_rows": [O("delta_rows", "x")],
    "delta_cols": [O("offset", "y", base=0, width=4), O("delta_cols", "x", ref="y")],
    "zeros": [O("suppress_zeros", "x")],
    "dictionary": [O("dictionary", "t", values=("t1", "t2"))],
    "affix": [O("affix_int", "t", prefix="t", digits=0)],
    "nibble": [O("nibble", "t", alphabet="0123456789t")],
    "char_code": [O("char_code", "t", alphabet="0123456789t")],
    "spaces": [O("suppress_spaces", "t"), O("dictionary", "t", values=("t1", "t2"))],
    "equal": [O("group_equal", "t"), O("group_equal", "x")],
    "runs": [O("group", "g"), O("offset", "g", base=0, width=2), O("delta_cols", "x", ref="g")],
    "run_ref": [O("sorted_normalize", "g", "h", keys=["g"]), O("delta_cols", "h", ref="g")],
    "lz": [O("lz77", "t"), O("offset", "x", base=0)],
    "calendar": [O("calendar", "d", ref="e", months=3)],
    "huffman": [O("huffman", "t", frequencies=tuple((b, 1) for b in b"0123456789t "))],
}


@pytest.mark.parametrize("name", PLANS)
def test_single_values_are_those_of_the_page(spark, name):
    rng = random.Random(4)
    day = datetime.date(2020, 1, 31)
    rows = []
    for k in range(3000):
        t = None if rng.random() < 0.05 else "odd one" if rng.random() < 0.05 and name != "huffman" else f"t{rng.randrange(9)}"
        e = day + datetime.timedelta(days=rng.randrange(300))
        rows.append((k, k // 37, (k // 37) * 3, rng.randrange(400) if rng.random() > 0.1 else None, rng.randrange(30), t, e + datetime.timedelta(days=rng.randrange(-9, 200)), e))
    df = spark.createDataFrame(rows, "k int, g int, h int, x long, y long, t string, d date, e date")
    table = execute(CompressionPlan(tuple(PLANS[name])), df, ("k",), 512)
    slots = spark.range(200).select(F.explode(F.array(*[F.struct(F.lit(p << 0).alias("p"), (F.col("id") * 7 % 60 + p * 3).alias("slot")) for p in (0, 1)])).alias("z"))
    pages = [r.page_id for r in table.pages.select("page_id").orderBy("page_id").limit(2).collect()]
    asked = slots.select(F.element_at(F.array(*[F.lit(p) for p in pages]), (F.col("z.p") % len(pages) + 1).cast("int")).alias("page_id"), F.col("z.slot").cast("int").alias("slot")).distinct()
    found = fetch(table, asked)
    whole = {(r.page_id, r.slot): r for r in asked.collect()}
    order = sorted(rows)
    got = found.collect()
    assert len(got) == len(whole)
    # The first page holds the first rows; others follow their own key.
    by = {r[0]: r for r in order}
    assert all(tuple(r)[2:] == by[r.k] for r in got)
