"""Round trips of every method on random and on awkward values."""

import datetime
from decimal import Decimal

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import types as T

from planpress.operators import entropy
from planpress.operators import packing as P
from planpress.plans.execute import PageCodec
from planpress.plans.plan import CompressionPlan, Operator

O = Operator.of  # noqa: E741
LONGS = st.integers(-(2**62), 2**62)
DATA = st.binary(max_size=400) | st.text("abc ", max_size=300).map(str.encode)


@given(st.lists(st.integers(0, 2**40), max_size=50))
def test_packing(values):
    v = np.array(values, dtype=np.int64)
    width = P.width_of(max(values, default=0))
    assert (P.unpack_bits(P.pack_bits(v, width), width, len(v)) == v).all()
    assert (P.unpack_planes(P.pack_planes(v, width), width, len(v)) == v).all()
    for k, x in enumerate(values):
        assert P.unpack_at(P.pack_bits(v, width), width, k) == x
        assert P.plane_at(P.pack_planes(v, width), width, len(v), k) == x


@given(st.lists(LONGS, max_size=20))
def test_zigzag(values):
    v = np.array(values, dtype=np.int64)
    assert (P.unzigzag(P.zigzag(v)) == v).all()


@given(DATA)
@settings(deadline=None)
def test_byte_codecs(data):
    weights = entropy.weights_of({b: data.count(b) for b in set(data[:50])})
    assert entropy.lz77_inflate(entropy.lz77_deflate(data)) == data
    assert entropy.lz77_inflate(entropy.lz77_deflate(data, 1, True)) == data
    assert entropy.lz77_from_tokens(entropy.lz77_tokens(data)) == data
    assert entropy.lz78_back(entropy.lz78(data)) == data
    assert entropy.lz78_back(entropy.lz78(data, 5), 5) == data
    assert entropy.huffman_back(entropy.huffman(data, weights), weights) == data
    assert entropy.arithmetic_back(entropy.arithmetic(data, weights), weights) == data


def test_statistical_codes_come_near_the_bound():
    data = b"aaaaaaaabbbbccd" * 200
    counts = {b: data.count(b) for b in set(data)}
    bound = entropy.entropy_bits(counts) * len(data) / 8
    weights = entropy.weights_of({b: n * 1000 for b, n in counts.items()})
    assert bound - 1 <= len(entropy.arithmetic(data, weights)) <= 1.02 * bound + 8
    assert bound - 1 <= len(entropy.huffman(data, weights)) <= 1.1 * bound + 8


def trip(kind: T.DataType, values, *ops: Operator, more=None):
    fields = [T.StructField("c", kind), *([T.StructField("r", kind)] if more is not None else [])]
    schema = T.StructType(fields)
    from pyspark.sql.pandas.types import to_arrow_schema
    import pyarrow as pa

    arrow = to_arrow_schema(schema)
    arrays = [pa.array(values, arrow.field(0).type), *([pa.array(more, arrow.field(1).type)] if more is not None else [])]
    codec = PageCodec(CompressionPlan(tuple(ops)), schema)
    blobs = codec.encode(arrays)
    back = codec.decode(blobs, len(values), schema.names)
    assert back["c"].to_pylist() == values
    return blobs


NUMBERS = [[], [5], [None], [0, 0, 0], [7, None, -3, 2**62, -(2**62)], list(range(300)), [1, 1, 2, 2, None, None, 2]]
TEXTS = [[], [""], [None], ["a", None, " b ", "   ", "ä\u0000ö", "a"], ["Customer#000000012", "Customer#13", "x"], ["12-345", "", "9"]]


@pytest.mark.parametrize("values", NUMBERS)
def test_number_methods(values):
    for op in (
        O("offset", "c", base=0),
        O("offset", "c", base=1, width=2),
        O("delta_rows", "c"),
        O("suppress_zeros", "c"),
        O("dictionary", "c", values=(1, 2)),
        O("nibble", "c", alphabet="0123456789-"),
        O("group_equal", "c"),
        O("identity", "c"),
        O("group", "c"),
        O("lz77", "c"),
        O("lz78", "c"),
    ):
        trip(T.LongType(), values, op)
    trip(T.LongType(), values, O("group", "c"), O("offset", "c", base=0), O("delta_rows", "c"), O("lz77", "c"))
    trip(T.LongType(), values, O("delta_cols", "c", ref="r"), more=[3] * len(values))


@pytest.mark.parametrize("values", TEXTS)
def test_text_methods(values):
    weights = tuple(sorted({b: 3 for b in b"abc 123-Customer#"}.items()))
    for op in (
        O("suppress_spaces", "c"),
        O("dictionary", "c", values=("a", " b ")),
        O("affix_int", "c", prefix="Customer#", digits=9),
        O("nibble", "c", alphabet="0123456789-"),
        O("char_code", "c", alphabet="0123456789-"),
        O("huffman", "c", frequencies=weights),
        O("arithmetic", "c", frequencies=weights),
        O("group_equal", "c"),
        O("huffman_page", "c", frequencies=weights),
        O("arithmetic_page", "c", frequencies=weights),
        O("group", "c"),
    ):
        trip(T.StringType(), values, op)
    trip(T.StringType(), values, O("suppress_spaces", "c"), O("dictionary", "c", values=("a", "b")), O("lz77", "c"))


def test_dates_and_the_calendar():
    ref = [datetime.date(2000, 1, 31), datetime.date(1999, 11, 30), datetime.date(1970, 1, 1), datetime.date(2020, 2, 29)]
    days = [datetime.date(2000, 4, 30), datetime.date(2000, 2, 29), datetime.date(1969, 12, 31), None]
    trip(T.DateType(), days, O("calendar", "c", ref="r", months=3), O("offset", "r", base=0), more=ref)


def test_money_and_other_types():
    trip(T.DecimalType(15, 2), [Decimal("100000.00"), None, Decimal("-0.01"), Decimal("9.90")], O("nibble", "c", alphabet="0123456789."))
    trip(T.DecimalType(15, 2), [Decimal("1.00"), Decimal("2.50")], O("offset", "c", base=100, width=8))
    trip(T.DoubleType(), [0.1, None, -1e300], O("lz77", "c"))
    trip(T.ArrayType(T.FloatType()), [[1.0, 2.0], None, []], O("lz77", "c"))
    trip(T.BooleanType(), [True, None, False], O("offset", "c", base=0, width=1))


def test_runs_restart_at_pages_and_are_kept_once():
    blobs = trip(T.LongType(), [7] * 4000, O("group", "c"))
    assert len(blobs["c"]) < 16 and len(blobs["__starts_0"]) < 10


@given(st.lists(st.none() | LONGS, max_size=60))
@settings(deadline=None, max_examples=40)
def test_random_numbers(values):
    trip(T.LongType(), values, O("group", "c"), O("offset", "c", base=-5, width=20), O("lz78", "c"))
    trip(T.LongType(), values, O("delta_rows", "c"), O("suppress_zeros", "c"))
