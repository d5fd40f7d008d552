"""Page-level methods: each turns the values of a column in a page into smaller ones and back.

A vector is either an int64 array (numbers, dates, unscaled decimals, codes) or a list of byte strings. Values that a
method's metadata did not foresee, because they were only estimated, are kept aside as patches, so no plan loses data.
"""

from __future__ import annotations

import datetime
from functools import lru_cache

import numpy as np

from planpress.operators import entropy
from planpress.operators import packing as P

Vector = np.ndarray | list


# --- canonical texts -------------------------------------------------------------------------------------------------


def text_of(value: int | bytes, kind: str) -> bytes:
    """A value as its result text has it. kind is int, date, timestamp, string, or decimal(scale)."""
    if isinstance(value, bytes):
        return value
    if kind == "date":
        return (datetime.date(1970, 1, 1) + datetime.timedelta(days=int(value))).isoformat().encode()
    if kind.startswith("decimal"):
        scale = int(kind[8:-1])
        digits = str(abs(int(value))).rjust(scale + 1, "0")
        whole = digits[:-scale] + "." + digits[-scale:] if scale else digits
        return (("-" if value < 0 else "") + whole).encode()
    return str(int(value)).encode()


def texts_of(v: Vector, kind: str) -> list[bytes]:
    """All values' texts; decimals and whole numbers are written by array operations."""
    if not isinstance(v, np.ndarray) or not (kind.startswith("decimal") or kind in ("int32", "int64")):
        return [text_of(x, kind) for x in v]
    scale = int(kind[8:-1]) if kind.startswith("decimal") else 0
    if not scale:
        return [str(x).encode() for x in v.tolist()]
    unit = 10**scale
    whole, rest = np.divmod(np.abs(v), unit)
    return [b"%s%d.%0*d" % (b"-" if n else b"", a, scale, b) for n, a, b in zip((v < 0).tolist(), whole.tolist(), rest.tolist(), strict=True)]


def value_of(text: bytes, kind: str) -> int | bytes:
    """The inverse of text_of."""
    if kind in ("string", "binary"):
        return text
    if kind == "date":
        return (datetime.date.fromisoformat(text.decode()) - datetime.date(1970, 1, 1)).days
    return int(text.replace(b".", b"")) if kind.startswith("decimal") else int(text)


# --- patches ---------------------------------------------------------------------------------------------------------


def pack_patches(places: np.ndarray, values: list[bytes]) -> bytes:
    if not len(places):
        return b"\0"
    gaps = np.diff(places, prepend=0)
    return P.varint(len(places)) + b"".join(P.varint(int(g)) for g in gaps) + P.pack_strings(values)


def unpack_patches(data: bytes) -> tuple[np.ndarray, list[bytes]]:
    count, at = P.read_varint(data, 0)
    if not count:
        return np.zeros(0, np.int64), []
    gaps = []
    for _ in range(count):
        gap, at = P.read_varint(data, at)
        gaps.append(gap)
    return np.cumsum(gaps), P.unpack_strings(data[at:])


def _patch(v: Vector, bad: np.ndarray, kind: str) -> bytes:
    places = np.flatnonzero(bad)
    return pack_patches(places, [text_of(v[k], kind) for k in places.tolist()])


def _restore(out: Vector, side: bytes, kind: str) -> Vector:
    places, texts = unpack_patches(side)
    for k, text in zip(places.tolist(), texts, strict=True):
        out[k] = value_of(text, kind)
    return out


# --- methods ---------------------------------------------------------------------------------------------------------


def _months(days: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Months since 1970 and days of the month, from zero."""
    d = days.astype("datetime64[D]")
    months = d.astype("datetime64[M]")
    return months.astype(np.int64), (d - months.astype("datetime64[D]")).astype(np.int64)


def enc_offset(v, op, kind, ref):
    codes = v - op.get("base")
    limit = 1 << op.get("width") if op.get("width") is not None else 1 << 62
    bad = (codes < 0) | (codes >= limit)
    return np.where(bad, 0, codes), _patch(v, bad, kind)


def dec_offset(v, op, kind, side, ref):
    return _restore(v + op.get("base"), side, kind)


def enc_delta_rows(v, op, kind, ref):
    """Anchored at the page's first value; wraps like the machine's integers."""
    if not len(v):
        return v, b""
    return P.zigzag(np.diff(v, prepend=v[0])), int(v[0]).to_bytes(8, "big", signed=True)


def dec_delta_rows(v, op, kind, side, ref):
    if not len(v):
        return v
    return np.cumsum(P.unzigzag(v), dtype=np.int64) + np.int64(int.from_bytes(side, "big", signed=True))


def enc_delta_cols(v, op, kind, ref):
    return P.zigzag(v - ref), b""


def dec_delta_cols(v, op, kind, side, ref):
    return P.unzigzag(v) + ref


def enc_calendar(v, op, kind, ref):
    """Month gap and day of the month, five bits, relative to the other date."""
    month, day = _months(v)
    gap = month - _months(ref)[0]
    bad = (gap < 0) | (gap > op.get("months"))
    return np.where(bad, 0, gap << 5 | day), _patch(v, bad, kind)


def dec_calendar(v, op, kind, side, ref):
    month = (_months(ref)[0] + (v >> 5)).astype("datetime64[M]")
    days = month.astype("datetime64[D]").astype(np.int64) + (v & 31)
    return _restore(days, side, kind)


def enc_suppress_zeros(v, op, kind, ref):
    return [x.to_bytes((x.bit_length() + 7) // 8, "big") for x in P.zigzag(v).view(np.uint64).tolist()], b""


def dec_suppress_zeros(v, op, kind, side, ref):
    return P.unzigzag(np.array([int.from_bytes(x, "big") for x in v], dtype=np.uint64).view(np.int64))


def enc_suppress_spaces(v, op, kind, ref):
    lead = np.array([len(x) - len(x.lstrip(b" ")) for x in v], dtype=np.int64)
    core = [x.strip(b" ") for x in v]
    trail = np.array([len(x) for x in v], dtype=np.int64) - lead - np.array([len(x) for x in core], dtype=np.int64)
    return core, P.join_parts(pack_codes(lead), pack_codes(trail))


def dec_suppress_spaces(v, op, kind, side, ref):
    lead, trail = (unpack_codes(x) for x in P.split_parts(side, 2))
    return [b" " * a + x + b" " * b for a, x, b in zip(lead.tolist(), v, trail.tolist(), strict=True)]


@lru_cache(maxsize=256)
def _places(values: tuple) -> dict:
    return {x.encode() if isinstance(x, str) else x: k for k, x in enumerate(values)}


def enc_dictionary(v, op, kind, ref):
    known = _places(op.get("values"))
    codes = np.array([known.get(x, -1) for x in (v.tolist() if isinstance(v, np.ndarray) else v)], dtype=np.int64)
    bad = codes < 0
    return np.where(bad, 0, codes), _patch(v, bad, kind)


def dec_dictionary(v, op, kind, side, ref):
    values = op.get("values")
    if kind in ("string", "binary"):
        known = [x.encode() if isinstance(x, str) else x for x in values] or [b""]
        return _restore([known[k] for k in v.tolist()], side, kind)
    return _restore(np.array(values or (0,), dtype=np.int64)[v], side, kind)


def enc_affix_int(v, op, kind, ref):
    prefix, digits, known = op.get("prefix").encode(), op.get("digits"), {}
    codes, bad = np.zeros(len(v), dtype=np.int64), np.zeros(len(v), dtype=bool)
    for k, x in enumerate(v):
        code = known.get(x)
        if code is None:
            tail = x[len(prefix) :]
            fits = x.startswith(prefix) and tail.isdigit() and len(tail) < 19 and prefix + str(int(tail)).rjust(digits, "0").encode() == x
            code = known[x] = int(tail) if fits else -1
        if code < 0:
            bad[k] = True
        else:
            codes[k] = code
    return codes, _patch(v, bad, kind)


def dec_affix_int(v, op, kind, side, ref):
    prefix, digits = op.get("prefix").encode(), op.get("digits")
    return _restore([prefix + str(x).rjust(digits, "0").encode() for x in v.tolist()], side, kind)


_HEX = b"0123456789abcde"


def enc_nibble(v, op, kind, ref):
    """Half a byte for each character; the last half byte of odd lengths is filled with f.

    A page's texts are translated together; only where some have other characters they are looked at one by one.
    """
    table = bytes.maketrans(op.get("alphabet").encode(), _HEX[: len(op.get("alphabet"))])
    allowed = op.get("alphabet").encode()
    texts, bad = texts_of(v, kind), np.zeros(len(v), dtype=bool)
    if b"".join(texts).translate(None, allowed):
        bad = np.fromiter((bool(t.translate(None, allowed)) for t in texts), dtype=bool, count=len(texts))
        texts = [b"" if wrong else t for t, wrong in zip(texts, bad.tolist(), strict=True)]
    # No alphabet has the byte that marks a half to be filled.
    halves = b"".join([t + b"\xff" if len(t) & 1 else t for t in texts])
    whole = bytes.fromhex(halves.translate(table).replace(b"\xff", b"f").decode())
    ends = np.cumsum(np.fromiter((len(t) + 1 >> 1 for t in texts), dtype=np.int64, count=len(texts))).tolist()
    return [whole[a:b] for a, b in zip([0, *ends], ends, strict=False)], _patch(v, bad, kind)


def dec_nibble(v, op, kind, side, ref):
    table = bytes.maketrans(_HEX[: len(op.get("alphabet"))], op.get("alphabet").encode())
    texts = [x.hex().encode().rstrip(b"f").translate(table) for x in v]
    if kind in ("string", "binary"):
        return _restore(texts, side, kind)
    return _restore(np.array([value_of(t, kind) if t else 0 for t in texts], dtype=np.int64), side, kind)


def enc_char_code(v, op, kind, ref):
    """As many bits for each character as the alphabet needs; 0 fills the last byte."""
    alphabet = op.get("alphabet").encode()
    width, place = P.width_of(len(alphabet)), {b: k + 1 for k, b in enumerate(alphabet)}
    out, bad = [], np.zeros(len(v), dtype=bool)
    for k, x in enumerate(v):
        if x.translate(None, alphabet):
            bad[k], x = True, b""
        out.append(P.pack_bits(np.array([place[b] for b in x], dtype=np.int64), width))
    return out, _patch(v, bad, kind)


def dec_char_code(v, op, kind, side, ref):
    alphabet = b"\0" + op.get("alphabet").encode()
    width = P.width_of(len(alphabet) - 1)
    out = [bytes(alphabet[c] for c in P.unpack_bits(x, width, len(x) * 8 // width).tolist() if c) for x in v]
    return _restore(out, side, kind)


def enc_group_equal(v, op, kind, ref):
    """Value classes of a page in any order: each value once, and which class each row is in."""
    if isinstance(v, np.ndarray):
        values, codes = np.unique(v, return_inverse=True)
        return codes.astype(np.int64), values.astype("<i8").tobytes()
    values = sorted(set(v))
    known = {x: k for k, x in enumerate(values)}
    return np.array([known[x] for x in v], dtype=np.int64), P.pack_strings(values)


def dec_group_equal(v, op, kind, side, ref):
    if kind in ("string", "binary"):
        values = P.unpack_strings(side)
        return [values[k] for k in v.tolist()]
    return np.frombuffer(side, "<i8")[v].astype(np.int64)


def _weights(op) -> tuple[int, ...]:
    return entropy.weights_of(dict(op.get("frequencies") or ()))


def enc_huffman(v, op, kind, ref):
    return [entropy.huffman(x, _weights(op)) for x in v], b""


def dec_huffman(v, op, kind, side, ref):
    return [entropy.huffman_back(x, _weights(op)) for x in v]


def enc_arithmetic(v, op, kind, ref):
    return [entropy.arithmetic(x, _weights(op)) for x in v], b""


def dec_arithmetic(v, op, kind, side, ref):
    return [entropy.arithmetic_back(x, _weights(op)) for x in v]


def enc_identity(v, op, kind, ref):
    return v, b""


def dec_identity(v, op, kind, side, ref):
    return v


ENCODE = {k[4:]: f for k, f in globals().items() if k.startswith("enc_")}
DECODE = {k[4:]: f for k, f in globals().items() if k.startswith("dec_")}


#: Methods that give a single value without its neighbours; those of the second set keep patches by position.
SINGLE = frozenset(DECODE) - {"delta_rows"}
PATCHED = frozenset({"offset", "calendar", "dictionary", "affix_int", "nibble", "char_code"})


def side_at(op, side: bytes, positions: np.ndarray) -> bytes:
    """What goes with some values of a block: their patches, or their spaces."""
    if op.method == "suppress_spaces":
        return P.join_parts(*(pack_codes(codes_at(x, positions)) for x in P.split_parts(side, 2)))
    if op.method not in PATCHED:
        return side
    places, texts = unpack_patches(side)
    if not len(places):
        return side
    at = np.minimum(np.searchsorted(places, positions), len(places) - 1)
    own = np.flatnonzero(places[at] == positions)
    return pack_patches(own, [texts[k] for k in at[own].tolist()])


# --- coarse codecs ---------------------------------------------------------------------------------------------------


def coarse(data: bytes, op) -> bytes:
    """A page's bytes through an adaptive or statistical codec."""
    if op.method == "lz77":
        if op.get("backend") == "tokens":
            return entropy.lz77_tokens(data, op.get("window", 32768))
        return entropy.lz77_deflate(data, op.get("level", 6), op.get("backend") == "fixed")
    if op.method == "lz78":
        return entropy.lz78(data, op.get("phrases", 1 << 16))
    return (entropy.huffman if op.method == "huffman_page" else entropy.arithmetic)(data, _weights(op))


def uncoarse(data: bytes, op) -> bytes:
    if op.method == "lz77":
        return entropy.lz77_from_tokens(data) if op.get("backend") == "tokens" else entropy.lz77_inflate(data)
    if op.method == "lz78":
        return entropy.lz78_back(data, op.get("phrases", 1 << 16))
    return (entropy.huffman_back if op.method == "huffman_page" else entropy.arithmetic_back)(data, _weights(op))


# --- serialised vectors ----------------------------------------------------------------------------------------------


def pack_codes(codes: np.ndarray, planes: bool = False) -> bytes:
    """Count, width, and the codes as bits or, before another codec, as byte planes."""
    width = P.width_of(int(codes.view(np.uint64).max())) if len(codes) else 0
    body = P.pack_planes(codes, width) if planes else P.pack_bits(codes, width)
    return P.varint(len(codes)) + bytes([width]) + body


def unpack_codes(data: bytes, planes: bool = False) -> np.ndarray:
    count, at = P.read_varint(data, 0)
    return (P.unpack_planes if planes else P.unpack_bits)(data[at + 1 :], data[at], count)


def code_at(data: bytes, position: int, planes: bool = False) -> int:
    """One code of pack_codes()."""
    count, at = P.read_varint(data, 0)
    if planes:
        return P.plane_at(data[at + 1 :], data[at], count, position)
    return P.unpack_at(data[at + 1 :], data[at], position)


def codes_at(data: bytes, positions: np.ndarray, planes: bool = False) -> np.ndarray:
    """Some codes of pack_codes(): a few one by one, more by array operations."""
    if len(positions) < 8:
        return np.array([code_at(data, k, planes) for k in positions.tolist()], dtype=np.uint64).view(np.int64)
    count, at = P.read_varint(data, 0)
    return P.planes_at(data[at + 1 :], data[at], count, positions) if planes else P.unpack_bits_at(data[at + 1 :], data[at], positions)


def pack_plain(v: Vector, kind: str) -> bytes:
    """A vector that no method has touched: numbers as they are in memory, strings with lengths."""
    if isinstance(v, list):
        return P.pack_strings(v)
    narrow = kind in ("int32", "date")
    return P.varint(len(v)) + v.astype("<i4" if narrow else "<i8").tobytes()


def unpack_plain(data: bytes, kind: str) -> Vector:
    if kind in ("string", "binary"):
        return P.unpack_strings(data)
    count, at = P.read_varint(data, 0)
    return np.frombuffer(data, "<i4" if kind in ("int32", "date") else "<i8", count, at).astype(np.int64)


def plain_at(data: bytes, kind: str, positions: np.ndarray) -> Vector:
    if kind in ("string", "binary"):
        return P.strings_at(data, positions)
    count, at = P.read_varint(data, 0)
    return np.frombuffer(data, "<i4" if kind in ("int32", "date") else "<i8", count, at)[positions].astype(np.int64)


# --- first rows of runs ----------------------------------------------------------------------------------------------


def pack_starts(starts: np.ndarray, coarse: bool = False) -> bytes:
    """A bitmap, or the lengths of the runs where that is shorter; deflated if the run's columns are coarse anyway."""
    lengths = np.diff(np.append(np.flatnonzero(starts), len(starts)))
    options = [b"\0" + P.bitmap(starts), b"\1" + pack_codes(lengths)]
    if coarse:
        options += [bytes([o[0] | 2]) + entropy.lz77_deflate(o[1:]) for o in options]
    return min(options, key=len)


def unpack_starts(data: bytes, count: int) -> np.ndarray:
    body = entropy.lz77_inflate(data[1:]) if data[0] & 2 else data[1:]
    if not data[0] & 1:
        return P.flags_of(body, count)
    starts = np.zeros(count + 1, dtype=bool)
    lengths = unpack_codes(body)
    starts[np.cumsum(lengths) - lengths] = True
    return starts[:count]
