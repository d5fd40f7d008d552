"""Bytes of integers: bit packing, byte planes, and bitmaps, all by numpy over a page."""

from __future__ import annotations

import numpy as np


def width_of(span: int) -> int:
    """Bits for the whole numbers 0 to span: 0 for a single value."""
    return int(span).bit_length()


def zigzag(values: np.ndarray) -> np.ndarray:
    """Signed to unsigned, small magnitudes first."""
    return (values << 1) ^ (values >> 63)


def unzigzag(values: np.ndarray) -> np.ndarray:
    return (values.view(np.uint64) >> np.uint64(1)).view(np.int64) ^ -(values & 1)


def pack_bits(values: np.ndarray, width: int) -> bytes:
    """Codes of `width` bits one after another, the highest bit first."""
    if width == 0 or not len(values):
        return b""
    shifts = np.arange(width - 1, -1, -1, dtype=np.uint64)
    bits = (values.view(np.uint64)[:, None] >> shifts) & np.uint64(1)
    return np.packbits(bits.astype(np.uint8).ravel()).tobytes()


def unpack_bits(data: bytes, width: int, count: int) -> np.ndarray:
    if width == 0:
        return np.zeros(count, dtype=np.int64)
    bits = np.unpackbits(np.frombuffer(data, np.uint8), count=width * count).reshape(count, width)
    out = np.zeros(count, dtype=np.uint64)
    for k in range(width):
        out = out << np.uint64(1) | bits[:, k].astype(np.uint64)
    return out.view(np.int64)


def unpack_at(data: bytes, width: int, position: int) -> int:
    """One code, without reading its neighbours."""
    if width == 0:
        return 0
    first, last = position * width, (position + 1) * width
    window = int.from_bytes(data[first // 8 : (last + 7) // 8], "big")
    return window >> (-last % 8) & ((1 << width) - 1)


def unpack_bits_at(data: bytes, width: int, positions: np.ndarray) -> np.ndarray:
    """Some codes, by array operations over the nine bytes that each can touch."""
    if width == 0 or not len(positions):
        return np.zeros(len(positions), dtype=np.int64)
    raw = np.frombuffer(data + bytes(9), np.uint8)
    first = positions.astype(np.int64) * width
    at, shift = first >> 3, (first & 7).astype(np.uint64)
    window = np.ascontiguousarray(raw[at[:, None] + np.arange(8)]).view(">u8").reshape(-1).astype(np.uint64)
    # numpy shifts by less than the word's width only.
    tail = (raw[at + 8].astype(np.uint64) << shift) >> np.uint64(8)
    return ((window << shift | tail) >> np.uint64(64 - width)).view(np.int64)


def pack_planes(values: np.ndarray, width: int) -> bytes:
    """Codes of whole bytes, plane by plane: like bytes stand together for a codec that follows."""
    size = (width + 7) // 8
    return values.astype(">u8").view(np.uint8).reshape(-1, 8)[:, 8 - size :].T.tobytes() if size else b""


def unpack_planes(data: bytes, width: int, count: int) -> np.ndarray:
    size = (width + 7) // 8
    wide = np.zeros((count, 8), dtype=np.uint8)
    if size:
        wide[:, 8 - size :] = np.frombuffer(data, np.uint8, size * count).reshape(size, count).T
    return wide.view(">u8").reshape(-1).astype(np.uint64).view(np.int64)


def plane_at(data: bytes, width: int, count: int, position: int) -> int:
    size = (width + 7) // 8
    return int.from_bytes(bytes(data[k * count + position] for k in range(size)), "big")


def planes_at(data: bytes, width: int, count: int, positions: np.ndarray) -> np.ndarray:
    raw, out = np.frombuffer(data, np.uint8), np.zeros(len(positions), np.uint64)
    for k in range((width + 7) // 8):
        out = out << np.uint64(8) | raw[k * count + positions].astype(np.uint64)
    return out.view(np.int64)


def bitmap(flags: np.ndarray) -> bytes:
    return np.packbits(flags).tobytes()


def flags_of(data: bytes, count: int) -> np.ndarray:
    return np.unpackbits(np.frombuffer(data, np.uint8), count=count).astype(bool)


def join_parts(*parts: bytes) -> bytes:
    """Byte strings with a length before each but the last."""
    out = []
    for part in parts[:-1]:
        out += [varint(len(part)), part]
    return b"".join([*out, parts[-1]])


def split_parts(data: bytes, count: int) -> list[bytes]:
    out, at = [], 0
    for _ in range(count - 1):
        size, at = read_varint(data, at)
        out.append(data[at : at + size])
        at += size
    return [*out, data[at:]]


def varint(value: int) -> bytes:
    out = bytearray()
    while value > 127:
        out.append(value & 127 | 128)
        value >>= 7
    return bytes([*out, value])


def read_varint(data: bytes, at: int) -> tuple[int, int]:
    value = shift = 0
    while data[at] & 128:
        value |= (data[at] & 127) << shift
        shift, at = shift + 7, at + 1
    return value | data[at] << shift, at + 1


def pack_strings(values: list[bytes]) -> bytes:
    """Lengths by their own width, then all bytes."""
    sizes = np.fromiter(map(len, values), dtype=np.int64, count=len(values))
    width = width_of(int(sizes.max())) if len(sizes) else 0
    fixed = len(sizes) > 0 and bool((sizes == sizes[0]).all())
    head = varint(len(values)) + bytes([width << 1 | fixed])
    lengths = varint(int(sizes[0])) if fixed else pack_bits(sizes, width)
    return head + lengths + b"".join(values)


def _string_places(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Starts and sizes of packed strings."""
    count, at = read_varint(data, 0)
    flag, at = data[at], at + 1
    if flag & 1:
        size, at = read_varint(data, at)
        sizes = np.full(count, size, dtype=np.int64)
    else:
        n = (count * (flag >> 1) + 7) // 8
        sizes, at = unpack_bits(data[at : at + n], flag >> 1, count), at + n
    return np.cumsum(sizes) - sizes + at, sizes


def unpack_strings(data: bytes) -> list[bytes]:
    starts, sizes = _string_places(data)
    return [data[a : a + n] for a, n in zip(starts.tolist(), sizes.tolist(), strict=True)]


def strings_at(data: bytes, positions: np.ndarray) -> list[bytes]:
    """Some strings: all lengths are read, of the bytes only these."""
    starts, sizes = _string_places(data)
    return [data[a : a + n] for a, n in zip(starts[positions].tolist(), sizes[positions].tolist(), strict=True)]
