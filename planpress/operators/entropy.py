"""Byte codecs of a page: two adaptive dictionaries, a prefix code and an arithmetic code.

The prefix and the arithmetic code use a fixed table of byte frequencies, part of a plan's metadata. A byte that the
table lacks still has a code: every byte counts at least once.
"""

from __future__ import annotations

import heapq
import zlib
from functools import lru_cache

import numpy as np

from planpress.operators.packing import read_varint, varint

# --- adaptive dictionaries -------------------------------------------------------------------------------------------


def lz77_deflate(data: bytes, level: int = 6, fixed: bool = False) -> bytes:
    """Back references over a window of 32 KB, with the usual prefix code behind them."""
    packer = zlib.compressobj(level, zlib.DEFLATED, -15, 9, zlib.Z_FIXED if fixed else zlib.Z_DEFAULT_STRATEGY)
    return packer.compress(data) + packer.flush()


def lz77_inflate(data: bytes) -> bytes:
    return zlib.decompress(data, -15)


def lz77_tokens(data: bytes, window: int = 32768, least: int = 4) -> bytes:
    """Plain back references: runs of literals and (distance, length) pairs as variable-length numbers."""
    out, literal, seen, at, n = bytearray(), bytearray(), {}, 0, len(data)

    def flush() -> None:
        if literal:
            out.extend(varint(len(literal) << 1))
            out.extend(literal)
            literal.clear()

    while at < n:
        key = data[at : at + least]
        start = seen.get(key, -1) if len(key) == least else -1
        length = 0
        if start >= 0 and at - start <= window:
            while at + length < n and data[start + length] == data[at + length]:
                length += 1
        if length >= least:
            flush()
            out.extend(varint(length << 1 | 1))
            out.extend(varint(at - start))
            for k in range(at, min(at + length, n - least + 1)):
                seen[data[k : k + least]] = k
            at += length
        else:
            seen[key] = at
            literal.append(data[at])
            at += 1
    flush()
    return bytes(out)


def lz77_from_tokens(data: bytes) -> bytes:
    out, at = bytearray(), 0
    while at < len(data):
        head, at = read_varint(data, at)
        if head & 1:
            back, at = read_varint(data, at)
            for _ in range(head >> 1):
                out.append(out[-back])
        else:
            out.extend(data[at : at + (head >> 1)])
            at += head >> 1
    return bytes(out)


def lz78(data: bytes, phrases: int = 1 << 16) -> bytes:
    """Numbers of known phrases, each with the byte that makes a new one; the table starts anew when full."""
    out, table, node = bytearray(), {}, 0
    for byte in data:
        step = table.get((node, byte))
        if step is not None:
            node = step
            continue
        out.extend(varint(node))
        out.append(byte)
        table[node, byte] = len(table) + 1
        if len(table) >= phrases:
            table.clear()
        node = 0
    if node:
        out.extend(varint(node))
    return bytes(out)


def lz78_back(data: bytes, phrases: int = 1 << 16) -> bytes:
    out, table, at = [], [b""], 0
    while at < len(data):
        node, at = read_varint(data, at)
        if at >= len(data):
            out.append(table[node])
            break
        phrase = table[node] + data[at : at + 1]
        at += 1
        out.append(phrase)
        table.append(phrase)
        if len(table) > phrases:
            table = [b""]
    return b"".join(out)


# --- prefix code -----------------------------------------------------------------------------------------------------


def weights_of(frequencies: dict[int, int]) -> tuple[int, ...]:
    """A count for each byte value, at least one."""
    return tuple(max(1, int(frequencies.get(b, 0))) for b in range(256))


@lru_cache(maxsize=64)
def prefix_lengths(weights: tuple[int, ...]) -> tuple[int, ...]:
    """Length of each byte's code."""
    heap = [(w, b, (b,)) for b, w in enumerate(weights)]
    heapq.heapify(heap)
    lengths = [0] * 256
    while len(heap) > 1:
        w1, b1, s1 = heapq.heappop(heap)
        w2, _, s2 = heapq.heappop(heap)
        for b in s1 + s2:
            lengths[b] += 1
        heapq.heappush(heap, (w1 + w2, b1, s1 + s2))
    return tuple(lengths)


@lru_cache(maxsize=64)
def prefix_codes(weights: tuple[int, ...]) -> tuple[tuple[int, int], ...]:
    """(code, length) of each byte: codes of one length follow each other."""
    lengths = prefix_lengths(weights)
    codes, code, before = [(0, 0)] * 256, 0, 0
    for length, b in sorted((n, b) for b, n in enumerate(lengths)):
        code <<= length - before
        codes[b] = (code, length)
        code, before = code + 1, length
    return tuple(codes)


@lru_cache(maxsize=64)
def _code_arrays(weights: tuple[int, ...]) -> tuple[np.ndarray, np.ndarray, dict]:
    codes = prefix_codes(weights)
    return (
        np.array([c for c, _ in codes], dtype=np.uint64),
        np.array([n for _, n in codes], dtype=np.int64),
        {(n, c): b for b, (c, n) in enumerate(codes)},
    )


def huffman(data: bytes, weights: tuple[int, ...]) -> bytes:
    """Codes one after another; the number of bytes goes in front."""
    code, size, _ = _code_arrays(weights)
    raw = np.frombuffer(data, np.uint8)
    sizes = size[raw]
    total = int(sizes.sum())
    owner = np.repeat(np.arange(len(raw)), sizes)
    place = np.arange(total) - np.repeat(np.cumsum(sizes) - sizes, sizes)
    bits = code[raw[owner]] >> (sizes[owner] - 1 - place).astype(np.uint64) & np.uint64(1)
    return varint(len(data)) + np.packbits(bits.astype(np.uint8)).tobytes()


def huffman_back(data: bytes, weights: tuple[int, ...]) -> bytes:
    known = _code_arrays(weights)[2]
    count, at = read_varint(data, 0)
    out, code, length = bytearray(), 0, 0
    bits = np.unpackbits(np.frombuffer(data, np.uint8, -1, at)).tolist() if count else []
    for bit in bits:
        code, length = code << 1 | bit, length + 1
        byte = known.get((length, code))
        if byte is not None:
            out.append(byte)
            code = length = 0
            if len(out) == count:
                break
    return bytes(out)


# --- arithmetic code -------------------------------------------------------------------------------------------------


@lru_cache(maxsize=64)
def _cumulative(weights: tuple[int, ...]) -> tuple[int, ...]:
    scale = max(1, sum(weights) >> 16)
    out = [0]
    for w in weights:
        out.append(out[-1] + max(1, w // scale))
    return tuple(out)


def arithmetic(data: bytes, weights: tuple[int, ...]) -> bytes:
    """A number inside the interval that the bytes' shares narrow, 32 bits at work; the length goes in front."""
    sums = _cumulative(weights)
    total, low, high, waiting, bits = sums[-1], 0, 0xFFFFFFFF, 0, []

    def put(bit: int) -> None:
        nonlocal waiting
        bits.append(bit)
        bits.extend([1 - bit] * waiting)
        waiting = 0

    for byte in data:
        span = high - low + 1
        high = low + span * sums[byte + 1] // total - 1
        low = low + span * sums[byte] // total
        while True:
            if high < 0x80000000:
                put(0)
            elif low >= 0x80000000:
                put(1)
                low, high = low - 0x80000000, high - 0x80000000
            elif low >= 0x40000000 and high < 0xC0000000:
                waiting += 1
                low, high = low - 0x40000000, high - 0x40000000
            else:
                break
            low, high = low << 1, high << 1 | 1
    waiting += 1
    put(0 if low < 0x40000000 else 1)
    return varint(len(data)) + np.packbits(np.array(bits, np.uint8)).tobytes()


def arithmetic_back(data: bytes, weights: tuple[int, ...]) -> bytes:
    sums = np.array(_cumulative(weights))
    count, at = read_varint(data, 0)
    bits = np.unpackbits(np.frombuffer(data, np.uint8, -1, at)).tolist() if len(data) > at else []
    bits += [0] * 40
    code, place = 0, 32
    for bit in bits[:32]:
        code = code << 1 | bit
    total, low, high, out = int(sums[-1]), 0, 0xFFFFFFFF, bytearray()
    for _ in range(count):
        span = high - low + 1
        share = ((code - low + 1) * total - 1) // span
        byte = int(np.searchsorted(sums, share, side="right")) - 1
        out.append(byte)
        high = low + span * int(sums[byte + 1]) // total - 1
        low = low + span * int(sums[byte]) // total
        while True:
            if high < 0x80000000:
                pass
            elif low >= 0x80000000:
                low, high, code = low - 0x80000000, high - 0x80000000, code - 0x80000000
            elif low >= 0x40000000 and high < 0xC0000000:
                low, high, code = low - 0x40000000, high - 0x40000000, code - 0x40000000
            else:
                break
            code = code << 1 | (bits[place] if place < len(bits) else 0)
            place += 1
            low, high = low << 1, high << 1 | 1
    return bytes(out)


def entropy_bits(weights: dict[int, int]) -> float:
    """Bits per byte that no code with this table can beat."""
    counts = np.array([w for w in weights.values() if w > 0], dtype=float)
    share = counts / counts.sum() if len(counts) else counts
    return float(-(share * np.log2(share)).sum())
