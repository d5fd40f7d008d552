"""Removal of repeated byte strings by threshold-bounded interval expansion.

A byte goes if a string of 50 bytes that covers it also starts in a document with a smaller doc_id.

Inside a task, the candidate strings are concatenated and sorted by their first 64 bytes, which gives a
Burrows-Wheeler transform that is valid for patterns up to that length. Intervals of patterns are expanded breadth
first by one byte to the left; a boundary between two neighbours gets its common prefix length when it is first
reached, so lengths come out in growing order and the expansion stops at 50. What is still joined then shares 50 bytes,
and the least doc_id of each such group decides.

Between tasks, strings meet by the least hash of the 16-byte grams in a window (its minimiser), which equal windows have
in common. A window also has at least 17 bytes before that gram, or 18 after it, and the gram with those is what has to be
repeated: two or three words of a language are in many documents without any string of 50 bytes in common.

1. `_pack`: texts, each different one once, form blocks; a block sends the hashes of its lengthened minimisers.
2. `_repeated`: hashes seen in two documents are answered, a bit each, to the blocks that sent them.
3. `_cut`: blocks send the stretches around repeated ones, each different one once with its least doc_id, and keep where
   they are.
4. `_expand`: the transform above gives every window of the stretches its least doc_id, one share of a partition after the
   other, as runs of equal ones.
5. `_resolve`: blocks mark bytes and hash what is left. Documents without a repeated minimiser are done at step 3.

No step gathers a key's rows: blocks and partitions of hashes are sized by bytes, and what a block sends about a string
doesn't depend on how often it has it. A block sends one message to each partition and step, as any shuffle's task has a
piece for each reducer, so messages grow with the square of the input, and their time beside that of the bytes in them
matters; larger blocks and partitions make them fewer. Hashes are sent as wide as their partition's size asks for.

Defined results: a null text counts as empty; a text of fewer than 50 bytes loses nothing; of rows with equal doc_ids
the texts are separate documents none of which is smaller; a null doc_id counts as larger than all others, and the largest
long, which stands for it inside, is given back as null; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from planpress.session import drop, freed_shuffles, scratch, stage

LENGTH = 50
#: Bytes of a gram, whole words of eight: short ones are common in any language and would make all text a candidate.
GRAM = 16
#: Sorting depth of the transform; patterns may be as long.
DEPTH = 64
GAP = 0xFF  # no UTF-8 text has this byte
#: Bytes of text in a block, and of text behind each partition of hashes: for executors of three gigabytes.
BLOCK_BYTES = 4 << 20
PART_BYTES = 16 << 20
#: Bytes of text for each lengthened minimiser, about.
SPARSE = 9
#: Positions of a block that are looked at together.
RANGE = 1 << 17
#: Bytes of text behind the stretches that are sorted together.
SHARE_BYTES = 1 << 20
NULL_ID = 2**63 - 1

MESSAGE = "kind int, at long, peer long, payload binary"
TEXT, HASHES, REPLY, STRETCH, DONE, LEAST, PLACES = range(7)
_U8 = np.uint64


# --- the transform ---------------------------------------------------------------------------------------------------


def sorted_positions(text: np.ndarray) -> np.ndarray:
    """Positions of text by their next 64 bytes, cyclically, by doubling from 8."""
    n = len(text)
    ring = np.concatenate([text, np.resize(text, 8)])
    key = np.zeros(n, dtype=np.uint64)
    for k in range(8):
        key = key << _U8(8) | ring[k : k + n].astype(np.uint64)
    span = 8
    while True:
        order = np.argsort(key)
        if span >= DEPTH:
            return order
        ordered = key[order]
        rank = np.empty(n, dtype=np.uint64)
        rank[order] = np.cumsum(np.concatenate([[0], ordered[1:] != ordered[:-1]])).astype(np.uint64)
        if int(rank[order[-1]]) == n - 1:
            return order
        key = rank << _U8(32) | np.roll(rank, -(span % n))
        span *= 2


def bounded_prefixes(text: np.ndarray, order: np.ndarray, stop: int) -> np.ndarray:
    """Common prefix lengths of neighbours in order, up to stop - 1; 255 where they share stop bytes or more.

    Entry i is for the neighbours i - 1 and i; entry 0 and boundaries next to gaps that no clean pattern reaches are
    not meaningful.
    """
    n = len(text)
    before = text[order - 1]
    by_byte = np.argsort(before, kind="stable").astype(np.int32)
    step = np.empty(n, dtype=np.int32)  # where the pattern lands that is one byte longer to the left
    step[by_byte] = np.arange(n, dtype=np.int32)
    sorted_bytes = before[by_byte]
    same = sorted_bytes[1:] == sorted_bytes[:-1]
    following = np.full(n, n, dtype=np.int32)
    following[by_byte[:-1][same]] = by_byte[1:][same]
    leading = np.full(n, -1, dtype=np.int32)
    leading[by_byte[1:][same]] = by_byte[:-1][same]
    clean = before != GAP
    prefix = np.full(n + 1, 255, dtype=np.uint8)
    lows, highs = np.zeros(1, dtype=np.int32), np.full(1, n - 1, dtype=np.int32)
    for length in range(stop):
        widths = highs - lows + 1
        ends = np.cumsum(widths, dtype=np.int64)
        inside = np.arange(ends[-1] if len(ends) else 0, dtype=np.int32) + np.repeat((lows - (ends - widths)).astype(np.int32), widths)
        high = np.repeat(highs, widths)
        low = np.repeat(lows, widths)
        usable = clean[inside]
        # The last and the first place of each byte in an interval bound the longer pattern's interval; intervals of
        # different patterns don't overlap, so sorting pairs them.
        new_high = np.sort(step[inside[usable & (following[inside] > high)]])
        new_low = np.sort(step[inside[usable & (leading[inside] < low)]])
        fresh = prefix[new_high + 1] == 255
        prefix[new_high[fresh] + 1] = length
        lows, highs = new_low[fresh], new_high[fresh]
        if not len(lows):
            break
    return prefix[:n]


def least_owner(strings: list[bytes], owners: np.ndarray, length: int = LENGTH) -> list[np.ndarray]:
    """For every window of `length` bytes of each string: the least owner of a string that has it."""
    data = bytes([GAP]).join(strings) + bytes([GAP])
    text = np.frombuffer(data, dtype=np.uint8)
    sizes = np.fromiter(map(len, strings), dtype=np.int64, count=len(strings))
    order = sorted_positions(text)
    prefix = bounded_prefixes(text, order, length)
    owner = np.repeat(owners, sizes + 1)[order]
    heads = np.flatnonzero(np.concatenate([[True], prefix[1:] < length]))
    least = np.minimum.reduceat(owner, heads)
    at = np.empty(len(text), dtype=np.int64)
    at[order] = np.repeat(least, np.diff(np.append(heads, len(text))))
    starts = np.cumsum(sizes + 1) - sizes - 1
    return [at[s : s + n - length + 1] for s, n in zip(starts, sizes, strict=True)]


# --- minimisers ------------------------------------------------------------------------------------------------------


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> _U8(31))) * _U8(0x9E3779B97F4A7C15)
    x = (x ^ (x >> _U8(29))) * _U8(0xBF58476D1CE4E5B9)
    return x ^ (x >> _U8(32))


#: Low bits of a key are of the lengthened gram, those above of the gram alone: they choose partitions.
_LOW = _U8((1 << 40) - 1)
#: Low bits of a gram's value that tell its place in a range, so that the leftmost of equal ones is the least.
_PLACE = _U8((1 << 24) - 1)


def _lengthened(words: np.ndarray, at: np.ndarray, seed: np.ndarray, low: int, size: int) -> np.ndarray:
    """Hashes of `size` bytes from low on, by words of eight of which the last may overlap."""
    for k in [*range(0, size - 8, 8), size - 8] if size >= 8 else []:
        seed = _mix(seed * _U8(0x94D049BB133111EB) + words[at + (low + k)])
    return seed


class Block:
    """The texts of a block side by side, and the runs of windows with one minimiser on one side of them.

    Positions are looked at in ranges, so memory beyond the texts doesn't grow with the block or with a long text.
    """

    def __init__(self, texts: list[bytes], length: int = LENGTH):
        self.sizes = np.fromiter(map(len, texts), dtype=np.int64, count=len(texts))
        self.starts = np.cumsum(self.sizes + 1) - self.sizes - 1
        self.data = bytes([GAP]).join(texts) + bytes([GAP]) * (GRAM + length)
        total = int(self.starts[-1] + self.sizes[-1]) if len(texts) else 0
        parts = [self._runs(at, min(at + RANGE, total), length) for at in range(0, total, RANGE)]
        kinds = (np.int32, np.int64, np.int64, np.int64, np.uint64)
        joined = [np.concatenate([p[k] for p in parts]) if parts else np.zeros(0, kind) for k, kind in enumerate(kinds)]
        self.run_doc, self.run_from, self.run_to, self.run_gram, self.run_key = joined

    def _runs(self, low: int, high: int, length: int) -> tuple[np.ndarray, ...]:
        """Runs of the windows that start in [low, high): document, first byte, end, place of the minimiser, and key."""
        count = high - low + length - GRAM
        gram = np.zeros(count, dtype=np.uint64)
        for at in range(low, low + GRAM, 8):
            word = np.ndarray((count,), dtype="<u8", buffer=self.data, offset=at, strides=(1,))
            gram = _mix(gram * _U8(0x94D049BB133111EB) + word)
        least = (gram & ~_PLACE) | np.arange(count, dtype=np.uint64)
        width, want = 1, length - GRAM + 1
        while width * 2 <= want:
            least = np.minimum(least[:-width], least[width:])
            width *= 2
        if width < want:
            least = np.minimum(least[: len(least) - (want - width)], least[want - width :])
        near = slice(int(np.searchsorted(self.starts, low, side="right")) - 1, int(np.searchsorted(self.starts, high)))
        first = np.maximum(self.starts[near], low)
        last = np.minimum(self.starts[near] + self.sizes[near] - length + 1, high)
        windows = np.maximum(last - first, 0)
        doc = np.repeat(np.arange(near.start, near.stop, dtype=np.int32), windows)
        ends = np.cumsum(windows)
        place = np.arange(len(doc), dtype=np.int32) + np.repeat((first - low - (ends - windows)).astype(np.int32), windows)
        chosen = (least[place] & _PLACE).astype(np.int32)
        # Every window has `before` bytes before its minimiser or `after` bytes after it.
        before = (length - GRAM + 1) // 2
        after = length - GRAM - before + 1
        early = chosen - place >= before
        new = np.ones(len(place), dtype=bool)
        new[1:] = (chosen[1:] != chosen[:-1]) | (early[1:] != early[:-1]) | (doc[1:] != doc[:-1])
        heads = np.flatnonzero(new)
        tails = np.append(heads[1:], len(place))[: len(heads)] - 1
        at, early = chosen[heads].astype(np.int64) + low, early[heads]
        alone = _mix(gram[chosen[heads]] + _U8(0x632BE59BD9B4E019))
        words = np.ndarray((len(self.data) - 7,), dtype="<u8", buffer=self.data, strides=(1,))
        longer = np.empty(len(heads), dtype=np.uint64)
        longer[early] = _lengthened(words, at[early], alone[early], -before, before)
        longer[~early] = _lengthened(words, at[~early], ~alone[~early], GRAM, after)
        key = (alone & ~_LOW) | (_mix(longer) & _LOW)
        return doc[heads], place[heads].astype(np.int64) + low, place[tails].astype(np.int64) + low + length, at, key

    def keys(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Different keys in order, whether two documents of the block have it, and each run's place among them."""
        if not len(self.run_key):
            return self.run_key, np.zeros(0, dtype=bool), np.zeros(0, dtype=np.int64)
        order = np.argsort(self.run_key)
        key, doc = self.run_key[order], self.run_doc[order]
        new = np.ones(len(key), dtype=bool)
        new[1:] = key[1:] != key[:-1]
        heads = np.flatnonzero(new)
        index = np.empty(len(key), dtype=np.int64)
        index[order] = np.cumsum(new) - 1
        return key[heads], np.minimum.reduceat(doc, heads) != np.maximum.reduceat(doc, heads), index


def key_bytes(part_bytes: int) -> int:
    """Bytes of a hash that are sent: at most one in thirty of the keys behind a partition then matches by chance."""
    return next((b for b in (3, 4, 5) if 30 * part_bytes // SPARSE <= 1 << 8 * b), 5)


def _short(keys: np.ndarray, width: int) -> bytes:
    """The low bytes of each key; the partition stands for more. A chance match costs time only."""
    return keys.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width].tobytes()


def _parts_of(keys: np.ndarray, parts: int) -> np.ndarray:
    return ((keys >> _U8(40)) % _U8(parts)).astype(np.int64)


def _by_part(part: np.ndarray) -> list[tuple[int, np.ndarray]]:
    """Each partition with the places that have it, in order."""
    order = np.argsort(part, kind="stable")
    heads = np.flatnonzero(np.diff(part[order], prepend=-1))
    return list(zip(part[order[heads]].tolist(), np.split(order, heads[1:]), strict=True)) if len(order) else []


# --- messages --------------------------------------------------------------------------------------------------------


def _message(kind: int, at: int, peer: int, payload: bytes) -> dict:
    return {"kind": kind, "at": at, "peer": peer, "payload": payload}


_SCHEMA = pa.schema([("kind", pa.int32()), ("at", pa.int64()), ("peer", pa.int64()), ("payload", pa.binary())])


def _table(rows: list[dict]) -> pa.Table:
    return pa.Table.from_pylist(rows, _SCHEMA)


def _pack_arrays(*arrays: np.ndarray | bytes, level: int = 3) -> bytes:
    parts = [a if isinstance(a, bytes) else a.tobytes() for a in arrays]
    head = np.array([len(parts), *map(len, parts)], dtype="<i8").tobytes()
    return zstandard.ZstdCompressor(level=level).compress(head + b"".join(parts))


def _unpack_arrays(payload: bytes) -> list[bytes]:
    raw = zstandard.ZstdDecompressor().decompress(payload)
    count = int(np.frombuffer(raw, "<i8", 1)[0])
    sizes = np.frombuffer(raw, "<i8", count, 8)
    ends = np.cumsum(sizes) + 8 * (count + 1)
    return [raw[e - s : e] for s, e in zip(sizes, ends, strict=True)]


def _texts(data: bytes, sizes: np.ndarray) -> list[bytes]:
    ends = np.cumsum(sizes)
    return [data[e - s : e] for s, e in zip(sizes, ends, strict=True)]


def _pack(parts: int, length: int, width: int):
    def run(group: pa.Table) -> pa.Table:
        block = group.column("at")[0].as_py()
        ids, firsts = (group.column(k).to_pylist() for k in ("doc_id", "first"))
        # A row with `first` names the document, with its text's digest, that stands for all equal texts.
        kept = {(d, sha) for d, sha in zip(ids, firsts, strict=True) if sha is not None}
        coded = zip(ids, group.column("text").cast(pa.binary()).to_pylist(), strict=True)
        rows = sorted((d, t) for d, t in coded if t is not None and (d, hashlib.sha256(t).hexdigest()) in kept)
        texts = [t for _, t in rows]
        ids = np.array([d for d, _ in rows], dtype="<i8")
        sizes = np.array([len(t) for t in texts], dtype="<i8")
        out = [_message(TEXT, block, -1, _pack_arrays(ids, sizes, b"".join(texts), level=6))]
        keys, twice, _ = Block(texts, length).keys()
        for p, mine in _by_part(_parts_of(keys, parts)):
            out.append(_message(HASHES, p, block, _short(keys[mine], width) + np.packbits(twice[mine]).tobytes()))
        return _table(out)

    return run


def _repeated(width: int):
    kind = np.uint32 if width <= 4 else np.uint64

    def run(group: pa.Table) -> pa.Table:
        part = group.column("at")[0].as_py()
        senders = group.column("peer").to_pylist()
        payloads = group.column("payload").to_pylist()
        # n keys take width bytes each and their flags n/8.
        counts = [next(n for n in range(max(0, len(p) * 8 // (8 * width + 1) - 1), len(p) // width + 1) if width * n + (n + 7) // 8 == len(p)) for p in payloads]
        keys, flags = [], []
        for p, n in zip(payloads, counts, strict=True):
            wide = np.zeros((n, np.dtype(kind).itemsize), dtype=np.uint8)
            wide[:, :width] = np.frombuffer(p, np.uint8, width * n).reshape(n, width)
            keys.append(wide.reshape(-1).view(kind))
            flags.append(np.unpackbits(np.frombuffer(p, np.uint8, -1, width * n), count=n).astype(bool))
        every, flag = np.concatenate(keys), np.concatenate(flags)
        order = np.argsort(every)
        ordered = every[order]
        equal = ordered[1:] == ordered[:-1]
        hit = flag[order]
        hit[1:] |= equal
        hit[:-1] |= equal
        # A flag set by one block counts for all that have the key; such keys are equal neighbours anyway.
        answer = np.empty(len(every), dtype=bool)
        answer[order] = hit
        ends = np.cumsum(counts)
        return _table([_message(REPLY, s, part, np.packbits(answer[e - n : e]).tobytes()) for s, n, e in zip(senders, counts, ends, strict=True)])

    return run


def _load(group: pa.Table, but: int | None = None) -> tuple[int, np.ndarray, np.ndarray, list[bytes], dict[int, bytes]]:
    """A block's ids, sizes and texts, and the payloads of the other messages, except one kind's, by sender."""
    replies, text = {}, None
    for row in group.to_pylist():
        if row["kind"] == TEXT:
            text = row["payload"]
        elif row["kind"] != but:
            replies[row["peer"]] = row["payload"]
    ids, sizes, data = _unpack_arrays(text)
    sizes = np.frombuffer(sizes, "<i8")
    return group.column("at")[0].as_py(), np.frombuffer(ids, "<i8"), sizes, _texts(data, sizes), replies


def _stretches(block: Block, wanted: np.ndarray, shares: int) -> dict[int, dict[bytes, list[int]]]:
    """By share: the different stretches of the wanted runs, each with the first runs of its places.

    Runs next to each other with one minimiser, one for each side of it, are one stretch.
    """
    out: dict[int, dict[bytes, list[int]]] = {}
    chosen = np.flatnonzero(wanted)
    new = np.ones(len(chosen), dtype=bool)
    new[1:] = (np.diff(chosen) > 1) | (np.diff(block.run_gram[chosen]) != 0)
    heads = np.flatnonzero(new)
    first, last = chosen[heads], chosen[np.append(heads[1:], len(chosen))[: len(heads)] - 1]
    places = (_parts_of(block.run_key[first], shares), block.run_from[first], block.run_to[last], first)
    data = block.data
    for share, start, stop, run in zip(*(x.tolist() for x in places), strict=True):
        out.setdefault(share, {}).setdefault(data[start:stop], []).append(run)
    return out


def _cut(parts: int, finer: int, length: int):
    def run(group: pa.Table) -> pa.Table:
        at, ids, sizes, texts, replies = _load(group)
        block = Block(texts, length)
        keys, _, index = block.keys()
        repeated = np.zeros(len(keys), dtype=bool)
        for p, mine in _by_part(_parts_of(keys, parts)):
            if p in replies:
                repeated[mine] = np.unpackbits(np.frombuffer(replies[p], np.uint8), count=len(mine)).astype(bool)
        wanted = repeated[index]
        touched = np.zeros(len(texts), dtype=bool)
        touched[block.run_doc[wanted]] = True
        out = []
        done = np.flatnonzero(~touched)
        if len(done):
            shas = b"".join(hashlib.sha256(texts[k]).digest() for k in done)
            zeros = np.zeros(len(done), "<i8")
            out.append(_message(DONE, at, -1, _pack_arrays(ids[done], sizes[done], zeros, zeros, shas)))
        left = np.flatnonzero(touched)
        if len(left):
            out.append(_message(TEXT, at, -1, _pack_arrays(ids[left], sizes[left], b"".join(texts[k] for k in left))))
            number = np.cumsum(touched) - 1
            moved = np.cumsum(sizes[left] + 1) - sizes[left] - 1 - block.starts[left]  # the touched documents side by side
            shares = _stretches(block, wanted, parts * finer)
            mine: dict[int, list[int]] = {}
            for share in sorted(shares):
                mine.setdefault(share % parts, []).append(share)
            for p, own in mine.items():
                found = [runs for share in own for runs in shares[share].values()]
                counts = np.fromiter(map(len, found), dtype="<i4", count=len(found))
                runs = np.fromiter((r for x in found for r in x), dtype=np.int64, count=int(counts.sum()))
                doc = number[block.run_doc[runs]]
                least = np.minimum.reduceat(ids[left][doc], np.cumsum(counts) - counts).astype("<i8")
                lens = np.fromiter((len(x) for share in own for x in shares[share]), dtype="<i4", count=len(found))
                heads = np.array([[share, len(shares[share])] for share in own], dtype="<i8")
                out.append(_message(STRETCH, p, at, _pack_arrays(heads, lens, least, b"".join(x for share in own for x in shares[share]))))
                # Where they are stays with the block.
                out.append(_message(PLACES, at, p, _pack_arrays(lens, counts, doc.astype("<i4"), (block.run_from[runs] + moved[doc]).astype("<i8"))))
        return _table(out)

    return run


def _expand(length: int):
    def run(group: pa.Table) -> pa.Table:
        part = group.column("at")[0].as_py()
        peers = group.column("peer").to_pylist()
        shares: dict[int, list[tuple[int, list[bytes], list[int]]]] = {}
        for k, payload in enumerate(group.column("payload").to_pylist()):
            heads, lens, least, data = _unpack_arrays(payload)
            strings = _texts(data, np.frombuffer(lens, "<i4").astype(np.int64))
            lows, at = np.frombuffer(least, "<i8").tolist(), 0
            for share, n in np.frombuffer(heads, "<i8").reshape(-1, 2).tolist():
                shares.setdefault(share, []).append((k, strings[at : at + n], lows[at : at + n]))
                at += n
        values: list[list[np.ndarray]] = [[] for _ in peers]
        counts: list[list[np.ndarray]] = [[] for _ in peers]
        for share in sorted(shares):
            sent = shares.pop(share)
            owner: dict[bytes, int] = {}
            for _, strings, lows in sent:
                for string, low in zip(strings, lows, strict=True):
                    if owner.setdefault(string, low) > low:
                        owner[string] = low
            found = dict(zip(owner, least_owner(list(owner), np.fromiter(owner.values(), np.int64, len(owner)), length), strict=True))
            for k, strings, _ in sent:
                all_least = np.concatenate([found[x] for x in strings])
                heads = np.flatnonzero(np.concatenate([[True], all_least[1:] != all_least[:-1]]))
                values[k].append(all_least[heads])
                counts[k].append(np.diff(np.append(heads, len(all_least))).astype("<i4"))
        return _table([_message(LEAST, p, part, _pack_arrays(np.concatenate(v), np.concatenate(n))) for p, v, n in zip(peers, values, counts, strict=True)])

    return run


def _spread(least: np.ndarray, lens: np.ndarray, counts: np.ndarray, owner: np.ndarray, begins: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Where removed stretches open and close, by the least doc_id of each window of the stretches and their places."""
    windows = lens.astype(np.int64) - length + 1
    heads = np.cumsum(windows) - windows
    which = np.repeat(np.arange(len(lens)), counts)
    low, high = np.minimum.reduceat(least, heads)[which], np.maximum.reduceat(least, heads)[which]
    # All windows of a stretch go, and they are next to each other; or some of them do.
    whole, some = high < owner, np.flatnonzero((low < owner) & (high >= owner))
    n = windows[which[some]]
    inside = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
    hit = least[np.repeat(heads[which[some]], n) + inside] < np.repeat(owner[some], n)
    places = (np.repeat(begins[some], n) + inside)[hit]
    return np.concatenate([begins[whole], places]), np.concatenate([begins[whole] + lens[which[whole]], places + length])


def _resolve(length: int):
    def run(group: pa.Table) -> pa.Table:
        at, ids, sizes, texts, replies = _load(group, PLACES)
        data = np.frombuffer(bytes([GAP]).join(texts), dtype=np.uint8)
        change = np.zeros(len(data) + 1, dtype=np.int32)
        for row in group.filter(pc.equal(group.column("kind"), PLACES)).to_pylist():
            lens, counts, doc, begins = (np.frombuffer(x, t) for x, t in zip(_unpack_arrays(row["payload"]), ("<i4", "<i4", "<i4", "<i8"), strict=True))
            values, times = _unpack_arrays(replies[row["peer"]])
            least = np.repeat(np.frombuffer(values, "<i8"), np.frombuffer(times, "<i4"))
            opened, closed = _spread(least, lens, counts, ids[doc], begins, length)
            np.add.at(change, opened, 1)
            np.add.at(change, closed, -1)
        gone = np.cumsum(change, dtype=np.int32)[:-1] > 0
        removed, spans, shas = [], [], []
        starts = np.cumsum(sizes + 1) - sizes - 1
        for start, size in zip(starts.tolist(), sizes.tolist(), strict=True):
            mask = gone[start : start + size]
            removed.append(int(mask.sum()))
            spans.append(int(mask[:1].sum() + (mask[1:] & ~mask[:-1]).sum()))
            shas.append(hashlib.sha256(data[start : start + size][~mask].tobytes()).digest())
        out = _pack_arrays(ids, sizes, np.array(removed, "<i8"), np.array(spans, "<i8"), b"".join(shas))
        return _table([_message(DONE, at, -1, out)])

    return run


RESULT = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"


def _unfold(batches):
    for batch in batches:
        for payload in batch.column(0).to_pylist():
            ids, sizes, removed, spans, shas = _unpack_arrays(payload)
            numbers = [pa.array(np.frombuffer(x, "<i8")) for x in (ids, sizes, removed, spans)]
            texts = pa.array([shas[k : k + 32].hex() for k in range(0, len(shas), 32)], pa.string())
            yield pa.RecordBatch.from_arrays([*numbers, texts], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])


def _of(df: DataFrame, *kinds: int) -> DataFrame:
    return df.where(F.col("kind").isin(*kinds))


def removed(docs: DataFrame, length: int = LENGTH, block_bytes: int = BLOCK_BYTES, part_bytes: int = PART_BYTES) -> DataFrame:
    """Per document: bytes, removed bytes and runs, and the digest of what is left."""
    spark = docs.sparkSession
    text = F.coalesce(F.col("text"), F.lit(""))
    source = docs.select(F.coalesce("doc_id", F.lit(NULL_ID)).cast("long").alias("doc_id"), text.alias("text"))
    narrow = stage(
        source.select("doc_id", F.octet_length("text").cast("long").alias("n_bytes"), F.sha2("text", 256).alias("sha")), "sub_sizes"
    )
    first = narrow.groupBy("sha").agg(F.min("doc_id").alias("doc_id"), F.max("n_bytes").alias("n_bytes"))
    # Only the first of equal texts takes part; any other is found whole in it.
    firsts = stage(first, "sub_firsts")
    total = firsts.agg(F.sum("n_bytes")).first()[0] or 0
    blocks, parts, width = max(1, -(-total // block_bytes)), max(1, -(-total // part_bytes)), key_bytes(part_bytes)
    finer = max(1, part_bytes // SHARE_BYTES)
    # A text goes to the block of its document; rows without an id, or with one that many have, spread by their texts.
    at = lambda sha: F.pmod(F.xxhash64("doc_id", sha), F.lit(blocks)).alias("at")
    # Texts move once: the narrow list of firsts comes to the blocks in place of a join.
    whole = source.select(at(F.sha2("text", 256)), "doc_id", "text", F.lit(None).cast("string").alias("first")).unionByName(
        firsts.select(at(F.col("sha")), "doc_id", F.lit(None).cast("string").alias("text"), F.col("sha").alias("first"))
    )
    packed_at, cut_at = scratch(spark, "sub_packed"), scratch(spark, "sub_cut")

    with freed_shuffles(spark):
        whole.groupBy("at").applyInArrow(_pack(parts, length, width), MESSAGE).write.parquet(packed_at)
        packed = spark.read.schema(MESSAGE).parquet(packed_at)
        replies = _of(packed, HASHES).groupBy("at").applyInArrow(_repeated(width), MESSAGE)
        _of(packed, TEXT).unionByName(replies).groupBy("at").applyInArrow(_cut(parts, finer, length), MESSAGE).write.parquet(cut_at)
        drop(spark, packed_at)
        cut = spark.read.schema(MESSAGE).parquet(cut_at)
        least = _of(cut, STRETCH).groupBy("at").applyInArrow(_expand(length), MESSAGE)
        settled = _of(cut, TEXT, PLACES).unionByName(least).groupBy("at").applyInArrow(_resolve(length), MESSAGE)
        done = stage(_of(cut, DONE).unionByName(settled).select("payload").mapInArrow(_unfold, RESULT), "sub_done")
        drop(spark, cut_at)

    empty = F.lit(hashlib.sha256(b"").hexdigest())
    copy = (
        narrow.join(firsts.select("sha", F.col("doc_id").alias("first")), "sha")
        .where(F.col("doc_id") > F.col("first"))
        .select(
            "doc_id",
            "n_bytes",
            F.when(F.col("n_bytes") >= length, F.col("n_bytes")).otherwise(0).alias("n_removed"),
            F.when(F.col("n_bytes") >= length, 1).otherwise(0).cast("long").alias("n_spans"),
            F.when(F.col("n_bytes") >= length, empty).otherwise(F.col("sha")).alias("kept_sha256"),
        )
    )
    return done.unionByName(copy).withColumn("doc_id", F.nullif("doc_id", F.lit(NULL_ID)))
