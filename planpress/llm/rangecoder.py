"""An adaptive context-mixing range coder for ids.

A block is modelled by itself, from the same beginning. Three predictions share the range at every id: order 2 names the
id that goes with the last two, order 1 the id that goes with the last one, and order 0 is a distribution over the ids
of the block so far, by their counts. How the range is shared is counted too, for each pair of confidences of the two
named ids: a share is as large as such predictions were right. A small part of the range belongs to a fixed law over all
ids, for those that are new.

For numpy a block is laid out in lanes: stretches of consecutive ids that are coded side by side, each by a range coder
of its own, from one model. The model learns from all lanes after every `STRIDE` steps, so that the decoder knows what
the coder knew.
"""

from __future__ import annotations

import struct
import zlib

import numpy as np

VOCABULARY = 1 << 16
#: Lanes of a block and steps of a lane at most: two million ids in a block.
LANES, STEPS = 4096, 512
#: Steps between lessons.
STRIDE = 4
#: The whole range has 2^28 parts; order 0 counts in 2^18, and the fixed law has the last 2^20 parts.
_WHOLE, _COUNTS, _LAW = 28, 18, 20
_NEW = (1 << _WHOLE) - (1 << _LAW)
_CONTEXTS = 1 << 17
_DIGIT, _TOP = np.uint64(16), np.uint64(44)
_LEAST = np.uint64(1 << 44)
_U = np.uint64

#: What is thought to have been seen in every state: hits of order 2, of order 1, then others.
_PRIOR = (6, 3, 20)
_TRUST = np.arange(16, dtype=np.int32)
#: By confidence: what a miss takes, then what a hit adds.
_CHANGE = np.concatenate([-(_TRUST >> 2) - 1, np.minimum(15, _TRUST + 1 + (_TRUST > 4)) - _TRUST]).astype(np.int32)


def _fixed_law() -> np.ndarray:
    """Ends of all ids' parts: early ids of a vocabulary are the more frequent ones."""
    weight = 1.0 / (np.arange(VOCABULARY) + 300.0)
    parts = (weight / weight.sum() * ((1 << _LAW) - VOCABULARY)).astype(np.int64) + 1
    parts[0] += (1 << _LAW) - parts.sum()
    return np.concatenate([[0], np.cumsum(parts)])


_FIXED = _fixed_law()


class Model:
    """What a block has taught so far. An entry is an id with its confidence below 16."""

    def __init__(self):
        self.two, self.one = np.zeros(_CONTEXTS, np.int32), np.zeros(VOCABULARY, np.int32)
        #: Place of an id among those of the block, and the ids by place.
        self.place, self.ids = np.full(VOCABULARY, -1, np.int32), np.zeros(0, np.int64)
        self.counts = np.zeros(VOCABULARY, np.int64)
        self.hits = np.empty((512, 3), np.int64)
        self.hits[:] = _PRIOR
        self.step, self.due, self.held = 0, 1, []
        self._divide()

    def _divide(self) -> None:
        """Take in what was held back: the counts, the ids' parts and the shares."""
        if self.held:
            ids, state, which = (np.concatenate(x) for x in zip(*self.held, strict=True))
            self.held = []
            self.counts += np.bincount(ids, minlength=VOCABULARY)
            self.hits += np.bincount(state * 3 + which, minlength=1536).reshape(512, 3)
            self.ids = np.flatnonzero(self.counts)
            self.place[self.ids] = np.arange(len(self.ids), dtype=np.int32)
        counts = self.counts[self.ids]
        n = len(counts)
        parts = counts * ((1 << _COUNTS) - n) // max(1, counts.sum()) + 1
        if n:
            parts[0] += (1 << _COUNTS) - parts.sum()
        self.upto = np.zeros(n + 1, np.int64)
        np.cumsum(parts, out=self.upto[1:])
        #: The place that a count of order 0 belongs to: for the decoder, made when it is asked for.
        self.owner = None
        # Order 0 keeps a part for each of its counts.
        share = np.cumsum(self.hits, axis=1)
        share = share[:, :2] * (_NEW - (1 << _LAW)) // share[:, 2:]
        self.end2, self.end1 = np.ascontiguousarray(share[:, 0]), np.ascontiguousarray(share[:, 1])

    def predict(self, last2: np.ndarray, last: np.ndarray):
        """Contexts, entries and states; the ids that are named, and the ends of their shares."""
        at = (last * 0x9E3779B1 + last2 * 0x85EBCA77 >> 7) & (_CONTEXTS - 1)
        two, one = self.two[at], self.one[last]
        id2, id1 = two >> 4, one >> 4
        state = (two & 15) << 4 | one & 15 | (id1 == id2) * np.int32(256)
        return (at, two, one, state), id2, id1, self.end2[state], self.end1[state]

    def owners(self) -> np.ndarray:
        if self.owner is None:
            self.owner = np.repeat(np.arange(len(self.ids), dtype=np.int32), np.diff(self.upto))
        return self.owner

    def learn(self, said, last: np.ndarray, ids: np.ndarray, which: np.ndarray, steps: int) -> None:
        at, two, one, state = said
        short = ids.astype(np.int32)
        self.two[at] = _next_entry(two, short)
        self.one[last] = _next_entry(one, short)
        self.held.append((ids, state, which))
        self.step += steps
        if self.step >= self.due:
            self._divide()
            self.due = self.step + min(self.step, 16)


def _next_entry(entry: np.ndarray, ids: np.ndarray) -> np.ndarray:
    """Right: more confident. Wrong: less, and replaced once there is little left."""
    case = (entry >> 4 == ids) * np.int32(16) | entry & 15
    changed = entry + _CHANGE[case]
    lost = np.flatnonzero(case < 2)
    changed[lost] = ids[lost] << 4 | 1
    return changed


def _shape(n: int) -> tuple[int, int]:
    """Lanes and steps of a block of n ids."""
    lanes = -(-n // STEPS)
    return lanes, -(-n // lanes)


def _parts(model: Model, ids: np.ndarray, id2: np.ndarray, id1: np.ndarray, end2: np.ndarray, end1: np.ndarray):
    """Start and width of ids among the 2^28 parts, and which prediction they are coded by: 0, 1, or 2 for others."""
    is2, is1 = id2 == ids, id1 == ids
    which = np.where(is2, 0, 2 - is1)
    start = np.where(is2, 0, np.where(is1, end2, end1))
    stop = np.where(is2, end2, end1)
    zero = np.flatnonzero(which == 2)
    others, base = ids[zero], end1[zero]
    place = model.place[others]
    rest = _NEW - base
    inside = base + (model.upto[place] * rest >> _COUNTS)
    start[zero], stop[zero] = inside, base + (model.upto[place + 1] * rest >> _COUNTS)
    fresh = np.flatnonzero(place < 0)
    if len(fresh):
        start[zero[fresh]] = _NEW + _FIXED[others[fresh]]
        stop[zero[fresh]] = _NEW + _FIXED[others[fresh] + 1]
    return start.view(_U), (stop - start).view(_U), which


def encode_block(ids: np.ndarray) -> bytes:
    """A block: number and checksum of ids, sizes of the lanes, their digits. At most LANES * STEPS ids."""
    head = struct.pack("<II", len(ids), zlib.crc32(ids.astype("<u4").tobytes()))
    if not len(ids):
        return head
    lanes, steps = _shape(len(ids))
    padded = np.zeros(lanes * steps, dtype=np.int64)
    padded[: len(ids)] = ids
    # Two rows of zeros stand before the first ids.
    grid = np.zeros((steps + 2, lanes), dtype=np.int64)
    grid[2:] = padded.reshape(lanes, steps).T
    model = Model()
    low, size = np.zeros(lanes, _U), np.full(lanes, 1 << 60, _U)
    # A part is at least 2^-28 of a range of 2^44 or more: two digits a step at most.
    digits, count = np.zeros((steps * 2 + 4, lanes), np.uint32), np.zeros(lanes, np.int64)
    every = np.arange(lanes)
    for step in range(0, steps, STRIDE):
        upto = min(step + STRIDE, steps)
        now, last = grid[step + 2 : upto + 2].reshape(-1), grid[step + 1 : upto + 1].reshape(-1)
        said, *named = model.predict(grid[step:upto].reshape(-1), last)
        start, width, which = _parts(model, now, *named)
        start, width = start.reshape(-1, lanes), width.reshape(-1, lanes)
        for k in range(upto - step):
            size >>= _U(_WHOLE)
            low += size * start[k]
            size *= width[k]
            small = np.flatnonzero(size < _LEAST)
            while len(small):
                some = low[small]
                digits[count[small], small] = some >> _TOP
                count[small] += 1
                low[small] = (some & (_LEAST - _U(1))) << _DIGIT
                wide = size[small] << _DIGIT
                size[small] = wide
                small = small[wide < _LEAST]
        model.learn(said, last, now, which, upto - step)
    # Any number of the last range will do: one with zeros at its end, which aren't written.
    low += _LEAST - _U(1)
    digits[count, every] = low >> _TOP
    count += 1
    digits = digits[: int(count.max())]
    for k in range(len(digits) - 1, 0, -1):
        digits[k - 1] += digits[k] >> 16
    written = (digits & 0xFFFF).astype("<u2").T
    return head + count.astype("<u2").tobytes() + written[np.arange(len(digits)) < count[:, None]].tobytes()


def decode_block(data: bytes) -> np.ndarray:
    """The ids of a block; raises ValueError where the checksum differs."""
    n, crc = struct.unpack_from("<II", data)
    if not n:
        return np.zeros(0, np.uint16)
    lanes, steps = _shape(n)
    count = np.frombuffer(data, "<u2", lanes, 8).astype(np.int64)
    stream = np.frombuffer(data, "<u2", offset=8 + 2 * lanes)
    if len(stream) != count.sum():
        raise ValueError("a block's length is wrong")
    # Digits past a lane's end are zeros: its place stays on the last of them.
    wide = int(count.max()) + 8
    digits = np.zeros((lanes, wide), np.uint16)
    digits[np.arange(wide) < count[:, None]] = stream
    digits = digits.reshape(-1).astype(_U)
    at = np.arange(lanes) * wide
    final = at + wide - 2
    # The range has 60 bits, a digit 16: four bits of a digit wait for the next one.
    code = digits[at] << _U(44) | digits[at + 1] << _U(28) | digits[at + 2] << _U(12) | digits[at + 3] >> _U(4)
    at += 3
    size = np.full(lanes, 1 << 60, _U)
    model = Model()
    grid = np.zeros((steps + 2, lanes), dtype=np.int64)
    last_part = (1 << _WHOLE) - 1
    for step in range(0, steps, STRIDE):
        upto = min(step + STRIDE, steps)
        heard = []
        for k in range(step, upto):
            said, id2, id1, end2, end1 = model.predict(grid[k], grid[k + 1])
            size >>= _U(_WHOLE)
            value = np.minimum((code // size).view(np.int64), last_part)
            is2 = value < end2
            found = np.where(is2, id2, id1).astype(np.int64)
            start, stop = np.where(is2, 0, end2), np.where(is2, end2, end1)
            zero = np.flatnonzero(value >= end1)
            which = 1 - is2.astype(np.int64)
            which[zero] = 2
            some, base = value[zero], end1[zero]
            fresh = np.flatnonzero(some >= _NEW)
            if len(model.ids):
                rest, inner = _NEW - base, some - base
                place = model.owners()[np.minimum((inner << _COUNTS) // rest, (1 << _COUNTS) - 1)]
                # Rounding may put the id one further.
                place += model.upto[place + 1] * rest >> _COUNTS <= inner
                place = np.minimum(place, len(model.ids) - 1)
                found[zero] = model.ids[place]
                start[zero], stop[zero] = base + (model.upto[place] * rest >> _COUNTS), base + (model.upto[place + 1] * rest >> _COUNTS)
            if len(fresh):
                new = np.searchsorted(_FIXED, some[fresh] - _NEW, side="right") - 1
                fresh = zero[fresh]
                found[fresh], start[fresh], stop[fresh] = new, _NEW + _FIXED[new], _NEW + _FIXED[new + 1]
            start, width = start.view(_U), (stop - start).view(_U)
            code -= size * start
            size *= width
            small = np.flatnonzero(size < _LEAST)
            while len(small):
                here = at[small]
                more = (digits[here] & _U(15)) << _U(12) | digits[here + 1] >> _U(4)
                code[small] = code[small] << _DIGIT | more
                at[small] = np.minimum(here + 1, final[small])
                wide_now = size[small] << _DIGIT
                size[small] = wide_now
                small = small[wide_now < _LEAST]
            grid[k + 2] = found
            heard.append((*said, which))
        *said, which = (np.concatenate(x) for x in zip(*heard, strict=True))
        now, last = grid[step + 2 : upto + 2].reshape(-1), grid[step + 1 : upto + 1].reshape(-1)
        model.learn(said, last, now, which, upto - step)
    ids = grid[2:].T.reshape(-1)[:n].astype(np.uint16)
    if zlib.crc32(ids.astype("<u4").tobytes()) != crc:
        raise ValueError("a block is damaged")
    return ids
