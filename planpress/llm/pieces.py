"""Ids of whole texts by the tokenizers library, with each different piece given to it once.

A byte-level tokenizer splits a text before it merges. Where it splits depends on the classes of characters only: runs of
letters, of digits, of other marks, each with a space before it if there is one; white space by itself but for that
space; a few endings after an apostrophe. So the cuts of a stretch of texts are found by array operations, equal pieces
by Arrow's dictionary encoding, and the library sees each different piece once. The classes of characters are asked of
the library too, the first time a character is seen.

Defined results: a null text counts as empty and has no ids; equal texts have equal ids.
"""

from __future__ import annotations

from array import array
from functools import lru_cache

import numpy as np
import pyarrow as pa

LETTER, DIGIT, MARK, SPACE, UNKNOWN = range(5)
#: What is cut off after an apostrophe.
ENDINGS = ("s", "t", "m", "d", "re", "ve", "ll")


def _values(column: pa.BinaryArray) -> list[bytes]:
    data = column.buffers()[2].to_pybytes()
    ends = np.frombuffer(column.buffers()[1], dtype=np.int32)[column.offset : column.offset + len(column) + 1].tolist()
    return [data[a:b] for a, b in zip(ends, ends[1:], strict=False)]


class PieceEncoder:
    """The library's ids of whole texts, with the ids of pieces kept: those of some hundred thousand."""

    def __init__(self, path: str, keep: int = 600_000):
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.library.encode_special_tokens = True
        self.keep, self.known = keep, {}
        self.classes = np.full(0x110000, UNKNOWN, dtype=np.uint8)
        if self.library.get_vocab_size() > 1 << 16:
            raise ValueError("ids of more than 16 bits")
        # The model names a byte by a character: those that can be seen by themselves, the others by the next free ones.
        seen = [*range(33, 127), *range(161, 173), *range(174, 256)]
        others = (b for b in range(256) if b not in seen)
        self.names = {b: chr(b) for b in seen} | {b: chr(256 + k) for k, b in enumerate(others)}

    def _class(self, char: str) -> int:
        """The class of a character: that whose run it prolongs."""
        split = self.library.pre_tokenizer.pre_tokenize_str
        for kind, before in ((LETTER, "a"), (DIGIT, "1"), (MARK, "!")):
            if len(split(before + char)) == 1:
                return kind
        return SPACE

    def _classes(self, points: np.ndarray) -> np.ndarray:
        found = self.classes[points]
        if (found == UNKNOWN).any():
            for point in np.unique(points[found == UNKNOWN]).tolist():
                self.classes[point] = self._class(chr(point))
            found = self.classes[points]
        return found

    def cuts(self, points: np.ndarray, edges: np.ndarray) -> np.ndarray:
        """Where pieces of the texts side by side begin. points: code points; edges: starts of texts that aren't empty."""
        kind = self._classes(points)
        begins = np.empty(len(points), dtype=bool)
        begins[0] = True
        np.not_equal(kind[1:], kind[:-1], out=begins[1:])
        begins[edges] = True
        starts = np.flatnonzero(begins)
        # White space before something else in the same text: its last character is cut off, and a space joins what follows.
        run = np.flatnonzero(kind[starts[:-1]] == SPACE)
        run = run[~np.isin(starts[run + 1], edges, assume_unique=True)] if len(run) else run
        follow = starts[run + 1]
        last = follow - 1
        begins[last] = True
        joins = points[last] == 32
        begins[follow[joins]] = False
        # An apostrophe that begins a piece takes its ending along; the rest of the letters is a piece of its own.
        quote = np.flatnonzero((points[:-1] == 39) & begins[:-1])
        for ending in ENDINGS if len(quote) else ():
            n = len(ending)
            at = quote[quote + n < len(points)]
            for k, c in enumerate(ending):
                at = at[(points[at + 1 + k] == ord(c))]
            if n > 1:
                at = at[~begins[at + 2]]
            at = at[~np.isin(at + 1, edges)]
            begins[at + 1] = False
            after = at + 1 + n
            begins[after[after < len(points)]] = True
            quote = np.setdiff1d(quote, at, assume_unique=True)
        return np.flatnonzero(begins)

    def _learn(self, new: list[bytes]) -> list[bytes]:
        """Ask the library's model to merge pieces."""
        merge, names = self.library.model.tokenize, self.names
        found = [array("H", [token.id for token in merge(p.decode("latin-1").translate(names))]).tobytes() for p in new]
        self.known.update(zip(new, found, strict=True))
        return found

    def encode(self, texts: pa.Array, end_id: int) -> tuple[np.ndarray, np.ndarray]:
        """All ids of the texts, each text's followed by the end id, and the texts' numbers of ids."""
        texts = texts.cast(pa.large_binary()).fill_null(b"")
        ends = np.frombuffer(texts.buffers()[1], dtype=np.int64)[texts.offset : texts.offset + len(texts) + 1]
        data = np.frombuffer(texts.buffers()[2] or b"", dtype=np.uint8)[ends[0] : ends[-1]]
        ends = ends - ends[0]
        if not len(data):
            return np.full(len(texts), end_id, dtype=np.uint16), np.ones(len(texts), dtype=np.int64)
        if (data < 128).all():
            points, places = data, None
        else:
            points = np.frombuffer(data.tobytes().decode().encode("utf-32-le"), dtype=np.uint32)
            # Bytes that don't continue a character begin one.
            places = np.flatnonzero((data & 0xC0) != 0x80)
        edges = ends[:-1][ends[:-1] < ends[1:]]
        cuts = self.cuts(points, edges if places is None else np.searchsorted(places, edges))
        offsets = np.empty(len(cuts) + 1, dtype=np.int32)
        offsets[:-1], offsets[-1] = cuts if places is None else places[cuts], len(data)
        pieces = pa.Array.from_buffers(pa.binary(), len(cuts), [None, pa.py_buffer(offsets), pa.py_buffer(data)]).dictionary_encode()
        which, kinds = pieces.indices.to_numpy(), _values(pieces.dictionary)
        if len(self.known) > self.keep:
            self.known.clear()
        coded = list(map(self.known.get, kinds))
        missing = [k for k, ids in enumerate(coded) if ids is None]
        for k, ids in zip(missing, self._learn([kinds[k] for k in missing]), strict=True):
            coded[k] = ids
        sizes = np.fromiter(map(len, coded), dtype=np.int64, count=len(coded)) // 2
        flat = np.frombuffer(b"".join([*coded, array("H", [end_id]).tobytes()]), dtype=np.uint16)
        # Pieces before the end of each text, then the end id as one more piece.
        upto = np.searchsorted(offsets[:-1], ends[1:])
        which = np.insert(which.astype(np.int64), upto, len(coded))
        sizes = np.append(sizes, 1)
        first = np.cumsum(sizes) - sizes
        n = sizes[which]
        done = np.cumsum(n)
        ids = flat[np.repeat(first[which] - (done - n), n) + np.arange(done[-1])]
        closing = done[upto + np.arange(len(upto))]
        return ids, np.diff(closing, prepend=0)


@lru_cache(maxsize=2)
def encoder_of(path: str) -> PieceEncoder:
    """One encoder for each worker process: tasks that follow find its pieces."""
    return PieceEncoder(path)
