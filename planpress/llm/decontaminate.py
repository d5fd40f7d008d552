"""Benchmark decontamination with a generalised suffix automaton over words.

The automaton holds every run of words of every test item. Training words stream through it; after each word the state
gives the longest run ending there that some item has. A run of ten words, or a whole shorter item, is a hit, and all
words inside are marked. Spans beyond the length limit are removed; documents that are mostly such spans go.

The items are broadcast, but only in automata of a checked size: beyond `max_words` they are split by item over several
automata, each with a narrow pass of its own that adds its marks and is staged before the next; one automaton at a time is
on the driver or in a task.

Defined results: a null text has no words; an item without words matches nothing; repeated rows and equal item_ids are
handled row by row (an item_id is listed once); an empty table of documents gives an empty result and an empty
benchmark leaves all clean; extra columns are ignored by `scan` and kept by `cleaned`.
"""

from __future__ import annotations

import hashlib

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from planpress.llm.names import unused
from planpress.session import sliced, stage

WINDOW = 10
#: Words of items in one automaton, about 200 bytes each in memory.
MAX_WORDS = 1_000_000
#: Share of hit words from which a document isn't kept at all.
COVERAGE = 0.8

# Word characters: digits, a to z after lower-casing, and all bytes of non-ASCII characters.
WORDS = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))


def words_of(text: str | None) -> list[bytes]:
    return (text or "").encode().translate(WORDS).split()


class ItemAutomaton:
    """States by number: transitions, suffix link and length, then what a match in the state means."""

    def __init__(self, items: list[tuple[object, str | None]], window: int = WINDOW):
        self.window = window
        self.next: list[dict[bytes, int]] = [{}]
        self.link, self.len = [-1], [0]
        split = [(str(item_id), words_of(text)) for item_id, text in items]
        for _, words in split:
            last = 0
            for word in words:
                last = self._extend(last, word)
        # gram[s]: the items that have the last `window` words of a match in s. ends[s]: items shorter than a window
        # that are the longest run of s. tail[s]: the nearest such state among s and its suffixes, 0 for none.
        owners: dict[int, set[str]] = {}
        self.ends: dict[int, tuple[str, ...]] = {}
        for item_id, words in split:
            at = 0
            for k, word in enumerate(words):
                at = self.next[at][word]
                if k + 1 >= window:
                    owners.setdefault(self._within(at), set()).add(item_id)
            if 0 < len(words) < window:
                self.ends[at] = (*self.ends.get(at, ()), item_id)
        self.gram: list[tuple[str, ...]] = [()] * len(self.len)
        self.tail: list[int] = [0] * len(self.len)
        for s in sorted(range(1, len(self.len)), key=self.len.__getitem__):
            if self.len[s] >= window:
                self.gram[s] = tuple(sorted(owners.get(self._within(s), ())))
            self.tail[s] = s if s in self.ends else self.tail[self.link[s]]

    def _within(self, s: int) -> int:
        """The state of the last `window` words of s."""
        while self.len[self.link[s]] >= self.window:
            s = self.link[s]
        return s

    def _clone(self, q: int, length: int) -> int:
        self.next.append(dict(self.next[q]))
        self.len.append(length)
        self.link.append(self.link[q])
        return len(self.len) - 1

    def _redirect(self, p: int, word: bytes, old: int, new: int) -> None:
        while p != -1 and self.next[p].get(word) == old:
            self.next[p][word] = new
            p = self.link[p]

    def _extend(self, last: int, word: bytes) -> int:
        q = self.next[last].get(word)
        if q is not None:
            if self.len[q] == self.len[last] + 1:
                return q
            copy = self._clone(q, self.len[last] + 1)
            self.link[q] = copy
            self._redirect(last, word, q, copy)
            return copy
        new = len(self.len)
        self.next.append({})
        self.len.append(self.len[last] + 1)
        self.link.append(0)
        p = last
        while p != -1 and word not in self.next[p]:
            self.next[p][word] = new
            p = self.link[p]
        if p != -1:
            q = self.next[p][word]
            if self.len[q] == self.len[p] + 1:
                self.link[new] = q
            else:
                copy = self._clone(q, self.len[p] + 1)
                self._redirect(p, word, q, copy)
                self.link[q] = self.link[new] = copy
        return new

    def match(self, words: list[bytes]) -> tuple[list[tuple[int, int]], set[str]]:
        """Marked spans of words, [start, end) and disjoint by growing start, and the items they come from."""
        spans: list[list[int]] = []
        items: set[str] = set()
        nexts, link, lens, window = self.next, self.link, self.len, self.window
        gram, tail = self.gram, self.tail
        state = held = 0
        root = nexts[0]
        for i, word in enumerate(words):
            to = nexts[state].get(word)
            if to is None:
                if word not in root:
                    state = held = 0
                    continue
                while to is None:
                    state = link[state]
                    to = nexts[state].get(word)
                held = lens[state]
            state, held = to, held + 1
            n = 0
            if held >= window:
                n = held
                items.update(gram[state])
            s = tail[state]
            while s:
                if lens[s] <= held:
                    n = max(n, lens[s])
                    items.update(self.ends[s])
                s = tail[link[s]]
            if n:
                start = i + 1 - n
                while spans and spans[-1][1] >= start:
                    start = min(start, spans.pop()[0])
                spans.append([start, i + 1])
        return [tuple(x) for x in spans], items


def benchmark_parts(benchmark: DataFrame, max_words: int = MAX_WORDS):
    """The items in parts of at most max_words words (one item may be longer); there always is a part."""
    part, held = [], 0
    for row in benchmark.select("item_id", "text").toLocalIterator():
        n = len(words_of(row.text))
        if part and held + n > max_words:
            yield part
            part, held = [], 0
        part.append((row.item_id, row.text))
        held += n
    yield part


def united(spans) -> list[tuple[int, int]]:
    """Disjoint spans that cover the same words."""
    out: list[list[int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [tuple(x) for x in out]


MARKS = (("starts", "array<int>"), ("ends", "array<int>"), ("items", "array<string>"))


def marked(docs: DataFrame, benchmark: DataFrame, finish, schema, window: int = WINDOW, max_words: int = MAX_WORDS) -> DataFrame:
    """docs (with a text column) with the marks of all automata, through finish(batch, starts, ends, items).

    One automaton is one narrow pass. Where the items need several, each pass but the last is staged, so neither the driver nor a
    task ever holds two of them.
    """
    spark = docs.sparkSession
    at = docs.columns.index("text")
    names = unused(docs, *(name for name, _ in MARKS))
    parts = benchmark_parts(benchmark, max_words)
    part, after, carried = next(parts), next(parts, None), False
    out = docs
    while True:
        shared, last = spark.sparkContext.broadcast(ItemAutomaton(part, window)), after is None
        if not carried and not last:
            out, carried = docs.select("*", *[F.array().cast(kind).alias(n) for n, (_, kind) in zip(names, MARKS, strict=True)]), True
        fields = out.columns

        def run(batches, shared=shared, last=last, carried=carried, fields=fields):
            for batch in sliced(batches):
                found = [shared.value.match(words_of(t.as_py())) for t in batch.column(at)]
                if carried:
                    old = zip(*(batch.column(k).to_pylist() for k in range(batch.num_columns - 3, batch.num_columns)), strict=True)
                    found = [(united([*zip(a, b, strict=True), *spans]), ids | set(c)) for (spans, ids), (a, b, c) in zip(found, old, strict=True)]
                    batch = pa.RecordBatch.from_arrays(batch.columns[:-3], names=batch.schema.names[:-3])
                starts, ends = ([[x[k] for x in spans] for spans, _ in found] for k in (0, 1))
                items = [sorted(ids) for _, ids in found]
                if last:
                    yield finish(batch, starts, ends, items)
                else:
                    marks = [pa.array(starts, pa.list_(pa.int32())), pa.array(ends, pa.list_(pa.int32())), pa.array(items, pa.list_(pa.string()))]
                    yield pa.RecordBatch.from_arrays([*batch.columns, *marks], names=fields)

        if last:
            return out.mapInArrow(run, schema)
        out = stage(out.mapInArrow(run, out.schema), "decontamination_marks")
        shared.destroy()
        part, after = after, next(parts, None)


def scan(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, max_words: int = MAX_WORDS) -> DataFrame:
    """Per document: words, hit words, and the items with occurring windows."""

    def finish(batch, starts, ends, items):
        n_words = [len(words_of(t.as_py())) for t in batch.column(1)]
        n_hit = [sum(b) - sum(a) for a, b in zip(starts, ends, strict=True)]
        return pa.RecordBatch.from_arrays(
            [
                batch.column(0).cast(pa.int64()),
                pa.array(n_words, pa.int64()),
                pa.array(n_hit, pa.int64()),
                pa.array([len(x) for x in items], pa.int64()),
                pa.array([hashlib.sha256(",".join(x).encode()).hexdigest() for x in items], pa.string()),
                pa.array([x > 0 for x in n_hit], pa.bool_()),
            ],
            names=["doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated"],
        )

    kinds = "doc_id long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean"
    return marked(docs.select("doc_id", "text"), benchmark, finish, kinds, window, max_words)


def cut(text: str, spans: list[tuple[int, int]]) -> str:
    """text without the words of the spans and what stands between them."""
    raw = text.encode()
    flat = raw.translate(WORDS)
    out, at, seen, k = [], 0, 0, 0
    starts, ends = {a for a, _ in spans}, {b for _, b in spans}
    pos, n = 0, len(flat)
    while k < len(spans) and pos < n:
        while pos < n and flat[pos] == 32:
            pos += 1
        if pos >= n:
            break
        if seen in starts:
            out.append(raw[at:pos])
        end = flat.find(b" ", pos)
        pos = n if end < 0 else end
        seen += 1
        if seen in ends:
            at, k = pos, k + 1
    out.append(raw[at:])
    return b"".join(out).decode()


def cleaned(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, coverage: float = COVERAGE, max_words: int = MAX_WORDS) -> DataFrame:
    """docs without marked spans, and without the documents that are marked beyond the coverage limit.

    n_chars, where there is one, follows a changed text.
    """
    at = docs.columns.index("text")
    n_chars = docs.columns.index("n_chars") if "n_chars" in docs.columns else None

    def finish(batch, starts, ends, items):
        keep, texts, sizes = [], [], []
        for k, (text, a, b) in enumerate(zip(batch.column(at), starts, ends, strict=True)):
            text = text.as_py()
            if a:
                if sum(b) - sum(a) > coverage * len(words_of(text)):
                    continue
                text = cut(text, list(zip(a, b, strict=True)))
            keep.append(k)
            texts.append(text)
            sizes.append(len(text) if a else None)
        columns = list(batch.take(pa.array(keep, pa.int64())).columns)
        columns[at] = pa.array(texts, batch.schema.field(at).type)
        if n_chars is not None:
            old = columns[n_chars].to_pylist()
            columns[n_chars] = pa.array([o if n is None else n for o, n in zip(old, sizes, strict=True)], batch.schema.field(n_chars).type)
        return pa.RecordBatch.from_arrays(columns, names=batch.schema.names)

    return marked(docs, benchmark, finish, docs.schema, window, max_words)
