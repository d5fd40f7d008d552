"""Plain versions of the operators, for small inputs."""

import base64
import hashlib
import math
import re
import struct
import zlib
from collections import Counter, defaultdict

import xxhash

BASE = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def good(kind, hit):
    digits = re.sub("[^0-9]", "", hit)
    if kind == "ip":
        return all(int(x) <= 255 for x in hit.split("."))
    if kind == "card":
        odd = sum(int(x) for x in digits[-1::-2])
        even = sum(sum(divmod(2 * int(x), 10)) for x in digits[-2::-2])
        return 13 <= len(digits) <= 19 and (odd + even) % 10 == 0
    return kind == "email" or 9 <= len(digits) <= 15


def personal(text):
    text = text or ""
    found = [(k, m.start(), m.end()) for k, p in BASE.items() for m in re.finditer(p, text) if good(k, m[0])]
    joined = ",".join(f"{k}:{a}:{b}" for k, a, b in found)
    counts = tuple(sum(1 for k, _, _ in found if k == kind) for kind in BASE)
    return counts, hashlib.sha256(joined.encode()).hexdigest(), joined


def lower(text):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")


def simhash(text, n=3):
    words = re.findall(r"[^\x20\x09-\x0D]+", lower(text))
    runs = [" ".join(words[k : k + n]) for k in range(len(words) - n + 1)] if len(words) >= n else [" ".join(words)] if words else []
    hashes = [xxhash.xxh64_intdigest(r.encode(), 42) for r in runs]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def roots(points, linked):
    """Least id of each component, where linked(a, b) tells of values."""
    ids = sorted(points)
    up = {d: d for d in ids}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            if linked(points[a], points[b]):
                x, y = root(a), root(b)
                up[max(x, y)] = min(x, y)
    return {d: root(d) for d in ids}


def shingle_set(text, n=5):
    words = lower(text).split()
    return {" ".join(words[k : k + n]) for k in range(max(1, len(words) - n + 1))} if words else set()


def kept_of_copies(docs, linked=lambda a, b: True):
    """Ids that stay if texts are held against all others. docs: {doc_id: text}; linked(a, b) tells which texts may meet."""
    sets = {d: shingle_set(t) for d, t in docs.items()}

    def near(a, b):
        x, y = sets[a], sets[b]
        return linked(docs[a], docs[b]) and (5 * len(x & y) >= 4 * len(x | y))

    found = roots({d: d for d in docs}, near)
    return sorted(d for d, r in found.items() if d == r)


def repeats(docs, length=50):
    """docs: {doc_id: bytes} -> {doc_id: (n, removed, spans, sha of the rest)}."""
    least = {}
    for d in sorted(docs, reverse=True):
        for k in range(len(docs[d]) - length + 1):
            least[docs[d][k : k + length]] = d
    out = {}
    for d, data in docs.items():
        gone = [False] * len(data)
        for k in range(len(data) - length + 1):
            if least[data[k : k + length]] < d:
                gone[k : k + length] = [True] * length
        rest = bytes(b for b, g in zip(data, gone, strict=True) if not g)
        spans = sum(1 for k, g in enumerate(gone) if g and (k == 0 or not gone[k - 1]))
        out[d] = (len(data), sum(gone), spans, hashlib.sha256(rest).hexdigest())
    return out


def leaked(text, items, window=10):
    words = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(t))
    mine = words(text)
    hit, ids = set(), set()
    for item_id, item in items:
        w = words(item)
        n = min(window, len(w))
        grams = {tuple(w[k : k + n]) for k in range(len(w) - n + 1)} if n else set()
        for k in range(len(mine) - n + 1) if n else ():
            if tuple(mine[k : k + n]) in grams:
                hit.update(range(k, k + n))
                ids.add(str(item_id))
    return len(mine), len(hit), len(ids), hashlib.sha256(",".join(sorted(ids)).encode()).hexdigest(), bool(hit)


def archived(pages):
    first, out = {}, {}
    for page_id, html in sorted(pages):
        payload = (html or "").encode()
        digest = base64.b32encode(hashlib.sha1(payload).digest()).decode()
        refers = first.get(payload)
        first.setdefault(payload, page_id)
        out[page_id] = (len(payload), digest, "response" if refers is None else "revisit", refers)
    return out


def goals(sizes, weights=(5, 2, 1), limit=3):
    """Targets by repeated resharing. sizes: {source or None: words}."""
    names = sorted((s for s in sizes if s is not None)) + ([None] if None in sizes else [])
    weight = {s: weights[k % len(weights)] for k, s in enumerate(names)}
    fixed = {}
    while True:
        free = [s for s in names if s not in fixed]
        rest = sum(sizes.values()) - sum(fixed.values())
        total = sum(weight[s] for s in free)
        share = {s: weight[s] * rest / total for s in free}
        over = [s for s in free if share[s] > limit * sizes[s]]
        if not over:
            return fixed | share
        fixed |= {s: float(limit * sizes[s]) for s in over}


def crc(text):
    return zlib.crc32((text or "").encode())


def counted(sets):
    """In how many of the sets each thing is."""
    out = Counter()
    for x in sets:
        out.update(set(x))
    return out


def grouped(pairs):
    out = defaultdict(list)
    for k, v in pairs:
        out[k].append(v)
    return out


def digest(text):
    """Quartile digest of a text, byte by byte: (bucket codes, length code, the two quartile ratios)."""
    data, counts = text.encode(), [0] * 128
    spread = [(b * 0x9E3779B97F4A7C15 & (1 << 64) - 1) >> 31 & 0xFFFFFFFF for b in range(256)]
    for salt, (second, third) in enumerate(((1, 2), (1, 3), (2, 4))):
        for k in range(len(data) - third):
            h = spread[data[k]] * 3 + spread[data[k + second]] * 0x85EBCA6B + spread[data[k + third]] * 0xC2B2AE35 + 0x27D4EB2F * salt & 0xFFFFFFFF
            h ^= h >> 15
            counts[(h * 0x2C1B3C6D & 0xFFFFFFFF) >> 25] += 1
    q1, q2, q3 = (sorted(counts)[k] for k in (31, 63, 95))
    codes = [(c > q1) + (c > q2) + (c > q3) for c in counts]
    ratios = tuple(min(15, q * 15 // max(1, q3)) for q in (q1, q2))
    return codes, min(255, int(8 * math.log2(len(data) + 1))), ratios


def digest_hex(found):
    codes, length, (a, b) = found
    body = [codes[k] << 6 | codes[k + 1] << 4 | codes[k + 2] << 2 | codes[k + 3] for k in range(0, 128, 4)]
    return bytes([length, a * 16 + b, *body]).hex()


def digest_likeness(one, other):
    gap = sum(abs(a - b) for a, b in zip(one[0], other[0], strict=True)) + min(32, 2 * abs(one[1] - other[1])) + sum(abs(a - b) for a, b in zip(one[2], other[2], strict=True))
    return 1 - min(160, gap) / 160


def gumbel(doc_id, seed):
    """The number that a document's id draws, from the same hash."""
    h = xxhash.xxh64_intdigest(str(doc_id).encode(), 42)
    h = xxhash.xxh64_intdigest(struct.pack("<i", seed), h)
    h -= (h >> 63) << 64
    return -math.log(-math.log((h % (1 << 40) + 0.5) / (1 << 40)))


def cut(text, items, window=10):
    """text without the words that occurring windows cover and what stands between them, one run after another."""
    words = [(m.start(), m.end()) for m in re.finditer(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(text))]
    mine = [lower(text)[a:b] for a, b in words]
    hit = set()
    for _, item in items:
        w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(item))
        n = min(window, len(w))
        grams = {tuple(w[k : k + n]) for k in range(len(w) - n + 1)} if n else set()
        for k in range(len(mine) - n + 1) if n else ():
            if tuple(mine[k : k + n]) in grams:
                hit.update(range(k, k + n))
    out, at = [], 0
    for k in sorted(hit):
        if k - 1 not in hit:
            out.append(text[at : words[k][0]])
        at = words[k][1]
    return "".join([*out, text[at:]]), len(hit), len(mine)
