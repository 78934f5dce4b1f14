"""Plain Python versions of the operators' contracts, written apart from the operators."""

import hashlib
import math
import re
import zlib
from collections import Counter, defaultdict

import xxhash


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")


def lower(text):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")


def simhash(text):
    w = words(lower(text))
    grams = [" ".join(w[i : i + 4]) for i in range(len(w) - 3)] or ([" ".join(w)] if w else [])
    hashes = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
    return sum(1 << b for b in range(64) if sum(h >> b & 1 for h in hashes) * 2 > len(hashes)) if hashes else 0


def components(rows):
    """rows: (doc_id, text) -> {doc_id: (hex, component)} by comparing all pairs."""
    fp = {d: simhash(t) for d, t in rows}
    ids, root = sorted(fp), {d: d for d in fp}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            if (fp[a] ^ fp[b]).bit_count() <= 4:
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return {d: (f"{fp[d]:016x}", find(d)) for d in ids}


def _spans(pattern, text, ok, flags=0):
    return [(m.start(), m.end()) for m in re.finditer(pattern, text, flags) if ok(m)]


def secrets(text):
    text = text or ""
    assign = _spans(r"(?ai:(password|passwd|secret|token|api_?key))[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", text, lambda m: len(m[2]) >= 6)
    access = _spans(r"AKIA[A-Z0-9]+", text, lambda m: len(m[0]) >= 20)
    hexes = _spans(r"[0-9a-f]+", text, lambda m: len(m[0]) >= 24)
    every = sorted((s, k, name, e) for k, (name, found) in enumerate((("assign", assign), ("access", access), ("hex", hexes))) for s, e in found)
    listed = ",".join(f"{name}:{s}:{e}" for s, _, name, e in every)
    return len(assign), len(access), len(hexes), hashlib.sha256(listed.encode()).hexdigest(), listed


def luhn(digits):
    total = 0
    for i, c in enumerate(digits[::-1]):
        d = int(c) * (2 if i % 2 else 1)
        total += d if d < 10 else d - 9
    return total % 10 == 0


def pii(text):
    text = text or ""
    num = lambda m: re.sub("[^0-9]", "", m[0])
    kinds = {
        "email": _spans(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text, lambda m: True),
        "ip": _spans(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text, lambda m: all(int(p) <= 255 for p in m[0].split("."))),
        "card": _spans(r"[0-9]([\x20-]?[0-9])+", text, lambda m: 13 <= len(num(m)) <= 19 and luhn(num(m))),
        "phone": _spans(r"\+[0-9][\x20().0-9-]+[0-9]", text, lambda m: 9 <= len(num(m)) <= 15),
    }
    listed = [f"{k}:{s}:{e}" for k, found in kinds.items() for s, e in found]
    return [len(x) for x in kinds.values()], hashlib.sha256(",".join(listed).encode()).hexdigest(), listed


def leaks(docs, items):
    tok = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(t))
    held = defaultdict(set)
    for item, text in items:
        w = tok(text)
        for i in range(max(1, len(w) - 9) if w else 0):
            held[tuple(w[i : i + 10])].add(item)
    sizes = {len(k) for k in held}
    out = {}
    for d, text in docs:
        w, hit, found = tok(text), set(), set()
        for n in sizes:
            for i in range(len(w) - n + 1):
                if (key := tuple(w[i : i + n])) in held:
                    hit.update(range(i, i + n))
                    found |= held[key]
        ids = sorted(str(x) for x in found if x is not None)
        out[d] = (len(w), len(hit), len(ids), hashlib.sha256(",".join(ids).encode()).hexdigest(), bool(hit))
    return out


def quality(text):
    text = text or ""
    w = words(text)
    lines, seen, dup = text.split("\n"), set(), 0
    for line in lines:
        if words(line):
            dup += line in seen
            seen.add(line)
    grams = [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
    counts, covered = Counter(grams), set()
    for i, g in enumerate(grams):
        if counts[g] > 1:
            covered.update(range(i, i + 5))
    n, r = len(w), len(covered)
    return n, sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text)), dup, r, n < 10 or 100 * r > 20 * n


def fill(sizes, weights=(3, 1, 2)):
    """Targets by resharing what is over the caps, again and again."""
    order = sorted((s for s in sizes if s is not None), key=lambda s: s.encode()) + ([None] if None in sizes else [])
    w = {s: weights[i % 3] for i, s in enumerate(order)}
    goal, left, open_ = dict.fromkeys(order, 0.0), 1.5 * sum(sizes.values()), set(order)
    while open_ and left > 1e-6:
        total, over = sum(w[s] for s in open_), 0.0
        for s in list(open_):
            goal[s] += left * w[s] / total
        for s in list(open_):
            if goal[s] >= 2 * sizes[s]:
                over += goal[s] - 2 * sizes[s]
                goal[s] = 2.0 * sizes[s]
                open_.discard(s)
        left = over
    return goal


def crc(text):
    return zlib.crc32((text or "").encode())


def cut_repeats(docs, n=50):
    """(doc_id, text) -> {doc_id: (bytes, removed, spans, sha)} by comparing all strings of n bytes."""
    data = {d: (t or "").encode() for d, t in docs}
    first = {}
    for d in sorted(data):
        for i in range(len(data[d]) - n + 1):
            first.setdefault(data[d][i : i + n], d)
    out = {}
    for d, b in data.items():
        gone = bytearray(len(b))
        for i in range(len(b) - n + 1):
            if first[b[i : i + n]] < d:
                gone[i : i + n] = b"\1" * n
        kept = bytes(x for x, g in zip(b, gone) if not g)
        spans = sum(1 for i, g in enumerate(gone) if g and not (i and gone[i - 1]))
        out[d] = (len(b), sum(gone), spans, hashlib.sha256(kept).hexdigest())
    return out


def _mixed(salt, bits, *hashes):
    x, m = salt, (1 << 64) - 1
    for h in hashes:
        x = (x ^ h) * 0x9E3779B97F4A7C15 & m
        x ^= x >> 29
    return (x * 0xBF58476D1CE4E5B9 & m) >> (64 - bits)


def log_ratios(rows, good, bits, smooth=1.0):
    """(id, features, log ratio) of each row: words and word pairs in hashed cells, counted one by one."""
    def cells(text):
        h = [zlib.crc32(w) for w in (text or "").encode().split()]
        return [_mixed(1, bits, a) for a in h] + [_mixed(2, bits, a, b) for a, b in zip(h, h[1:], strict=False)]

    raw, target = Counter(), Counter()
    for d, t in rows:
        raw.update(cells(t))
        if d in good:
            target.update(cells(t))
    size = 1 << bits
    of = lambda c, n: math.log((c + smooth) / (n + smooth * size))
    n_raw, n_target = raw.total(), target.total()
    return [(d, len(cells(t)), round(float(sum(of(target[c], n_target) - of(raw[c], n_raw) for c in cells(t))), 6)) for d, t in rows]


def ftrl(rows, alpha, beta, l1, l2):
    """Weights of FTRL-proximal, coordinate by coordinate."""
    z, n = defaultdict(float), defaultdict(float)

    def weight(i):
        if abs(z[i]) <= l1:
            return 0.0
        return -(z[i] - math.copysign(l1, z[i])) / ((beta + math.sqrt(n[i])) / alpha + l2)

    for at, label in rows:
        w = {i: weight(i) for i in at}
        g = 1 / (1 + math.exp(-sum(w.values()))) - label
        for i in at:
            sigma = (math.sqrt(n[i] + g * g) - math.sqrt(n[i])) / alpha
            z[i] += g - sigma * w[i]
            n[i] += g * g
    return {i: weight(i) for i in list(z)}
