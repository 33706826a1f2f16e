"""Brute-force versions that tests compare with."""

import hashlib
import re

import numpy as np
import xxhash


def sha(b):
    return hashlib.sha256(b if isinstance(b, bytes) else b.encode()).hexdigest()


def lower(t):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t)


def windows_removed(docs, size=50):
    """(id, text) rows -> id -> (n_words, n_removed, digest of the rest)."""
    words = [(i, (t or "").encode().split()) for i, t in docs]
    first = {}
    for i, w in words:
        for j in range(len(w) - size + 1):
            key = tuple(w[j : j + size])
            if i is not None:
                first[key] = min(first.get(key, i), i)
    out = []
    for i, w in words:
        gone = set()
        for j in range(len(w) - size + 1):
            if i is not None and first[tuple(w[j : j + size])] < i:
                gone |= set(range(j, j + size))
        out.append((i, len(w), len(gone), sha(b" ".join(x for k, x in enumerate(w) if k not in gone))))
    return out


def bytes_removed(docs, size=50):
    first = {}
    raw = [(i, (t or "").encode()) for i, t in docs]
    for i, b in raw:
        if i is not None:
            for j in range(len(b) - size + 1):
                key = b[j : j + size]
                first[key] = min(first.get(key, i), i)
    out = []
    for i, b in raw:
        mask = np.zeros(len(b) + 1, np.int64)
        for j in range(len(b) - size + 1):
            if i is not None and first[b[j : j + size]] < i:
                mask[j] += 1
                mask[j + size] -= 1
        hit = np.cumsum(mask[:-1]) > 0
        spans = int((np.diff(np.concatenate(([0], hit.astype(int)))) == 1).sum())
        out.append((i, len(b), int(hit.sum()), spans, sha(np.frombuffer(b, np.uint8)[~hit].tobytes())))
    return out


def hits(docs, items, size=13):
    pat = re.compile("[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+")
    table = {}
    for i, t in items:
        w = pat.findall(lower(t or ""))
        n = min(size, len(w))
        for j in range(len(w) - n + 1 if w else 0):
            table.setdefault(tuple(w[j : j + n]), set()).add(str(i))
    out = []
    for i, t in docs:
        w = pat.findall(lower(t or ""))
        mask, found = set(), set()
        for n in {len(k) for k in table}:
            for j in range(len(w) - n + 1):
                if ids := table.get(tuple(w[j : j + n])):
                    found |= ids
                    mask |= set(range(j, j + n))
        out.append((i, len(w), len(mask), len(found), sha(",".join(sorted(found))), len(mask) > 0 and 20 * len(mask) >= len(w)))
    return out


def simhash(text, k=3):
    w = re.findall("[^\\x20\\x09-\\x0D]+", lower(text or ""))
    if not w:
        return 0
    shingles = [" ".join(w[j : j + k]) for j in range(max(1, len(w) - k + 1))]
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum((x >> b) & 1 for x in h) > len(h))


def near_components(docs, bits=3):
    fp = {i: simhash(t) for i, t in docs}
    parent = {i: i for i in fp}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(fp)
    for n, a in enumerate(ids):
        for b in ids[n + 1 :]:
            if (fp[a] ^ fp[b]).bit_count() <= bits:
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {i: ("%016x" % fp[i], find(i)) for i in ids}


def luhn(digits):
    total = 0
    for k, c in enumerate(reversed(digits)):
        x = int(c) * (1 + k % 2)
        total += x - 9 * (x > 9)
    return total % 10 == 0


def base_spans(text):
    """Base spans by the contract's own patterns."""
    patterns = {
        "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
        "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
        "card": r"[0-9]([\x20-]?[0-9])+",
        "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
    }
    out = []
    for kind, p in patterns.items():
        for m in re.finditer(p, text or ""):
            d = re.sub("[^0-9]", "", m.group())
            good = {
                "email": True,
                "ip": kind == "ip" and all(int(x) <= 255 for x in m.group().split(".")),
                "card": 13 <= len(d) <= 19 and luhn(d),
                "phone": 9 <= len(d) <= 15,
            }[kind]
            if good:
                out.append((kind, m.start(), m.end()))
    return out


def shingles(text, k=5):
    w = (text or "").encode().lower().split()
    return {tuple(w[j : j + k]) for j in range(max(1, len(w) - k + 1))} if w else set()


def similar_groups(rows, similarity=0.8):
    """id -> smallest id that links reach, over all pairs of five-word shingle sets that are similar enough."""
    sets = {i: shingles(t) for i, t in rows}
    comp = {i: i for i in sets}
    for a in sets:
        for b in sets:
            both = len(sets[a] & sets[b])
            if comp[a] != comp[b] and both >= similarity * (len(sets[a]) + len(sets[b]) - both):
                x, y = sorted((comp[a], comp[b]))
                comp = {i: x if c == y else c for i, c in comp.items()}
    return comp
