"""Plain versions of the operators, over lists."""

import hashlib
import re
from collections import defaultdict

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})


def shingles(text):
    w = WORD.findall((text or "").translate(LOWER))
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


def components(rows):
    """rows: (doc_id, text). (doc_id, set size, component) of each row."""
    sets, parent = [shingles(t) for _, t in rows], list(range(len(rows)))

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and 100 * both >= 80 * (len(sets[i]) + len(sets[j]) - both):
                parent[find(i)] = find(j)
    least = defaultdict(lambda: float("inf"))
    for i, (d, _) in enumerate(rows):
        least[find(i)] = min(least[find(i)], d)
    return [(d, len(s), least[find(i)]) for i, ((d, _), s) in enumerate(zip(rows, sets, strict=True))]


def repeated(rows, width=200):
    data = [(d, (t or "").encode()) for d, t in rows]
    count = defaultdict(int)
    for _, x in data:
        for i in range(len(x) - width + 1):
            count[x[i : i + width]] += 1
    out = []
    for d, x in data:
        gone = [False] * len(x)
        for i in range(len(x) - width + 1):
            if count[x[i : i + width]] > 1:
                gone[i : i + width] = [True] * width
        kept = bytes(b for b, g in zip(x, gone, strict=True) if not g)
        spans = sum(g and (i == 0 or not gone[i - 1]) for i, g in enumerate(gone))
        out.append((d, len(x), sum(gone), spans, hashlib.sha256(kept).hexdigest()))
    return out


def first_kept(rows, width=200):
    """doc_id to text without bytes of windows that start earlier, spans shrunk to characters."""
    seen, out = set(), {}
    for d, t in sorted(rows):
        x = (t or "").encode()
        gone = [False] * len(x)
        for i in range(len(x) - width + 1):
            w = x[i : i + width]
            if w in seen:
                gone[i : i + width] = [True] * width
            seen.add(w)
        for i in range(len(x)):  # a character goes whole or stays whole
            if x[i] & 0xC0 != 0x80:
                j = i + 1
                while j < len(x) and x[j] & 0xC0 == 0x80:
                    j += 1
                gone[i:j] = [all(gone[i:j])] * (j - i)
        out[d] = bytes(b for b, g in zip(x, gone, strict=True) if not g).decode()
    return out
