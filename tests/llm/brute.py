"""Plain versions of the operators, written from their contracts, for small inputs."""

from __future__ import annotations

import hashlib
import math
import re
from collections import Counter

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def top_k(rows, k=5, every=50):
    vectors = {}
    for vec_id, v in rows:
        if v is not None and all(x is not None and math.isfinite(x) for x in v):
            vectors[vec_id] = [math.floor(256 * float(x)) for x in v]
    out = []
    for q, a in vectors.items():
        if q % every == 0:
            scored = sorted((-sum(x * y for x, y in zip(a, b)), i) for i, b in vectors.items() if i != q)[:k]
            out += [(q, r + 1, i, -s) for r, (s, i) in enumerate(scored)]
    return sorted(out)


def secrets(text):
    text = text or ""
    spans = []
    for m in re.finditer(r"""([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", text):
        if len(m.group(2)) >= 12:
            spans.append((m.start(), 0, m.end()))
    spans += [(m.start(), 1, m.end()) for m in re.finditer(r"AKIA[A-Z0-9]+", text) if len(m.group()) >= 18]
    spans += [(m.start(), 2, m.end()) for m in re.finditer(r"[0-9a-f]+", text) if len(m.group()) >= 16]
    base = ",".join(f"{('assign', 'access', 'hex')[k]}:{a}:{b}" for a, k, b in sorted(spans))
    n = Counter(k for _, k, _ in spans)
    return n[0], n[1], n[2], hashlib.sha256(base.encode()).hexdigest()


def repeats(rows, width=20):
    """doc_id -> (n_words, n_removed, sha) for rows with distinct ids."""
    seen, out = set(), {}
    for doc_id, text in sorted(rows):
        words = WORD.findall(text or "")
        gone = set()
        for i in range(len(words) - width + 1):
            w = tuple(words[i : i + width])
            if w in seen:
                gone.update(range(i, i + width))
            seen.add(w)
        kept = " ".join(w for i, w in enumerate(words) if i not in gone)
        out[doc_id] = (len(words), len(gone), hashlib.sha256(kept.encode()).hexdigest())
    return out


def url(u):
    host = path = ""
    if u is not None and "://" in u:
        m = re.match(r"([^/?#]*)([^?#]*)", u.split("://", 1)[1], re.S)
        host = re.sub(r"[A-Z]", lambda c: c.group().lower(), m.group(1))
        path = m.group(2)
    rules = [("org/", "allow"), ("example.org/es/", "block"), ("example.org/en/1", "block"), ("com/fr/", "allow"), ("com/de/", "block")]
    best = None
    for r, v in rules:
        h, p = r.split("/", 1)
        if ("." + host).endswith("." + h) and path.startswith("/" + p) and (best is None or len(r) > len(best[0])):
            best = (r, v)
    return host, path, best


def shingles(text, k):
    words = WORD.findall(re.sub(r"[A-Z]", lambda c: c.group().lower(), text or ""))
    if not words:
        return frozenset()
    return frozenset([tuple(words)] if len(words) < k else [tuple(words[i : i + k]) for i in range(len(words) - k + 1)])


def components(rows, k, percent):
    """doc_id -> (n_shingles, component) by comparing all pairs that share a shingle."""
    sets = {d: shingles(t, k) for d, t in rows}
    parent = {d: d for d in sets}

    def find(x):
        while parent[x] != x:
            parent[x] = x = parent[parent[x]]
        return x

    by = {}
    for d in sorted(sets):
        shared = Counter(o for s in sets[d] for o in by.get(s, ()))
        for o, n in shared.items():
            if 100 * n >= percent * (len(sets[d]) + len(sets[o]) - n):
                a, b = sorted((find(d), find(o)))
                parent[b] = a
        for s in sets[d]:
            by.setdefault(s, []).append(d)
    return {d: (len(s), find(d)) for d, s in sets.items()}


def windows(words, n):
    return [words[i : i + n] for i in range(len(words) - n + 1)]
