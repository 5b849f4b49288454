"""Plain versions of the operators' contracts, one row at a time, to compare with."""

import hashlib
import re
import zlib
from collections import Counter

import numpy as np
import xxhash

SPACE = "\x20\x09-\x0d"
ASCII_LOWER = {i: i + 32 for i in range(65, 91)}


def licenses(text):
    words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (text or "").translate(ASCII_LOWER))
    starts, labels = [], set()
    for phrase, label in (("mit license", "mit"), ("apache license", "apache"), ("general public license", "gpl")):
        p = phrase.split()
        for i in range(len(words) - len(p) + 1):
            if words[i : i + len(p)] == p:
                starts.append(i)
                labels.add(label)
    return len(words), len(starts), min(starts, default=None), max(starts, default=None), ",".join(sorted(labels))


def secrets(text):
    kinds = (
        ("assign", r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
        ("access", r"AKIA[A-Z0-9]+", 0, 20),
        ("hex", r"[0-9a-f]+", 0, 24),
    )
    found = sorted((m.start(), k, m.end(), name) for k, (name, p, g, least) in enumerate(kinds) for m in re.finditer(p, text or "") if len(m.group(g)) >= least)
    spans = [f"{name}:{a}:{b}" for a, _, b, name in found]
    counts = Counter(name for *_, name in found)
    return counts["assign"], counts["access"], counts["hex"], hashlib.sha256(",".join(spans).encode()).hexdigest(), spans


def fingerprint(text, shingle=3):
    words = re.findall(f"[^{SPACE}]+", (text or "").translate(ASCII_LOWER))
    if not words:
        return 0
    shingles = [" ".join(words[i : i + shingle]) for i in range(len(words) - shingle + 1)] or [" ".join(words)]
    ones = Counter()
    for s in shingles:
        h = xxhash.xxh64_intdigest(s.encode(), 42)
        ones.update(i for i in range(64) if h >> i & 1)
    return sum(1 << i for i in range(64) if 2 * ones[i] > len(shingles))


def groups(rows, radius=2):
    """rows: (id, fingerprint); smallest id reachable for each."""
    fps = sorted({f for _, f in rows})
    parent = {f: f for f in fps}

    def root(f):
        while parent[f] != f:
            f = parent[f]
        return f

    a = np.array(fps, np.uint64)
    for i, f in enumerate(fps):
        for j in np.flatnonzero(np.bitwise_count(a[i + 1 :] ^ a[i]) <= radius):
            x, y = root(f), root(fps[i + 1 + j])
            parent[max(x, y)] = min(x, y)
    low = {}
    for d, f in rows:
        if d is not None:
            low[root(f)] = min(d, low.get(root(f), d))
    return [low.get(root(f)) for _, f in rows]


def near_kept(texts, similarity=0.8, shingle=5):
    """texts: id -> text. The smallest id of each group that pairs of an exact Jaccard similarity make."""
    sets, ids = {}, sorted(texts)
    for i in ids:
        words = re.findall(f"[^{SPACE}]+", texts[i].translate(ASCII_LOWER))
        sets[i] = {tuple(words[j : j + shingle]) for j in range(max(1, len(words) - shingle + 1))}
    parent = {i: i for i in ids}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for n, i in enumerate(ids):
        for j in ids[:n]:
            both = len(sets[i] & sets[j])
            if both >= similarity * (len(sets[i]) + len(sets[j]) - both) - 1e-9:
                a, b = root(i), root(j)
                parent[max(a, b)] = min(a, b)
    return sorted({root(i) for i in ids})


def quality(text):
    text = text or ""
    words = re.findall(f"[^{SPACE}]+", text)
    grams = [tuple(words[i : i + 5]) for i in range(len(words) - 4)]
    times = Counter(grams)
    repeated = {j for i, g in enumerate(grams) if times[g] > 1 for j in range(i, i + 5)}
    lines = [x for x in text.split("\n") if re.search(f"[^{SPACE}]", x)]
    n = len(words)
    return n, sum(map(len, words)), sum(text.count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), len(repeated), n < 10 or 100 * len(repeated) > 20 * n


def pieces_of(tokenizer, text, capacity=4096):
    ids = [*tokenizer.encode(text or "", add_special_tokens=False).ids, 1]
    return [(k, i, len(p), zlib.crc32(np.array(p, "<u4").tobytes())) for k, (i, p) in enumerate((i, ids[i : i + capacity]) for i in range(0, len(ids), capacity))]


def top5(rows, every=50, k=5):
    """rows: (vec_id, vector)."""
    keep = [(i, [int(np.floor(256 * float(x))) for x in v]) for i, v in rows if v is not None and all(x is not None and np.isfinite(x) for x in v)]
    out = []
    for n, (q, v) in enumerate(keep):
        if q is None or q % every:
            continue
        scored = sorted((-sum(a * b for a, b in zip(v, w)), i is None, i or 0, m) for m, (i, w) in enumerate(keep) if m != n)[:k]
        out += [(q, r, None if none else i, -s) for r, (s, none, i, _) in enumerate(scored, 1)]
    return out


RULES = (("com", "/", "allow"), ("example.com", "/en/", "block"), ("www.example.com", "/en/", "allow"), ("net", "/es/", "block"), ("net", "/fr/", "block"))


def judged(url):
    m = re.match(r"(?s:.*?)://([^/?#]*)([^?#]*)", url or "")
    host, path = (m[1].translate(ASCII_LOWER), m[2]) if m else ("", "")
    fit = [(len(h) + len(p), h + p, v) for h, p, v in RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
    best = max(fit, default=(0, None, None))
    return host, path, best[1], best[2]
