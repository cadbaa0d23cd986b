"""Plain versions of the operators, for small inputs."""

import hashlib
from collections import defaultdict

import xxhash


def simhash(text, width=3):
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    shingles = [b" ".join(words[i : i + width]) for i in range(max(1, len(words) - width + 1))]
    hashes = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def components(prints, radius=3):
    """{id: smallest id reachable} for {id: fingerprint}."""
    ids = sorted(prints)
    parent = {i: i for i in ids}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for n, a in enumerate(ids):
        for b in ids[:n]:
            if (prints[a] ^ prints[b]).bit_count() <= radius:
                x, y = sorted((root(a), root(b)))
                parent[y] = x
    return {i: root(i) for i in ids}


def shingles(text, width=5):
    words = (text or "").encode().lower().split()
    return {b" ".join(words[i : i + width]) for i in range(max(1, len(words) - width + 1))} if words else set()


def near_copies(texts, least, width=5, radius=3):
    """[class] of texts linked by a Jaccard similarity of at least `least`, or fingerprints within the radius."""
    sets, prints = [shingles(t, width) for t in texts], [simhash(t, width) for t in texts]
    parent = list(range(len(texts)))

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for a in range(len(texts)):
        for b in range(a):
            both = len(sets[a] & sets[b])
            if (prints[a] ^ prints[b]).bit_count() <= radius or both >= least * (len(sets[a]) + len(sets[b]) - both):
                x, y = sorted((root(a), root(b)))
                parent[y] = x
    return [root(i) for i in range(len(texts))]


def substrings(docs, window=20):
    """{id: (n_words, n_removed, sha256)} for {id: text}."""
    words = {i: (t or "").encode().split() for i, t in docs.items()}
    seen, gone = set(), defaultdict(set)
    for i in sorted(words):
        for p in range(len(words[i]) - window + 1):
            key = tuple(words[i][p : p + window])
            if key in seen:
                gone[i].update(range(p, p + window))
            seen.add(key)
    out = {}
    for i, w in words.items():
        kept = [x for p, x in enumerate(w) if p not in gone[i]]
        out[i] = (len(w), len(w) - len(kept), hashlib.sha256(b" ".join(kept)).hexdigest())
    return out


def lines(docs, window=3):
    seen, gone = set(), defaultdict(set)
    split = {i: (t or "").split("\n") for i, t in docs.items()}
    for i in sorted(split):
        cut = [x.rstrip(" \t\n\v\f\r") for x in split[i]]
        for p in range(len(cut) - window + 1):
            key = tuple(cut[p : p + window])
            if not any(key):
                continue
            if key in seen:
                gone[i].update(range(p, p + window))
            seen.add(key)
    out = {}
    for i, x in split.items():
        kept = [y for p, y in enumerate(x) if p not in gone[i]]
        out[i] = (len(x), len(x) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest())
    return out
