"""Plain definitions that tests compare with."""

import re

import xxhash

_WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def ascii_lower(t):
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "")


def fingerprint(t):
    w = [x for x in re.split(r"[\x20\x09-\x0D]+", ascii_lower(t)) if x]
    if not w:
        return 0
    h = [xxhash.xxh64_intdigest(" ".join(w[k : k + 4]).encode(), 42) for k in range(max(1, len(w) - 3))]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def linked(fps, bits):
    root = list(range(len(fps)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(fps)):
        for b in range(a):
            if (fps[a] ^ fps[b]).bit_count() <= bits:
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return [find(x) for x in range(len(fps))]


def contaminated(t, items, window=10):
    w = _WORD.findall(ascii_lower(t))
    for item in items:
        i = _WORD.findall(ascii_lower(item))
        for k in range(max(1, len(i) - window + 1) if i else 0):
            g = i[k : k + window]
            if any(w[j : j + len(g)] == g for j in range(len(w) - len(g) + 1)):
                return True
    return False
