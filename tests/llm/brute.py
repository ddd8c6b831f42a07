"""Plain versions of the operators, for small inputs."""

import hashlib
import re
import zlib
from collections import Counter, defaultdict

import numpy as np

WORD = re.compile("[^\x20\x09-\x0d]+")


def removed(texts: list[str | None], length: int = 200) -> list[tuple]:
    raw = [(t or "").encode() for t in texts]
    seen = Counter(b[i : i + length] for b in raw for i in range(len(b) - length + 1))
    out = []
    for b in raw:
        gone = np.zeros(len(b), bool)
        for i in range(len(b) - length + 1):
            if seen[b[i : i + length]] > 1:
                gone[i : i + length] = True
        flips = np.count_nonzero(np.diff(np.concatenate([[0], gone.astype(int)])) == 1)
        left = np.frombuffer(b, np.uint8)[~gone].tobytes()
        out.append((len(b), int(gone.sum()), int(flips), hashlib.sha256(left).hexdigest()))
    return out


def shingle_set(text: str | None, n: int = 5) -> frozenset:
    low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    w = WORD.findall(low)
    return frozenset(tuple(w[i : i + n]) for i in range(len(w) - n + 1)) if len(w) >= n else frozenset([tuple(w)] if w else [])


def linked(rows: list[tuple[int, str | None]]) -> list[tuple]:
    sets = [(d, shingle_set(t)) for d, t in rows]
    parent = list(range(len(rows)))

    def root(k):
        while parent[k] != k:
            parent[k] = parent[parent[k]]
            k = parent[k]
        return k

    common = defaultdict(Counter)
    holders = defaultdict(list)
    for k, (_, s) in enumerate(sets):
        for x in s:
            for other in holders[x]:
                common[k][other] += 1
            holders[x].append(k)
    for k, others in common.items():
        for other, both in others.items():
            if 100 * both >= 80 * (len(sets[k][1]) + len(sets[other][1]) - both):
                parent[root(k)] = root(other)
    least = {}
    for k, (d, _) in enumerate(sets):
        least[root(k)] = min(d, least.get(root(k), d))
    return [(d, len(s), least[root(k)]) for k, (d, s) in enumerate(sets)]


def crc(ids) -> int:
    return zlib.crc32(np.array(list(ids), "<u4").tobytes())
