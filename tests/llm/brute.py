"""Plain versions of the contracts, row by row."""

from __future__ import annotations

import hashlib
import re
import zlib
from collections import defaultdict

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
RUN = re.compile(r"[^\x20\x09-\x0D]+")


def lower(text):
    return text.translate({c: c + 32 for c in range(65, 91)})


def decontaminate(docs, items, window=13):
    tests = defaultdict(set)
    for item, text in items:
        words = WORD.findall(lower(text or ""))
        n = min(window, len(words))
        for i in range(len(words) - n + 1 if n else 0):
            tests[tuple(words[i : i + n])].add(item)
    lengths = {len(w) for w in tests}
    out = []
    for doc, text in docs:
        words = WORD.findall(lower(text or ""))
        hit, found = set(), set()
        for n in lengths:
            for i in range(len(words) - n + 1):
                if w := tests.get(tuple(words[i : i + n])):
                    found |= w
                    hit |= set(range(i, i + n))
        ids = ",".join(sorted({str(x) for x in found if x is not None}))
        out.append((doc, len(words), len(hit), len({x for x in found if x is not None}), hashlib.sha256(ids.encode()).hexdigest(), bool(hit) and 20 * len(hit) >= len(words)))
    return out


def substring(docs, length=20):
    """(doc_id, n_words, n_removed, kept text)."""
    first, texts = {}, {d: RUN.findall(t or "") for d, t in docs}
    for d in sorted(texts):
        for i in range(len(texts[d]) - length + 1):
            first.setdefault(tuple(texts[d][i : i + length]), (d, i))
    out = []
    for d, words in texts.items():
        gone = set()
        for i in range(len(words) - length + 1):
            if first[tuple(words[i : i + length])] != (d, i):
                gone |= set(range(i, i + length))
        out.append((d, len(words), len(gone), " ".join(w for i, w in enumerate(words) if i not in gone)))
    return out


def shingles(text, k=5):
    words = RUN.findall(lower(text or ""))
    return {tuple(words[i : i + k]) for i in range(len(words) - k + 1)} if len(words) >= k else {tuple(words)} - {()}


def near(docs, percent=75):
    sets = {d: shingles(t) for d, t in docs}
    at = defaultdict(list)
    for d, s in sets.items():
        for x in s:
            at[x].append(d)
    parent = {d: d for d in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for d, s in sets.items():
        common = defaultdict(int)
        for x in s:
            for other in at[x]:
                if other < d:
                    common[other] += 1
        for other, n in common.items():
            if 100 * n >= percent * (len(s) + len(sets[other]) - n):
                a, b = sorted((root(d), root(other)))
                parent[b] = a
    return [(d, len(s), root(d), root(d) == d) for d, s in sets.items()]


def fold(doc_id, n):
    return zlib.crc32(str(doc_id).encode()) % n
