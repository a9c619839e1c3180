"""Plain single-process versions of the operators, to test them against."""

from __future__ import annotations

import hashlib
import re
from collections import Counter, defaultdict

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def lower_ascii(text: str) -> str:
    return re.sub("[A-Z]", lambda m: m[0].lower(), text)


def shingles(text: str | None, width: int = 5) -> set:
    words = WORD.findall(lower_ascii(text or ""))
    if len(words) < width:
        return {tuple(words)} if words else set()
    return {tuple(words[i : i + width]) for i in range(len(words) - width + 1)}


def jaccard_groups(rows: list[tuple[int, str | None]], percent: int = 80) -> dict[int, tuple[int, int]]:
    """doc_id -> (set size, smallest id of its component), by comparing every pair that shares a shingle."""
    sets = {i: shingles(t) for i, t in rows}
    where = defaultdict(list)
    for i, s in sets.items():
        for x in s:
            where[x].append(i)
    common: Counter = Counter()
    for ids in where.values():
        ids.sort()
        for k, a in enumerate(ids):
            for b in ids[k + 1 :]:
                common[a, b] += 1
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    for (a, b), c in common.items():
        if 100 * c >= percent * (len(sets[a]) + len(sets[b]) - c):
            a, b = sorted((find(a), find(b)))
            root[b] = a
    return {i: (len(s), find(i)) for i, s in sets.items()}


def covered(sequences: list, k: int) -> list[bytearray]:
    """Which places of each sequence lie in windows of k that occur twice or more."""
    seen: Counter = Counter(s[p : p + k] for s in sequences for p in range(len(s) - k + 1))
    out = []
    for s in sequences:
        gone = bytearray(len(s))
        for p in range(len(s) - k + 1):
            if seen[s[p : p + k]] > 1:
                gone[p : p + k] = b"\1" * k
        out.append(gone)
    return out


def repeated_bytes(rows: list[tuple[int, str | None]], k: int = 400) -> dict[int, tuple[int, int, int, str]]:
    """doc_id -> (bytes, removed, spans, SHA-256 of the rest)."""
    texts = [(t or "").encode() for _, t in rows]
    out = {}
    for (i, _), b, gone in zip(rows, texts, covered(texts, k), strict=True):
        spans = sum(1 for p in range(len(b)) if gone[p] and (p == 0 or not gone[p - 1]))
        out[i] = (len(b), sum(gone), spans, hashlib.sha256(bytes(x for x, g in zip(b, gone, strict=True) if not g)).hexdigest())
    return out


def repeated_words(rows: list[tuple[int, str | None]], k: int = 50) -> dict[int, int]:
    """doc_id -> words in repeated windows of k words."""
    return {i: sum(gone) for (i, _), gone in zip(rows, covered([tuple(WORD.findall(t or "")) for _, t in rows], k), strict=True)}


def without_repeats(rows: list[tuple[int, str | None]], k: int = 400, words: int = 50) -> dict[int, str]:
    """doc_id -> the text without repeated strings of k bytes and passages of so many words, whole characters only."""
    texts = [t or "" for _, t in rows]
    found = [[m.span() for m in WORD.finditer(t)] for t in texts]
    by_byte = covered([t.encode() for t in texts], k)
    by_word = covered([tuple(t[a:b] for a, b in w) for t, w in zip(texts, found, strict=True)], words)
    out = {}
    for (i, _), t, gone, w, also in zip(rows, texts, by_byte, found, by_word, strict=True):
        at = [0]
        for c in t:
            at.append(at[-1] + len(c.encode()))
        for j, (a, b) in enumerate(w):
            if also[j]:  # with the white space before the next covered word
                end = w[j + 1][0] if j + 1 < len(w) and also[j + 1] else b
                gone[at[a] : at[end]] = b"\1" * (at[end] - at[a])
        out[i] = "".join(c for j, c in enumerate(t) if not all(gone[at[j] : at[j + 1]]))
    return out
