"""Brute-force versions of operators, for small fixtures."""

from __future__ import annotations

import hashlib
import re
import string

WORD = re.compile(r"[^\x20\x09-\x0D]+")
_LOW = str.maketrans(string.ascii_uppercase, string.ascii_lowercase)


def words(text: str | None, lower: bool = False) -> list[str]:
    return WORD.findall((text or "").translate(_LOW) if lower else text or "")


def components(ids, links):
    up = {i: i for i in ids}

    def top(i):
        while up[i] != i:
            i = up[i]
        return i

    for a, b in links:
        a, b = top(a), top(b)
        up[max(a, b)] = min(a, b)
    return {i: top(i) for i in ids}


def substring_dedup(rows: list[tuple[int | None, str | None]], window: int = 50):
    """(doc_id, n_words, n_removed, kept_sha256) for each row."""
    first: dict[tuple, int] = {}
    for doc, text in rows:
        w = words(text)
        if doc is not None:
            for i in range(len(w) - window + 1):
                key = tuple(w[i : i + window])
                first[key] = min(first.get(key, doc), doc)
    out = []
    for doc, text in rows:
        w = words(text)
        gone = [False] * len(w)
        for i in range(len(w) - window + 1 if doc is not None else 0):
            if first[tuple(w[i : i + window])] < doc:
                gone[i : i + window] = [True] * window
        kept = " ".join(x for x, g in zip(w, gone, strict=True) if not g)
        out.append((doc, len(w), sum(gone), hashlib.sha256(kept.encode()).hexdigest()))
    return out


def jaccard(rows: list[tuple[int, str | None]], size: int, percent: int):
    """(doc_id, n_shingles, component_id) for rows of distinct ids."""
    sets = {}
    for doc, text in rows:
        w = words(text, lower=True)
        sets[doc] = {tuple(w[i : i + size]) for i in range(len(w) - size + 1)} if len(w) >= size else {tuple(w)} if w else set()
    where: dict[tuple, list[int]] = {}
    for doc, s in sets.items():
        for x in s:
            where.setdefault(x, []).append(doc)
    links = []
    for a, s in sets.items():
        shared: dict[int, int] = {}
        for x in s:
            for b in where[x]:
                if b > a:
                    shared[b] = shared.get(b, 0) + 1
        links += [(a, b) for b, n in shared.items() if 100 * n >= percent * (len(s) + len(sets[b]) - n)]
    top = components(sets, links)
    return [(doc, len(s), top[doc]) for doc, s in sets.items()]
