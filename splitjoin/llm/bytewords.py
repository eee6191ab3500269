"""Words of many texts at once, as numpy arrays over their UTF-8 bytes.

Separators are ASCII bytes, so cutting bytes equals cutting characters. Texts are handled in pieces of about
``LIMIT`` bytes: short texts share a piece, a long text is spread over several with a few words of overlap,
so memory does not follow the length of a text.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np

LIMIT = 1 << 20
SPACES = bytes([0x20, *range(0x09, 0x0E)])
_GAP = re.compile(rb"[\x20\x09-\x0D]")

_IS_SPACE = np.zeros(256, bool)
_IS_SPACE[list(SPACES)] = True
#: A-Z to a-z.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 32

_RNG = np.random.default_rng(20240229)
_BYTE = _RNG.integers(1, 2**63, 256, dtype=np.uint64)
_BASE = np.uint64(0x9E3779B97F4A7C15)
_WORD_BASE = np.uint64(0xD6E8FEB86659FD93)


def _inverse(x: np.uint64) -> np.uint64:
    """Inverse of an odd number modulo 2^64."""
    return np.uint64(pow(int(x), -1, 1 << 64))


class _Powers:
    def __init__(self, base: np.uint64):
        self.base, self.inv = base, _inverse(base)
        self.up = self.down = np.ones(1, np.uint64)

    def upto(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            size = max(n, 2 * len(self.up))
            up, down = np.full(size, self.base, np.uint64), np.full(size, self.inv, np.uint64)
            up[0] = down[0] = 1
            self.up, self.down = np.multiply.accumulate(up), np.multiply.accumulate(down)
        return self.up[:n], self.down[:n]


_BYTE_POWERS, _WORD_POWERS = _Powers(_BASE), _Powers(_WORD_BASE)


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads all bits."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


@dataclass
class Words:
    """Words of one piece. ``norm``: each word and one space; word i is norm[starts[i]:ends[i]].

    ``first[d]:first[d+1]`` are the words of the piece's d-th part; ``docs[d]`` is its text's place among the
    texts and ``offsets[d]`` the number of that text's words before it.
    """

    norm: np.ndarray
    starts: np.ndarray
    ends: np.ndarray
    first: np.ndarray
    docs: np.ndarray
    offsets: np.ndarray

    def hashes(self) -> np.ndarray:
        if not len(self.starts):
            return np.zeros(0, np.uint64)
        up, down = _BYTE_POWERS.upto(len(self.norm) + 1)
        total = np.zeros(len(self.norm) + 1, np.uint64)
        np.cumsum(_BYTE[self.norm] * up[:-1], out=total[1:])
        return mix64((total[self.ends] - total[self.starts]) * down[self.starts] + (self.ends - self.starts).astype(np.uint64))


def gram_hashes(h: np.ndarray, size: int) -> np.ndarray:
    """Hash of every run of ``size`` words, wherever texts end."""
    n = len(h) - size + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    up, down = _WORD_POWERS.upto(len(h) + 1)
    total = np.zeros(len(h) + 1, np.uint64)
    np.cumsum(h * up[:-1], out=total[1:])
    return mix64((total[size:] - total[:n]) * down[:n])


def parts_of(text: bytes, overlap: int = 0, limit: int = LIMIT) -> Iterator[tuple[int, bytes]]:
    """(words before, bytes) of a text's parts; each but the first repeats the last ``overlap`` words."""
    if len(text) <= limit:
        yield 0, text
        return
    at, before, carry = 0, 0, []
    while at < len(text):
        gap = _GAP.search(text, at + limit)
        end = gap.start() if gap else len(text)
        words = carry + text[at:end].split()
        yield before, b" ".join(words)
        carry = words[-overlap:] if overlap else []
        before += len(words) - len(carry)
        at = end


def pieces(texts: list[bytes | None], overlap: int = 0, lower: bool = False, limit: int = LIMIT) -> Iterator[Words]:
    """All words of all texts, in order. Null is an empty text; every text has at least one part."""
    docs, offsets, parts, size = [], [], [], 0
    for d, text in enumerate(texts):
        for before, part in parts_of(text or b"", overlap, limit):
            docs.append(d)
            offsets.append(before)
            parts.append(part)
            size += len(part) + 1
            if size >= limit:
                yield _words(docs, offsets, parts, lower)
                docs, offsets, parts, size = [], [], [], 0
    if parts:
        yield _words(docs, offsets, parts, lower)


def _words(docs: list[int], offsets: list[int], parts: list[bytes], lower: bool) -> Words:
    b = np.frombuffer(b"\n".join(parts) + b"\n", np.uint8)
    if lower:
        b = LOWER[b]
    space = _IS_SPACE[b]
    after_space = np.empty_like(space)
    after_space[0] = True
    after_space[1:] = space[:-1]
    keep = ~(space & after_space)
    norm = b[keep]
    closing = space[keep]
    norm[closing] = 0x20
    ends = np.flatnonzero(closing)
    starts = np.empty_like(ends)
    if len(ends):
        starts[0] = 0
        starts[1:] = ends[:-1] + 1
    limits = np.cumsum([len(p) + 1 for p in parts]) - 1
    first = np.zeros(len(parts) + 1, np.int64)
    first[1:] = np.searchsorted(np.flatnonzero(space & keep), limits, side="right")
    return Words(norm, starts, ends, first, np.array(docs), np.array(offsets, np.int64))


def joined(w: Words, keep: np.ndarray | None = None) -> list[bytes]:
    """Each part's words (of ``keep``, if given) joined by one space."""
    raw = w.norm.tobytes()
    bounds = np.append(w.starts, len(w.norm))[w.first]
    if keep is None:
        return [raw[a : b - 1] if b > a else b"" for a, b in zip(bounds[:-1], bounds[1:], strict=True)]
    held = np.repeat(keep, w.ends - w.starts + 1)
    sizes = np.concatenate([[0], np.cumsum(held)])[bounds]
    raw = w.norm[held].tobytes()
    return [raw[a : b - 1] if b > a else b"" for a, b in zip(sizes[:-1], sizes[1:], strict=True)]
