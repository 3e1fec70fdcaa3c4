"""Sets of five-word shingles as 56-bit hashes, worked out for many texts at once.

Words are parted by ASCII white space after A-Z is lowered. A word's hash is a sum over its bytes with a random value a byte and a random odd factor a place;
a shingle's folds those of its words. A text of fewer words has one shingle, its whole sequence; one without words has none.
"""

from __future__ import annotations

import re

import numpy as np
import xxhash

from .simhash import viewed

LONG = 4096  # words of more bytes are hashed whole
BLOCK = 1 << 20
_rng = np.random.default_rng(20240302)
_BYTE = _rng.integers(0, 1 << 64, 256, dtype=np.uint64)
_PLACE = _rng.integers(0, 1 << 64, LONG, dtype=np.uint64) | np.uint64(1)
_BLANK = np.zeros(256, bool)
_BLANK[[9, 10, 11, 12, 13, 32]] = True
_SPACE = re.compile(rb"[\x20\x09-\x0D]")


def _short(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes and starts of the words of data, none over LONG bytes."""
    inside = ~_BLANK[data]
    edge = np.flatnonzero(np.diff(inside, prepend=False, append=False))
    start, size = edge[::2], edge[1::2] - edge[::2]
    if not len(start):
        return np.zeros(0, np.uint64), start
    first = np.cumsum(size) - size
    place = np.arange(size.sum()) - np.repeat(first, size)
    return viewed(np.add.reduceat(_BYTE[data[inside]] * _PLACE[place], first), 1), start


def word_hashes(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Hashes and starts of the words of data, which is lowered."""
    out, at = [], 0
    while at < len(data):
        end = at + BLOCK
        if end < len(data):
            found = _SPACE.search(data, end)
            end = found.start() if found else len(data)
        part = np.frombuffer(data, np.uint8, min(end, len(data)) - at, at)
        edge = np.flatnonzero(np.diff(~_BLANK[part], prepend=False, append=False))
        start, stop = edge[::2], edge[1::2]
        done = 0
        for k in np.flatnonzero(stop - start > LONG).tolist():
            h, s = _short(part[done : start[k]])
            whole = xxhash.xxh64_intdigest(part[start[k] : stop[k]].tobytes(), 42)
            out += [(h, s + at + done), (np.array([whole], np.uint64), np.array([at + start[k]]))]
            done = int(stop[k])
        h, s = _short(part[done:])
        out.append((h, s + at + done))
        at = end
    return tuple(np.concatenate(c) for c in zip(*out)) if out else (np.zeros(0, np.uint64), np.zeros(0, np.int64))


def _fold(words: np.ndarray, width: int) -> np.ndarray:
    n = len(words) - width + 1
    h = words[:n].copy()
    for j in range(1, width):
        h = (h ^ (h >> np.uint64(29))) * np.uint64(0x9E6C63D0876A9A47) + words[j : j + n]
    return viewed(h, width) >> np.uint64(8)


def word_and_shingle_sets(texts: list[str], width: int = 5) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """The distinct word hashes and the distinct shingle hashes of each text, both sorted; texts are worked on in blocks."""
    words_of, shingles_of, at = [], [], 0
    while at < len(texts):
        parts, size = [], 0
        while at < len(texts) and (not parts or size + len(texts[at]) < BLOCK):
            parts.append(texts[at].encode("utf-8", "surrogatepass").lower())
            size += len(parts[-1]) + 1
            at += 1
        begin = np.cumsum([0, *(len(p) + 1 for p in parts)])
        words, start = word_hashes(b"\n".join(parts))
        cut = np.searchsorted(start, begin).tolist()
        every = _fold(words, width) if len(words) >= width else np.zeros(0, np.uint64)
        for i, j in zip(cut, cut[1:]):
            own = every[i : j - width + 1] if j - i >= width else _fold(words[i:j], j - i) if j > i else every[:0]
            words_of.append(np.unique(words[i:j]))
            shingles_of.append(np.unique(own))
    return words_of, shingles_of


def shingle_sets(texts: list[str], width: int = 5) -> list[np.ndarray]:
    return word_and_shingle_sets(texts, width)[1]


def jaccard(a: np.ndarray, b: np.ndarray) -> float:
    """Of sorted distinct values; 1 for two empty sets."""
    both = len(a) + len(b) - len(np.union1d(a, b))
    return both / (len(a) + len(b) - both) if len(a) + len(b) else 1.0
