"""Words and shingles of whole texts as 64-bit hashes, a batch of texts at a time.

A word is a run of ASCII letters and digits and non-ASCII characters other than white
space, in lower case.  Hashes are polynomial prefix sums over the batch's bytes (modulo
2**64, an odd base has an inverse), so no Python object is made for a word.
"""

from __future__ import annotations

import numpy as np

from .common import hold

_BASE = np.uint64(0x9E3779B97F4A7C15)
_INVERSE = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_IN_WORD = np.zeros(256, bool)
_IN_WORD[[*range(48, 58), *range(97, 123), *range(128, 256)]] = True
#: Powers that a worker keeps for later batches.
MOST_POWERS = 1 << 22
_powers: list[np.ndarray] = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _power(n: int) -> list[np.ndarray]:
    if len(_powers[0]) >= n:
        return _powers
    size, made = 1 << max(19, (n - 1).bit_length()), []
    for b in (_BASE, _INVERSE):
        p = np.full(size, b)
        p[0] = 1
        made.append(np.cumprod(p, dtype=np.uint64))
    if size <= MOST_POWERS:
        hold("words", drop_powers)
        _powers[:] = made
    return made


def drop_powers() -> None:
    _powers[:] = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def lowered(text: str | None) -> bytes:
    if not text:
        return b""
    return (text if text.isascii() else " ".join(text.split())).lower().encode()


def word_hashes(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words, and where each text's words end."""
    data = [lowered(t) for t in texts]
    buf = np.frombuffer(b"\n" + b"\n".join(data) + b"\n", np.uint8)
    inside = _IN_WORD[buf]
    edge = np.diff(inside.astype(np.int8))
    start, end = np.flatnonzero(edge == 1) + 1, np.flatnonzero(edge == -1) + 1
    power, inverse = _power(len(buf))
    prefix = np.cumsum((buf.astype(np.uint64) + np.uint64(1)) * power[: len(buf)], dtype=np.uint64)
    h = mix((prefix[end - 1] - prefix[start - 1]) * inverse[start])
    stops = np.cumsum([len(d) + 1 for d in data])  # the line end after each text
    return h, np.searchsorted(start, stops)


def windows(h: np.ndarray, ends: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all runs of so many words, and the text of each; a shorter text is one run."""
    doc = np.repeat(np.arange(len(ends)), np.diff(ends, prepend=0))
    turn = [mix(np.uint64(k + 1) * np.full(1, _BASE))[0] | np.uint64(1) for k in range(width)]
    n = len(h) - width + 1
    if n > 0:
        s = h[:n] * turn[0]
        for k in range(1, width):
            s = s + h[k : k + n] * turn[k]
        whole = doc[:n] == doc[width - 1 :]
        s, d = mix(s[whole]), doc[:n][whole]
    else:
        s, d = np.zeros(0, np.uint64), np.zeros(0, np.int64)
    sizes = np.diff(ends, prepend=0)
    short = np.flatnonzero((sizes > 0) & (sizes < width))
    if len(short):
        first = ends - sizes
        extra = np.array([np.sum(h[first[i] : ends[i]] * np.array(turn[: sizes[i]]), dtype=np.uint64) + np.uint64(sizes[i]) for i in short], np.uint64)
        s, d = np.concatenate([s, mix(extra)]), np.concatenate([d, short])
    return s, d


def counted(s: np.ndarray, d: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct (text, hash) in order, with counts: texts, hashes, counts."""
    order = np.lexsort((s, d))
    s, d = s[order], d[order]
    new = np.ones(len(s), bool)
    new[1:] = (s[1:] != s[:-1]) | (d[1:] != d[:-1])
    at = np.flatnonzero(new)
    return d[at], s[at], np.diff(at, append=len(s))
