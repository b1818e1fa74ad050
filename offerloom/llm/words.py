"""White-space words of many texts hashed at once with numpy.

Words are maximal runs of anything but space, tab, line feed, vertical tab, form feed and carriage
return; A-Z count as a-z. Hashes are 64 bits: a polynomial over random byte values, then mixed.
"""

from __future__ import annotations

import numpy as np

MASK = (1 << 64) - 1
BASE = 0x9E3779B97F4A7C15 | 1
INVERSE = pow(BASE, -1, 1 << 64)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of unsigned 64-bit values."""
    x = x ^ (x >> np.uint64(31))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xA5CB9243F0AEDD1B)
    return x ^ (x >> np.uint64(29))


BYTE_VALUE = mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(BASE))
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
SPACE = np.zeros(256, dtype=bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True
_powers: dict[str, np.ndarray] = {}


def powers(n: int, base: int, name: str) -> np.ndarray:
    have = _powers.get(name)
    if have is None or len(have) < n:
        have = np.full(max(n, 1 << 16), base, dtype=np.uint64)
        have[0] = 1
        have = _powers[name] = np.multiply.accumulate(have)
    return have[:n]


def hash_words(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(hash of every word, text of every word, length in bytes of every word), in order."""
    data = np.frombuffer(b" ".join(texts) + b" ", dtype=np.uint8)
    starts_of_text = np.zeros(len(texts) + 1, dtype=np.int64)
    np.cumsum([len(t) + 1 for t in texts], out=starts_of_text[1:])
    space = SPACE[data]
    edge = np.diff(space.astype(np.int8), prepend=np.int8(1))
    start, end = np.flatnonzero(edge == -1), np.flatnonzero(edge == 1)
    value = BYTE_VALUE[LOWER[data]] * powers(len(data), BASE, "up")
    total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(value, dtype=np.uint64)])
    h = (total[end] - total[start]) * powers(len(data), INVERSE, "down")[start]
    owner = np.searchsorted(starts_of_text, start, side="right") - 1
    return mix(h + (end - start).astype(np.uint64)), owner, end - start


def shingle_sets(texts: list[bytes], k: int) -> list[np.ndarray]:
    """Sorted distinct hashes of each text's k-word shingles; fewer words: the whole sequence as one."""
    h, owner, _ = hash_words(texts)
    n_words = np.bincount(owner, minlength=len(texts))
    first = np.concatenate([[0], np.cumsum(n_words)])
    if len(h) >= k:
        m = len(h) - k + 1
        s = np.zeros(m, dtype=np.uint64)
        for j in range(k):
            s = mix(s * np.uint64(BASE) + h[j : j + m])
    out = []
    for i, n in enumerate(n_words):
        a = first[i]
        if n >= k:
            out.append(np.unique(s[a : a + n - k + 1]))
        elif n:
            x = np.full(1, n, dtype=np.uint64)
            for w in h[a : a + n]:
                x = mix(x * np.uint64(INVERSE) + w)
            out.append(x)
        else:
            out.append(np.empty(0, dtype=np.uint64))
    return out
