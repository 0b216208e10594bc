"""Sets of hashed word shingles for batches of texts."""

from __future__ import annotations

import numpy as np

WORDS = 5
SPACE = np.zeros(256, bool)
SPACE[[32, *range(9, 14)]] = True
_draw = np.random.default_rng(6)
VALUE = _draw.integers(1, 1 << 63, 256, dtype=np.uint64)
VALUE[65:91] = VALUE[97:123]  # A-Z as a-z
R = np.uint64(0xD6E8FEB86659FD93)
C = np.uint64(0xA0761D6478BD642F)


def mix(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(30))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h = h ^ (h >> np.uint64(27))
    h = h * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


class Powers:
    """Powers of an odd number and of its inverse, so that a hash doesn't depend on the place."""

    def __init__(self):
        self.up = self.down = np.ones(1, np.uint64)

    def to(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if n > len(self.up):
            n = max(n, 1 << 20)
            inverse = np.uint64(pow(int(R), -1, 1 << 64))
            self.up, self.down = (np.concatenate([np.ones(1, np.uint64), np.cumprod(np.full(n, x, np.uint64))]) for x in (R, inverse))
        return self.up, self.down


POWERS = Powers()


def word_hashes(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hash, start and end of every word of a byte array."""
    word = np.zeros(len(raw) + 2, bool)
    word[1:-1] = ~SPACE[raw]
    edge = np.flatnonzero(word[1:] != word[:-1])
    start, end = edge[::2], edge[1::2]
    up, down = POWERS.to(len(raw) + 1)
    sums = np.zeros(len(raw) + 1, np.uint64)
    np.cumsum(VALUE[raw] * up[: len(raw)], out=sums[1:])
    return mix((sums[end] - sums[start]) * down[start] + (end - start).astype(np.uint64)), start, end


def shingle_sets(texts: list[bytes], words: int = WORDS) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each text; a text of fewer words has its whole sequence as one."""
    raw = np.frombuffer(b"\n".join(texts), np.uint8)
    h, start, _ = word_hashes(raw)
    bounds = np.cumsum([0, *[len(t) + 1 for t in texts]])
    at = np.searchsorted(start, bounds)
    windows = np.zeros(len(h), np.uint64)
    for k in range(words):  # the shingle that begins at each word, were there no text bounds
        windows[: len(h) - k] += h[k:] * np.uint64(pow(int(C), k + 1, 1 << 64))
    windows = mix(windows)
    out = []
    for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
        n = b - a
        if n >= words:
            out.append(np.unique(windows[a : b - words + 1]))
        elif n:
            short = sum((int(x) * pow(int(C), k + 1, 1 << 64) for k, x in enumerate(h[a:b])), n)
            out.append(mix(np.array([short & (1 << 64) - 1], np.uint64)))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def set_digest(s: np.ndarray) -> tuple[int, int]:
    """128 bits that name a set, as signed numbers."""
    a = mix(s).sum(dtype=np.uint64) + np.uint64(len(s))
    b = mix(s * C + np.uint64(7)).sum(dtype=np.uint64)
    return int(np.int64(a.view(np.int64) if hasattr(a, "view") else a)), int(b.view(np.int64))


def common(a: np.ndarray, b: np.ndarray) -> int:
    """Size of the intersection of two sorted distinct arrays."""
    if len(a) > len(b):
        a, b = b, a
    if not len(a):
        return 0
    at = np.searchsorted(b, a)
    at[at == len(b)] = len(b) - 1
    return int((b[at] == a).sum())
