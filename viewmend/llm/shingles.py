"""Word shingles of whole texts as sorted 64-bit hashes, computed for many texts at once."""

from __future__ import annotations

import numpy as np

_SLICE_BYTES = 1 << 20
_BASE = 0x5851F42D4C957F2D  # odd, so that its powers have inverses modulo 2**64
_BLANK = np.zeros(256, dtype=bool)
_BLANK[[9, 10, 11, 12, 13, 32]] = True
_BYTES = np.random.default_rng(2024).integers(1, 2**63, 256, dtype=np.uint64)
_powers: list[np.ndarray] = []


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The base's powers 0..n-1 and their inverses, modulo 2**64."""
    if not _powers or len(_powers[0]) < n:
        size = max(n, 1 << 16)
        out = []
        for x in (_BASE, pow(_BASE, -1, 2**64)):
            p = np.full(size, x, dtype=np.uint64)
            p[0] = 1
            out.append(np.cumprod(p))
        _powers[:] = out
    return _powers[0][:n], _powers[1][:n]


def _slice(raw: list[bytes], n: int) -> list[np.ndarray]:
    data = np.frombuffer(b" ".join(raw) + b" ", dtype=np.uint8)
    word = ~_BLANK[data]
    starts = np.flatnonzero(word & ~np.concatenate([[False], word[:-1]]))
    ends = np.flatnonzero(word & ~np.concatenate([word[1:], [False]])) + 1
    if not len(starts):
        return [np.zeros(0, dtype=np.uint64)] * len(raw)
    power, inverse = powers(len(data) + 1)
    sums = np.zeros(len(data) + 1, dtype=np.uint64)
    np.cumsum(_BYTES[data] * power[:-1], out=sums[1:])
    words = mix((sums[ends] - sums[starts]) * inverse[starts] + (ends - starts).astype(np.uint64))
    upto = np.searchsorted(starts, np.cumsum([len(r) + 1 for r in raw]))
    chain = np.full(len(words), n, dtype=np.uint64)
    count = max(0, len(words) - n + 1)
    chain = chain[:count]
    for j in range(n):
        chain = mix(chain * np.uint64(0x9E3779B97F4A7C15) + words[j : j + count])
    out, begin = [], 0
    for end in upto.tolist():
        if end - begin >= n:
            out.append(np.unique(chain[begin : end - n + 1]))
        elif end > begin:
            one = np.full(1, end - begin, dtype=np.uint64)
            for w in words[begin:end]:
                one = mix(one * np.uint64(0x9E3779B97F4A7C15) + w)
            out.append(one)
        else:
            out.append(np.zeros(0, dtype=np.uint64))
        begin = end
    return out


def shingle_sets(texts: list[str | None], n: int) -> list[np.ndarray]:
    """The distinct n-word shingles of each text, A-Z in lower case; of fewer words, the whole sequence as one."""
    out: list[np.ndarray] = []
    some, size = [], 0
    for text in texts:
        raw = (text or "").encode("utf-8", "surrogatepass").lower()
        some.append(raw)
        size += len(raw)
        if size >= _SLICE_BYTES:
            out += _slice(some, n)
            some, size = [], 0
    if some:
        out += _slice(some, n)
    return out


def set_print(hashes: np.ndarray) -> tuple[int, int]:
    """Two independent 64-bit fingerprints of a set, as signed integers."""
    out = []
    for salt in (np.uint64(0xD6E8FEB86659FD93), np.uint64(0xA0761D6478BD642F)):
        total = mix(hashes ^ salt).sum(dtype=np.uint64) + np.uint64(len(hashes))
        out.append(int(mix(np.array([total]))[0].view(np.int64)))
    return out[0], out[1]
