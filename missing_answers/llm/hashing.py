"""Vectorised 64-bit hashes of words, shingles and byte windows."""

from __future__ import annotations

import numpy as np

BASE = 0x9E3779B97F4A7C15
INVERSE = pow(BASE, -1, 1 << 64)
U = np.uint64
_POWERS: list[np.ndarray] = [np.ones(1, U), np.ones(1, U)]
_BYTES = (np.arange(1, 257, dtype=U) * U(0xD6E8FEB86659FD93)) ^ U(0xA5A5A5A5A5A5A5A5)
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> U(33))) * U(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> U(33))) * U(0xC4CEB9FE1A85EC53)
    return x ^ (x >> U(33))


def eight_bytes(buf: np.ndarray) -> np.ndarray:
    """At each position of a byte array, it and the seven bytes after it as a little-endian integer."""
    n, raw = len(buf), buf.tobytes()
    out = np.empty(max(0, n - 7), U)
    for k in range(min(8, len(out))):
        out[k::8] = np.frombuffer(raw, "<u8", (n - k) // 8, k)
    return out


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """BASE**i and BASE**-i (modulo 2**64) for i < n at least."""
    while len(_POWERS[0]) < n:
        m = len(_POWERS[0])
        for k, b in ((0, BASE), (1, INVERSE)):
            _POWERS[k] = np.concatenate([_POWERS[k], _POWERS[k] * U(pow(b, m, 1 << 64))])
    return _POWERS[0], _POWERS[1]


def word_hashes(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words (runs of other than ASCII white space) of all texts, and the number of words of each."""
    joined = b"\n".join(texts)
    if not joined:
        return np.zeros(0, U), np.zeros(len(texts), np.int64)
    buf = np.frombuffer(joined, np.uint8)
    blank = _SPACE[buf]
    edges = np.flatnonzero(np.diff(np.concatenate([[True], blank, [True]]).astype(np.int8)))
    begins, ends = edges[::2], edges[1::2]
    up, down = powers(len(buf) + 1)
    total = np.concatenate([np.zeros(1, U), np.cumsum(_BYTES[buf] * up[: len(buf)], dtype=U)])
    found = mix((total[ends] - total[begins]) * down[begins] + (ends - begins).astype(U))
    stops = np.cumsum([len(t) + 1 for t in texts])
    upto = np.searchsorted(begins, stops)
    return found, np.diff(np.r_[0, upto])


def pieces(buf: np.ndarray, begins: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Parts of an array, end to end."""
    stops = np.cumsum(sizes)
    return buf[np.repeat(begins - (stops - sizes), sizes) + np.arange(stops[-1] if len(stops) else 0)]


def range_hashes(buf: np.ndarray, begins: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two independent hashes, of 64 and 32 bits, of parts of a byte array."""
    up, down = powers(len(buf) + 1)
    out = []
    for table in (_BYTES, mix(_BYTES)):
        total = np.zeros(len(buf) + 1, U)
        np.cumsum(table[buf] * up[: len(buf)], out=total[1:])
        out.append(mix((total[begins + sizes] - total[begins]) * down[begins] + sizes.astype(U)))
    return out[0], (out[1] >> U(32)).astype(np.uint32)


def shingle_sets(texts: list[bytes], width: int = 5) -> list[np.ndarray]:
    """Each text's distinct shingles as sorted hashes. Fewer words than `width` make one shingle; none, the empty set."""
    words, counts = word_hashes(texts)
    if not len(words):
        return [np.zeros(0, U) for _ in texts]
    weights = [U(pow(BASE, 3 * k + 1, 1 << 64)) for k in range(width)]
    padded = np.concatenate([words, np.zeros(width, U)])
    sums = sum((padded[k : k + len(words)] * w for k, w in enumerate(weights)), np.zeros(len(words), U))
    hashes = mix(sums)
    owner = np.repeat(np.arange(len(texts), dtype=np.int32), counts)
    stops = np.cumsum(counts)
    starts = stops - counts
    within = np.arange(len(words)) < (stops - width + 1)[owner]
    for k in np.flatnonzero((counts > 0) & (counts < width)):
        a, n = starts[k], counts[k]
        value = sum((int(words[a + j]) * int(weights[j]) for j in range(n)), int(n) * BASE) & (2**64 - 1)
        hashes[a] = mix(np.array([value], U))[0]
        within[a] = True
    hashes, owner = hashes[within], owner[within]
    order = np.argsort(hashes)
    order = order[np.argsort(owner[order], kind="stable")]
    hashes, owner = hashes[order], owner[order]
    new = np.ones(len(hashes), bool)
    new[1:] = (hashes[1:] != hashes[:-1]) | (owner[1:] != owner[:-1])
    hashes, owner = hashes[new], owner[new]
    return np.split(hashes, np.searchsorted(owner, np.arange(1, len(texts))))
