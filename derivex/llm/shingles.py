"""Word and shingle hashes of blocks of texts, vectorised over all bytes of a block."""

from __future__ import annotations

import numpy as np

BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(BASE, -1, 1 << 64)
_powers = np.ones(1, np.uint64)
_inverses = np.ones(1, np.uint64)
WIDTH = 5

_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64 bits."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _grown(table: np.ndarray, base: int, n: int) -> np.ndarray:
    while len(table) < n:
        table = np.concatenate([table, table * np.uint64(pow(base, len(table), 1 << 64))])
    return table


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """BASE to 0..n-1 and the inverses, modulo 2^64."""
    global _powers, _inverses
    _powers, _inverses = _grown(_powers, BASE, n), _grown(_inverses, _INVERSE, n)
    return _powers[:n], _inverses[:n]


def prefix_hashes(data: np.ndarray) -> np.ndarray:
    """c with c[j] - c[i] = BASE^i times the polynomial hash of data[i:j]."""
    up, _ = powers(len(data))
    out = np.zeros(len(data) + 1, np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up, out=out[1:])
    return out


def span_hashes(prefix: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    _, down = powers(len(prefix))
    return mix((prefix[ends] - prefix[starts]) * down[starts] + (ends - starts).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def words(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words of the texts, and the number of words of each."""
    raw = [x.encode() for x in texts]
    data = np.frombuffer(b" ".join(raw) + b" ", np.uint8)
    solid = ~_SPACE[data]
    edge = np.flatnonzero(solid[1:] != solid[:-1]) + 1
    if solid[0]:
        edge = np.concatenate([[0], edge])
    starts, ends = edge[0::2], edge[1::2]
    stops = np.cumsum([len(x) + 1 for x in raw])
    counts = np.diff(np.concatenate([[0], np.searchsorted(starts, stops)]))
    return span_hashes(prefix_hashes(data), starts, ends), counts.astype(np.int64)


def shingles(hashes: np.ndarray, counts: np.ndarray, width: int = WIDTH) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all shingles, and the number of shingles of each text; a text of fewer words is one shingle."""
    n = len(hashes)
    ends = np.cumsum(counts)
    rolled = np.zeros(max(0, n - width + 1), np.uint64)
    for i in range(width):
        rolled = rolled * np.uint64(BASE) + hashes[i : i + len(rolled)]
    rolled = mix(rolled)
    doc = np.repeat(np.arange(len(counts)), counts)
    whole = doc[: len(rolled)] == doc[width - 1 :]
    got, owner = rolled[whole], doc[: len(rolled)][whole]
    number = np.maximum(counts - width + 1, 0)
    short = np.flatnonzero((counts > 0) & (counts < width))
    if len(short):
        own = np.array([_fold(hashes[ends[i] - counts[i] : ends[i]]) for i in short], np.uint64)
        order = np.argsort(np.concatenate([owner, short]), kind="stable")
        got = np.concatenate([got, own])[order]
        number[short] = 1
    return got, number


def _fold(xs: np.ndarray) -> int:
    out = len(xs)
    for x in xs.tolist():
        out = (out * BASE + x) & 0xFFFFFFFFFFFFFFFF
    return int(mix(np.array([out], np.uint64))[0])


def sequence_hashes(hashes: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two independent hashes of each text's sequence of words."""
    place = np.arange(len(hashes), dtype=np.uint64) - np.repeat(np.cumsum(counts) - counts, counts).astype(np.uint64)
    out = []
    for salt in (0x632BE59BD9B4E019, 0xC2B2AE3D27D4EB4F):
        own = mix(mix(hashes + np.uint64(salt)) + mix(place + np.uint64(salt)))
        total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(own, dtype=np.uint64)])
        ends = np.cumsum(counts)
        out.append(mix(total[ends] - total[ends - counts] + counts.astype(np.uint64)))
    return out[0], out[1]
