"""Path filters of a batch of graphs, bit for bit those of ``index.path_bloom``, and the hash that they are made of."""

from __future__ import annotations

import numpy as np

from uncertain_patterns.operators.index import BloomShape

_P1, _P2, _P3, _P4, _P5 = (np.uint64(p) for p in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))
#: Where Spark's ``xxhash64`` starts.
SEED = 42


def _turned(x: np.ndarray, bits: int) -> np.ndarray:
    return x << np.uint64(bits) | x >> np.uint64(64 - bits)


def _round(acc: np.ndarray, word: np.ndarray) -> np.ndarray:
    return _turned(acc + word * _P2, 31) * _P1


def xxhash64(data: np.ndarray, seed: np.ndarray) -> np.ndarray:
    """XXH64 of rows of bytes of one length, each from a seed of its own."""
    n, at = data.shape[1], 0
    word = lambda at, width: np.ascontiguousarray(data[:, at : at + width]).view(f"<u{width}")[:, 0].astype(np.uint64)
    if n >= 32:
        v = [seed + _P1 + _P2, seed + _P2, seed.copy(), seed - _P1]
        while at + 32 <= n:
            v = [_round(a, word(at + 8 * k, 8)) for k, a in enumerate(v)]
            at += 32
        h = _turned(v[0], 1) + _turned(v[1], 7) + _turned(v[2], 12) + _turned(v[3], 18)
        for a in v:
            h = (h ^ _round(np.zeros_like(a), a)) * _P1 + _P4
    else:
        h = seed + _P5
    h = h + np.uint64(n)
    while at + 8 <= n:
        h = _turned(h ^ _round(np.zeros_like(h), word(at, 8)), 27) * _P1 + _P4
        at += 8
    if at + 4 <= n:
        h = _turned(h ^ word(at, 4) * _P1, 23) * _P2 + _P3
        at += 4
    for k in range(at, n):
        h = _turned(h ^ data[:, k].astype(np.uint64) * _P5, 11) * _P1
    h = (h ^ h >> np.uint64(33)) * _P2
    h = (h ^ h >> np.uint64(29)) * _P3
    return h ^ h >> np.uint64(32)


def of_words(words: list[str], which: np.ndarray, seed: np.ndarray) -> np.ndarray:
    """The hash of ``words[which]``, each from its seed."""
    coded = [w.encode() for w in words]
    lengths = np.array([len(w) for w in coded], np.int64)
    out = np.empty(len(which), np.uint64)
    for n in np.unique(lengths[which]):
        chosen = np.flatnonzero(lengths == n)
        place = np.zeros(len(words), np.int64)
        place[chosen] = np.arange(len(chosen))
        rows = np.flatnonzero(lengths[which] == n)
        data = np.frombuffer(b"".join(coded[k] for k in chosen), np.uint8).reshape(len(chosen), n)
        out[rows] = xxhash64(data[place[which[rows]]], seed[rows])
    return out


def pair_hashes(words: list[str], la: np.ndarray, lb: np.ndarray, hashes: int) -> np.ndarray:
    """``BloomShape.places`` of pairs of words (by place): a row of signed hashes for each pair."""
    first = of_words(words, np.arange(len(words)), np.full(len(words), SEED, np.uint64))
    both = of_words(words, lb, first[la])
    number = lambda k: np.broadcast_to(np.frombuffer(np.int32(k).tobytes(), np.uint8), (len(both), 4))
    return np.stack([xxhash64(number(k), both) for k in range(hashes)], axis=1).view(np.int64)


def sizes(counts: np.ndarray, shape: BloomShape) -> np.ndarray:
    """Bits of the filters of so many pairs; none where there is none."""
    return np.where(counts > 0, np.maximum(1, np.ceil(counts * shape.bits_per_item / 64)) * 64, 0).astype(np.int64)


class Filters:
    """The filters of one path length of a batch: pairs are coded labels, ``graph`` the place of a graph."""

    def __init__(self, words: list[str], la: np.ndarray, lb: np.ndarray, graph: np.ndarray, n: int, shape: BloomShape):
        self.shape, self.size = shape, sizes(np.bincount(graph, minlength=n), shape)
        self.start = np.cumsum(self.size) - self.size
        self.bits = np.zeros(int(self.size.sum()), bool)
        pair, which = np.unique(la * len(words) + lb, return_inverse=True)
        hashes = pair_hashes(words, pair // max(len(words), 1), pair % max(len(words), 1), shape.hashes)
        for k in range(shape.hashes):
            self.bits[self.start[graph] + hashes[which, k] % self.size[graph]] = True

    def have(self, la: str, lb: str) -> np.ndarray:
        """The graphs whose filter has all bits of a pair, as a mask."""
        out = self.size > 0
        for h in pair_hashes([la, lb], np.array([0]), np.array([1]), self.shape.hashes)[0]:
            held = np.flatnonzero(out)
            out[held] = self.bits[self.start[held] + h % self.size[held]]
        return out
