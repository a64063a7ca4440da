"""Bucket decoding by pieces: each layer recovers short pieces of heavy bucket numbers, and names join the pieces.

A bucket number is cut into chunks.  Layer l sees only the triple (its name of the bucket, the chunk, the next
layer's name), so its table has a size that doesn't follow the number of buckets.  Heavy triples are edges of a graph
on (layer, name); the pieces of one bucket lie on a ring in one connected component.
"""

from __future__ import annotations

import numpy as np

MOST = 1 << 20


def _names(index: np.ndarray, bits: int, layers: int, draw: np.random.Generator) -> list[np.ndarray]:
    """One multiplicative hash per layer."""
    odd = draw.integers(1 << 40, 1 << 62, layers, dtype=np.uint64) | np.uint64(1)
    with np.errstate(over="ignore"):
        return [((index.astype(np.uint64) + np.uint64(1)) * a >> np.uint64(64 - bits)).astype(np.int64) for a in odd]


def _components(edges: list[tuple[tuple[int, int], tuple[int, int]]]) -> dict:
    parent: dict = {}

    def root(x):
        while parent.setdefault(x, x) != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for a, b in edges:
        parent[root(a)] = root(b)
    return {x: root(x) for x in list(parent)}


class ClusteredLevels:
    """The linear tables of the decoder: per layer `copies` small CountSketches of the triples, and one of the buckets
    themselves for values.  Their size follows the layers (the bits of a bucket number), not the number of buckets."""

    def __init__(self, log2_m: int, chunk_bits: int = 4, name_bits: int = 6, copies: int = 5, width: int = 1 << 11, seed: int = 13):
        self.bits, self.chunk_bits, self.name_bits, self.copies, self.width = log2_m, chunk_bits, name_bits, copies, width
        self.layers = max(1, -(-log2_m // chunk_bits))
        m = 1 << log2_m
        index, draw = np.arange(m), np.random.default_rng(seed)
        names = _names(index, name_bits, self.layers, draw)
        cells = 1 << (2 * name_bits + chunk_bits)
        self.cell = []
        for layer in range(self.layers):
            chunk = index >> layer * chunk_bits & (1 << chunk_bits) - 1
            self.cell.append((names[layer] << chunk_bits | chunk) << name_bits | names[(layer + 1) % self.layers])
        # a bucket's sign is its own, so two heavy buckets of one triple cancel in few copies only
        self.sign = [draw.choice(np.array([-1, 1], np.int8), m) for _ in range(copies)]
        self.slot = [[draw.integers(0, width, cells) for _ in range(copies)] for _ in range(self.layers)]
        self.own = [draw.integers(0, width, m) for _ in range(copies)]

    def compress(self, values: np.ndarray) -> np.ndarray:
        out = [np.bincount(self.slot[layer][c][self.cell[layer]], values * self.sign[c], self.width) for layer in range(self.layers) for c in range(self.copies)]
        return np.concatenate(out + [np.bincount(self.own[c], values * self.sign[c], self.width) for c in range(self.copies)])

    def decode(self, tables: np.ndarray, threshold: float) -> list[int]:
        """Buckets of |value| >= threshold; an error where threshold is so low that the pieces don't separate."""
        t = tables.reshape(self.layers + 1, self.copies, self.width)
        chunk_bits, name_bits, layers = self.chunk_bits, self.name_bits, self.layers
        pieces: list[list[tuple[int, int, int]]] = []
        for layer in range(layers):
            size = np.median([np.abs(t[layer, c][self.slot[layer][c]]) for c in range(self.copies)], axis=0)
            hit = np.intersect1d(np.flatnonzero(size >= threshold / 2), self.cell[layer])
            pieces.append([(int(h >> chunk_bits + name_bits), int(h >> name_bits & (1 << chunk_bits) - 1), int(h & (1 << name_bits) - 1)) for h in hit])
        member = _components([((k, a), ((k + 1) % layers, b)) for k, layer in enumerate(pieces) for a, _, b in layer])
        found = []
        for group in set(member.values()):
            # rings of pieces inside one component: (first name, present name, bucket so far)
            rings = [(a, a, 0) for a in sorted({a for a, _, _ in pieces[0]}) if member[0, a] == group]
            for k, layer in enumerate(pieces):
                after: dict[int, list[tuple[int, int]]] = {}
                for a, c, b in layer:
                    after.setdefault(a, []).append((c, b))
                rings = [(first, b, bucket | c << k * chunk_bits) for first, a, bucket in rings for c, b in after.get(a, ())]
                if len(rings) > MOST:
                    raise ValueError("too many piece combinations; raise the threshold or name_bits")
            found += [bucket for first, last, bucket in rings if first == last and bucket < 1 << self.bits]
        found = np.array(sorted(set(found)), dtype=np.int64)
        if not len(found):
            return []
        est = np.median([t[layers, c][self.own[c][found]] * self.sign[c][found] for c in range(self.copies)], axis=0)
        return found[np.abs(est) >= threshold].tolist()


def clustered_decoder(values: np.ndarray, threshold: float, chunk_bits: int = 4, name_bits: int = 6, copies: int = 5, seed: int = 13) -> list[int]:
    levels = ClusteredLevels(int(len(values)).bit_length() - 1, chunk_bits, name_bits, copies, seed=seed)
    return levels.decode(levels.compress(values), threshold)
