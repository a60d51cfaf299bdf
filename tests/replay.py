"""One-pass forms of the methods in plain Python: the ground truth for the relational ones."""

import hashlib
import heapq
from itertools import combinations


def h60(seed, *parts):
    return int(hashlib.md5(":".join(map(str, (seed, *parts))).encode()).hexdigest()[:15], 16)


def level(rank, offset=1):
    return 60 - rank.bit_length() + offset


class Graph:
    def __init__(self):
        self.near = {}

    def add(self, u, v):
        n = self.common(u, v)
        self.near.setdefault(u, set()).add(v)
        self.near.setdefault(v, set()).add(u)
        return n

    def remove(self, u, v):
        self.near[u].discard(v)
        self.near[v].discard(u)
        return self.common(u, v)

    def common(self, u, v):
        return len(self.near.get(u, set()) & self.near.get(v, set()))


def bucket_min(pairs, k, offset=1):
    """Per time: phi, non-empty buckets, n_hat; and the final slots."""
    slots, graph, phi, q, n_hat, curve = {}, Graph(), 0, 1.0, 0.0, []
    for u, v in pairs:
        if u != v:
            lo, hi = min(u, v), max(u, v)
            rank, bucket = h60(1, lo, hi), h60(2, lo, hi) % k
            old = slots.get(bucket)
            if old is None or rank < old[0]:
                before = 0 if old is None else level(old[0], offset)
                if old is not None:
                    phi -= graph.remove(old[1], old[2])
                phi += graph.add(lo, hi)
                slots[bucket] = (rank, lo, hi)
                if level(rank, offset) > before:
                    n_hat += 1 / q
                    q += (2.0 ** -level(rank, offset) - 2.0**-before) / k
        curve.append((phi, len(slots), n_hat))
    return curve, slots


def bottom_k(pairs, k):
    heap, held, graph, phi, curve = [], set(), Graph(), 0, []
    for u, v in pairs:
        e = (min(u, v), max(u, v))
        if u != v and e not in held:
            rank = h60(1, *e)
            if len(heap) < k:
                heapq.heappush(heap, (-rank, e))
                held.add(e)
                phi += graph.add(*e)
            elif rank < -heap[0][0]:
                _, gone = heapq.heapreplace(heap, (-rank, e))
                held.discard(gone)
                phi -= graph.remove(*gone)
                held.add(e)
                phi += graph.add(*e)
        curve.append(phi)
    return curve, held


def bloom(pairs, bits, hashes):
    """First arrivals that pass the filter."""
    on, passed = set(), []
    for u, v in pairs:
        if u != v:
            e = (min(u, v), max(u, v))
            places = {h60(101 + j, *e) % bits for j in range(hashes)}
            if not places <= on:
                on |= places
                if e not in passed:
                    passed.append(e)
    return passed


def count(edges):
    g = Graph()
    return sum(g.add(*e) for e in set(edges))


def class_of(ab, ac, bc):
    """Class of a triangle by comparing with every drawing of every class."""
    arcs = set()
    for (x, y), side in (((0, 1), ab), ((0, 2), ac), ((1, 2), bc)):
        if side & 1:
            arcs.add((x, y))
        if side & 2:
            arcs.add((y, x))
    drawn = {
        1: {(0, 1), (1, 2), (2, 0)},
        2: {(0, 1), (1, 2), (0, 2)},
        3: {(0, 1), (1, 0), (2, 0), (2, 1)},
        4: {(0, 1), (1, 0), (2, 0), (1, 2)},
        5: {(0, 1), (1, 0), (0, 2), (1, 2)},
        6: {(0, 1), (1, 0), (0, 2), (2, 0), (1, 2)},
        7: {(0, 1), (1, 0), (0, 2), (2, 0), (1, 2), (2, 1)},
    }
    for i, want in drawn.items():
        for p in ((0, 1, 2), (0, 2, 1), (1, 0, 2), (1, 2, 0), (2, 0, 1), (2, 1, 0)):
            if {(p[x], p[y]) for x, y in want} == arcs:
                return i
    raise AssertionError(arcs)


def directed_counts(labels):
    """Class counts of a {(lo, hi): label} graph by looking at every three nodes."""
    nodes = sorted({x for e in labels for x in e})
    out = dict.fromkeys(range(1, 8), 0)
    for a, b, c in combinations(nodes, 3):
        if (a, b) in labels and (a, c) in labels and (b, c) in labels:
            out[class_of(labels[a, b], labels[a, c], labels[b, c])] += 1
    return out
