"""Set intersections on sorted integer arrays, and the local depth-first enumeration that uses them."""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np

from subgraph_spark.query.pattern import QueryGraph

Set = np.ndarray


def merge(a: Set, b: Set) -> Set:
    """Two pointers over plain lists."""
    x, y, out, i, j = a.tolist(), b.tolist(), [], 0, 0
    while i < len(x) and j < len(y):
        if x[i] == y[j]:
            out.append(x[i])
            i += 1
            j += 1
        elif x[i] < y[j]:
            i += 1
        else:
            j += 1
    return np.array(out, np.int64)


def merge_vec(a: Set, b: Set) -> Set:
    return np.intersect1d(a, b, assume_unique=True)


def gallop(a: Set, b: Set) -> Set:
    """Each element of the shorter set is sought in the longer one from where the last was found."""
    x, y = (a, b) if len(a) <= len(b) else (b, a)
    y, out, at = y.tolist(), [], 0
    for v in x.tolist():
        step = 1
        while at + step < len(y) and y[at + step] < v:
            step *= 2
        at = bisect_left(y, v, at, min(len(y), at + step + 1))
        if at < len(y) and y[at] == v:
            out.append(v)
    return np.array(out, np.int64)


def hybrid(a: Set, b: Set, ratio: int = 32) -> Set:
    """Galloping where sizes differ much, else merge."""
    small, large = sorted((len(a), len(b)))
    return gallop(a, b) if large > ratio * max(1, small) else merge(a, b)


def hybrid_vec(a: Set, b: Set, ratio: int = 8) -> Set:
    """The same on whole arrays: binary search of all elements at once, else a vector merge."""
    x, y = (a, b) if len(a) <= len(b) else (b, a)
    if len(y) > ratio * max(1, len(x)):
        at = np.searchsorted(y, x)
        at[at == len(y)] = 0
        return x[y[at] == x] if len(y) else x[:0]
    return merge_vec(a, b)


def to_blocks(a: Set) -> tuple[Set, Set]:
    block, at = np.unique(a >> 6, return_index=True)
    bits = np.bitwise_or.reduceat(np.uint64(1) << (a & 63).astype(np.uint64), at) if len(a) else np.zeros(0, np.uint64)
    return block, bits


def blocks(a: Set, b: Set) -> Set:
    """Compact sets: common blocks, one AND for each, then bits to elements."""
    (ba, wa), (bb, wb) = to_blocks(a), to_blocks(b)
    common, i, j = np.intersect1d(ba, bb, assume_unique=True, return_indices=True)
    words = wa[i] & wb[j]
    held = np.unpackbits(words.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little") if len(words) else np.zeros((0, 64), np.uint8)
    row, bit = np.nonzero(held)
    return common[row] * 64 + bit


INTERSECT: dict[str, Callable[[Set, Set], Set]] = {"merge": merge, "merge_vec": merge_vec, "gallop": gallop, "hybrid": hybrid, "hybrid_vec": hybrid_vec, "blocks": blocks}
NONE = np.zeros(0, np.int64)


class TrieIndex:
    """Sorted keys with slices of sorted neighbours; lookup by binary search."""

    def __init__(self, a: Set, b: Set):
        order = np.lexsort((b, a))
        a, self.to = a[order], b[order]
        self.keys, at = np.unique(a, return_index=True)
        self.at = np.append(at, len(a))

    def get(self, v: int) -> Set:
        i = int(np.searchsorted(self.keys, v))
        return self.to[self.at[i] : self.at[i + 1]] if i < len(self.keys) and self.keys[i] == v else NONE


class EncodedIndex:
    """Neighbours by dense position: lookup is one step."""

    def __init__(self, a: Set, b: Set):
        order = np.lexsort((b, a))
        self.to = b[order]
        size = int(a.max()) + 1 if len(a) else 0
        self.at = np.concatenate([[0], np.cumsum(np.bincount(a, minlength=size))]) if size else np.zeros(1, np.int64)

    def get(self, v: int) -> Set:
        return self.to[self.at[v] : self.at[v + 1]] if v + 1 < len(self.at) else NONE


class HashIndex:
    """Neighbours by a hash table of arrays."""

    def __init__(self, a: Set, b: Set):
        t = TrieIndex(a, b)
        self.map = {int(k): t.to[t.at[i] : t.at[i + 1]] for i, k in enumerate(t.keys)}

    def get(self, v: int) -> Set:
        return self.map.get(v, NONE)


LAYOUTS = {"trie": TrieIndex, "encoded": EncodedIndex, "hash": HashIndex}


@dataclass
class Counters:
    """What an enumeration did, by depth where a list."""

    intermediates: list[int] = field(default_factory=list)
    intersections: int = 0
    empties: int = 0
    conflicts: int = 0
    results: int = 0
    skipped: int = 0


class Enumerator:
    """Depth-first enumeration along an order, with caching of intersections and failing sets as options.

    index(b, w) gives the neighbours of a placed vertex b's value among the candidates of w. Where values are
    positions, which two query vertices number differently, ``ids`` holds each query vertex's ids by position, and
    distinctness is tested on those.
    """

    def __init__(self, q: QueryGraph, order: tuple[int, ...], index: dict, first: Set, semantics: str = "hom", intersect: str = "hybrid_vec", cache: bool = True, failing_sets: bool = False, limit: int | None = None, check_edges: dict | None = None, ids: list[np.ndarray] | None = None):
        self.q, self.order, self.index, self.first = q, order, index, first
        self.iso, self.cross = semantics == "iso", INTERSECT[intersect]
        self.cache, self.failing, self.limit = cache, failing_sets, limit
        self.back = [tuple(w for w in order[:i] if (w, v) in index) for i, v in enumerate(order)]
        self.check = check_edges or {}
        self.ids = [x.tolist() for x in ids] if ids is not None and self.iso else None
        self.count = Counters([0] * q.n)
        self.memo: list[tuple | None] = [None] * q.n
        # a vertex and all it depends on, as bit masks over query vertices
        self.ancestors = [0] * q.n
        for i, v in enumerate(order):
            mask = 1 << v
            for w in order[:i]:
                if w in q.adjacent[v]:
                    mask |= self.ancestors[w]
            self.ancestors[v] = mask

    def candidates(self, i: int, bound: list[int]) -> Set:
        v, back = self.order[i], self.back[i]
        if not back:
            return self.first
        key = tuple(bound[b] for b in back)
        if self.cache and len(back) > 1 and (kept := self.memo[i]) and kept[0] == key:
            return kept[1]
        lists = sorted((self.index[b, v].get(k) for b, k in zip(back, key, strict=True)), key=len)
        out = lists[0]
        for other in lists[1:]:
            self.count.intersections += 1
            out = self.cross(out, other)
        self.memo[i] = (key, out)
        return out

    def run(self) -> Iterator[tuple[int, ...]]:
        bound = [-1] * self.q.n
        yield from self._extend(0, bound, {})

    def _extend(self, i: int, bound: list[int], used: dict[int, int]) -> Iterator[tuple[int, ...]]:
        """Yields matches; self.reason afterwards is the failing set of this subtree, 0 if it held a match."""
        v, last = self.order[i], i + 1 == self.q.n
        found = self.candidates(i, bound)
        if not len(found):
            self.count.empties += 1
            self.reason = self.ancestors[v]
            return
        union, matched = 0, False
        for x in found.tolist():
            if self.limit is not None and self.count.results >= self.limit:
                return
            key = self.ids[v][x] if self.ids else x
            if self.iso and key in used:
                self.count.conflicts += 1
                union |= self.ancestors[v] | self.ancestors[used[key]]
                continue
            if any(not self.check[b, v](bound[b], x) for b in self.order[:i] if (b, v) in self.check):
                self.count.empties += 1
                union |= self.ancestors[v]
                continue
            bound[v] = x
            self.count.intermediates[i] += 1
            if last:
                self.count.results += 1
                matched = True
                yield tuple(bound)
                continue
            if self.iso:
                used[key] = v
            before = self.count.results
            yield from self._extend(i + 1, bound, used)
            if self.iso:
                del used[key]
            if self.count.results > before:
                matched = True
            elif self.failing and not matched and not self.reason >> v & 1:
                self.count.skipped += 1  # no other value of v can repair the failure
                return
            else:
                union |= self.reason
        self.reason = 0 if matched else union | self.ancestors[v]
