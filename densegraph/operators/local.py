"""Hub reduction of one part of a graph, and block extraction of one that fits, inside one task: the same steps as the
distributed rounds, on lists."""

from __future__ import annotations

from collections import Counter, defaultdict

import numpy as np

from ..sources.graphs import P, constants
from .discover import pick_blocks


def _clusters(lists: dict[int, set[int]], p: int, seed: int, max_cluster: int) -> list[list[int]]:
    pairs = [constants(seed, j) for j in range(p)]
    prints = {s: tuple(min((a * (d % P) + b) % P for d in x) for a, b in pairs) for s, x in lists.items() if x}
    groups, out = [list(prints)], []
    for level in range(p):
        split = defaultdict(list)
        for g in groups:
            for s in g:
                split[prints[s][: level + 1]].append(s)
        groups = []
        for g in split.values():
            (out if len(g) <= max_cluster or level == p - 1 else groups).append(g)
    return [sorted(g) for g in out if len(g) > 1]


def reduce_edges(edges: list[tuple[int, int]], es: int, rounds: int, p: int = 2, max_cluster: int = 100, gain: str = "product", seed: int = 42) -> tuple[list[tuple[int, int]], dict[int, int]]:
    """(reduced edges, hubs with their rounds) of a part; hub ids are negative."""
    lists: dict[int, set[int]] = defaultdict(set)
    for s, d in edges:
        lists[s].add(d)
    hubs: dict[int, int] = {}
    for k in range(rounds):
        found = []
        for group in _clusters(lists, p, seed + k, max_cluster):
            f = Counter(d for s in group for d in lists[s])
            found += pick_blocks({s: sorted((d for d in lists[s] if f[d] > 1), key=lambda d: (-f[d], d)) for s in group}, es, gain)
        if not found:
            break
        for own, targets in found:
            hub = -len(hubs) - 1
            hubs[hub] = k + 1
            for s in own:
                lists[s].difference_update(targets)
                lists[s].add(hub)
            lists[hub].update(targets)
    return [(s, d) for s, x in lists.items() for d in sorted(x)], hubs


def _groups(*keys: np.ndarray) -> np.ndarray:
    """A number for each row: rows that are equal in all keys have the same."""
    order = np.lexsort(keys)
    new = np.zeros(len(order), bool)
    for k in keys:
        new[1:] |= k[order][1:] != k[order][:-1]
    out = np.empty(len(order), np.int64)
    out[order] = np.cumsum(new)
    return out


def _cluster_rows(prints: list[np.ndarray], w: np.ndarray, max_cluster: int) -> np.ndarray:
    """The cluster of each list, as `discover.cluster` makes them; -1 for one alone."""
    level = np.ones(len(w), np.int64)
    for i in range(1, len(prints)):
        g = _groups(*prints[:i])
        level += np.bincount(g, w)[g] > max_cluster
    g = _groups(level, *(np.where(level > i, h, -1) for i, h in enumerate(prints)))
    return np.where(np.bincount(g, w)[g] > 1, g, -1)


def _by_pair(pair: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The order of pairs' numbers, equal ones by place, and the pairs in it; numbers and places are sorted as one if they fit."""
    bits = len(pair).bit_length()
    if int(pair.max(initial=0)).bit_length() + bits > 63:
        order = np.argsort(pair, kind="stable")
        return order, pair[order]
    both = np.sort(pair << bits | np.arange(len(pair)))
    return both & (1 << bits) - 1, both >> bits


def _with_room(c: np.ndarray, row: np.ndarray, dst: np.ndarray, w: np.ndarray, es: int) -> np.ndarray:
    """Which rows of ordered lists (by cluster and list) belong to lists below a tree node of two targets under which some
    node has ``es`` edges: with fewer targets nothing is saved, so only such a node or one above it can be a block's."""
    start = np.flatnonzero(np.diff(row, prepend=-1))
    size = np.diff(start, append=len(row))
    at = np.flatnonzero(size > 1)
    start, size = start[at], size[at]
    own = w[row[start]]
    top = group = _groups(dst[start + 1], dst[start], c[start])
    good = np.zeros(len(start) + 1, bool)
    here, depth = np.arange(len(start)), 2
    while len(here):
        s = np.bincount(group, own[here])[group]
        good[top[here][(s > 1) & (s * depth >= es)]] = True
        more = np.flatnonzero((s > 1) & (size[here] > depth) & ~good[top[here]])
        here = here[more]
        group = _groups(dst[start[here] + depth], group[more]) if len(here) else here
        depth += 1
    kept = np.zeros(len(w), bool)
    kept[row[start[good[top]]]] = True
    return kept[row]


def _picks(row: np.ndarray, dst: np.ndarray, names: np.ndarray, targets: np.ndarray, w: np.ndarray, prints: list[np.ndarray], es: int, max_cluster: int, gain: str) -> list[tuple[list[int], list[int]]]:
    """The blocks of one round: rows of lists, and targets."""
    here = np.flatnonzero(np.bincount(row, minlength=len(names)))  # lists that still have targets
    own = np.full(len(names), -1)
    own[here] = _cluster_rows([h[here] for h in prints], w[here], max_cluster)
    order, pair = _by_pair((own + 1)[row] * len(targets) + dst)
    # only targets of two sources of a cluster or more go on; lists in no cluster come first
    same = pair[1:] == pair[:-1]
    more = np.zeros(len(pair), bool)
    more[1:] = same
    more[:-1] |= same
    if w.max(initial=0) > 1:
        more |= w[row[order]] > 1
    more[: np.searchsorted(pair, len(targets))] = False
    at, pair = order[more], pair[more]
    start = np.flatnonzero(np.diff(pair, prepend=-1))
    f = np.repeat(np.add.reduceat(w[row[at]], start) if len(start) else start, np.diff(start, append=len(pair)))
    row, dst = row[at], dst[at]
    c = own[row]
    at = np.lexsort((dst, -f, row, c))
    c, row, dst, f = c[at], row[at], dst[at], f[at]
    # a tree node of depth d has at most as many sources as its d-th target: clusters without room for a block are left out
    start = np.flatnonzero(np.diff(row, prepend=-1))
    depth = np.arange(1, len(row) + 1) - np.repeat(start, np.diff(start, append=len(row)))
    room = np.zeros(int(c.max(initial=-1)) + 1, np.int64)
    np.maximum.at(room, c, depth * f)
    at = np.flatnonzero(room[c] >= es)
    c, row, dst = c[at], row[at], dst[at]
    at = np.flatnonzero(_with_room(c, row, dst, w, es))
    c, row, dst = c[at], row[at], dst[at]
    ends = np.flatnonzero(np.diff(row, append=-1))  # a list is in one cluster
    out, lists, lo = [], {}, 0
    for k, end in enumerate(ends.tolist()):
        lists[int(row[end])] = dst[lo : end + 1].tolist()
        lo = end + 1
        if k + 1 == len(ends) or c[ends[k + 1]] != c[end]:
            if len(lists) > 1 or w[row[end]] > 1:
                out += pick_blocks(lists, es, gain, weights={s: int(w[s]) for s in lists})
            lists = {}
    return out


class Left:
    """The edges of weighted lists that no block has taken yet."""

    def __init__(self, cls: np.ndarray, dst: np.ndarray, weight: np.ndarray):
        self.names, row = np.unique(cls, return_inverse=True)
        self.targets, dst = np.unique(dst, return_inverse=True)
        self.w = np.ones(len(self.names), np.int64)
        self.w[row] = weight
        order = np.lexsort((dst, row))
        self.row, self.dst = row[order], dst[order]

    def edges(self) -> tuple[np.ndarray, np.ndarray]:
        return self.names[self.row], self.targets[self.dst]

    def take(self, blocks: list[tuple[np.ndarray, np.ndarray]]) -> None:
        """Take the edges of blocks (K, C), as places of lists and targets, away."""
        if blocks:
            gone = np.concatenate([np.add.outer(np.asarray(k) * len(self.targets), np.asarray(c)).ravel() for k, c in blocks])
            kept = np.ones(len(self.row), bool)
            kept[np.searchsorted(self.row * len(self.targets) + self.dst, gone)] = False
            self.row, self.dst = self.row[kept], self.dst[kept]

    def take_named(self, blocks: list[tuple[np.ndarray, np.ndarray]]) -> None:
        self.take([(np.searchsorted(self.names, k), np.searchsorted(self.targets, c)) for k, c in blocks])

    def round(self, es: int, seed: int, p: int, max_cluster: int, gain: str) -> list[tuple[list[int], list[int]]]:
        """The blocks (K, C) of one round, which are taken."""
        if not len(self.row):
            return []
        start = np.flatnonzero(np.diff(self.row, prepend=-1))
        prints = []
        for a, b in (constants(seed, j) for j in range(p)):
            h = np.full(len(self.names), -1)
            h[self.row[start]] = np.minimum.reduceat(np.fmod(a * np.fmod(self.targets, P) + b, P)[self.dst], start)
            prints.append(h)
        found = _picks(self.row, self.dst, self.names, self.targets, self.w, prints, es, max_cluster, gain)
        self.take(found)
        return [(self.names[k].tolist(), self.targets[c].tolist()) for k, c in found]


def pairs_of(ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All pairs of different ids."""
    src, dst = np.repeat(ids, len(ids)), np.tile(ids, len(ids))
    return src[src != dst], dst[src != dst]


def extract(cls: np.ndarray, dst: np.ndarray, weight: np.ndarray, sizes: tuple[int, ...], threshold: int, p: int = 2, max_cluster: int = 100, gain: str = "product", seed: int = 42) -> tuple[list[tuple[int, list[int], list[int]]], np.ndarray, np.ndarray]:
    """(blocks (es, K, C), and the lists (cls, dst) that are left) of classes, with each row's weight of its class: the
    rounds of `store.extract_blocks` without a job for each."""
    left, out = Left(cls, dst, weight), []
    for es in sizes:
        while len(left.row):
            found = left.round(es, seed, p, max_cluster, gain)
            seed += 1
            out += [(es, k, c) for k, c in found]
            if len(found) < threshold or not found:
                break
        else:
            break
    return out, *left.edges()
