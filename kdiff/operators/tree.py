"""Backward tree search with errors in one shard: all variants of pruning, statistics and traces.

A frontier of nodes is expanded level by level for many patterns of one length at once. A
node is a range of rows with one anchored column, kept as the band of entries that can
still be within the bound. When a frontier grows past a limit it is worked off in parts,
depth first, so memory stays bounded.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from kdiff.operators.fmindex import Shard, suffix_array
from kdiff.operators.kernels import FAR, a_step_anchored, column_step, key_step
from kdiff.operators.suffixtree import common_prefixes

PRUNES = ("none", "pattern_suffix", "suffix_list", "similar_paths", "both", "suffix_walk", "dominance")
#: Matrix entries of a part of the frontier.
MAX_CELLS = 4_000_000
COUNTERS = ("nodes", "columns", "cells", "steps", "hits", "cut_empty", "cut_high", "cut_similar", "to_suffix")


def packing(m: int, k: int) -> tuple[int, type]:
    """Factor of distances in numbers that hold a distance (up to m) and a length (up to m + k), and their type."""
    big = 1 << (m + k + 1).bit_length()
    return big, np.int32 if (m + 2) * big < 1 << 31 else np.int64


@dataclass
class Found:
    """Hits as arrays, and counters for each pattern and level."""

    pattern: list = field(default_factory=list)
    low: list = field(default_factory=list)
    high: list = field(default_factory=list)
    depth: list = field(default_factory=list)
    distance: list = field(default_factory=list)
    stats: dict = field(default_factory=dict)
    named: list = field(default_factory=list)

    def add(self, pattern, low, high, depth, distance):
        for name, x in (("pattern", pattern), ("low", low), ("high", high), ("distance", distance)):
            getattr(self, name).append(np.asarray(x, np.int64))
        self.depth.append(np.full(len(pattern), depth, np.int64))

    def count(self, name: str, level: int, patterns: np.ndarray, weights=None):
        if len(patterns):
            own = np.bincount(patterns, weights)
            table = self.stats.setdefault(level, {})
            old = table.get(name, np.zeros(0))
            size = max(len(old), len(own))
            table[name] = np.pad(old, (0, size - len(old))) + np.pad(own, (0, size - len(own)))

    def arrays(self):
        return tuple(np.concatenate(x) if x else np.zeros(0, np.int64) for x in (self.pattern, self.low, self.high, self.depth, self.distance))


@dataclass
class _Part:
    depth: int
    low: np.ndarray
    high: np.ndarray
    pattern: np.ndarray
    band: np.ndarray
    key: np.ndarray | None
    a: np.ndarray | None
    path: np.ndarray | None = None


def _band_step(band, depth, width, m, differs_at, symbol_rows):
    """Bands of children one level down; entry b stands for pattern place depth - width + b."""
    n, size = band.shape
    place = depth - width + np.arange(size)
    real = (place >= 1) & (place <= m)
    step = np.full((n, size), FAR, np.int32)
    differs = differs_at(np.clip(place - 1, 0, m - 1), symbol_rows)
    step[:, real] = band[:, real] + differs[:, real]
    longer = np.full((n, size), FAR, np.int32)
    longer[:, :-1] = band[:, 1:] + 1
    np.minimum(step, longer, out=step, where=real[None, :])
    if (place == 0).any():
        step[:, place == 0] = depth
    b = np.arange(size, dtype=np.int32)
    out = np.minimum.accumulate(step - b, axis=1) + b
    out[:, (place < 0) | (place > m)] = FAR
    return np.minimum(out, FAR), place


class TreeSearch:
    """Search of ``patterns`` (equal-length code arrays) in ``shard`` with at most ``k`` errors."""

    def __init__(self, shard: Shard, patterns: np.ndarray, k: int, prune: str = "both", similar: str = "free_start", stop_at_hit: bool = True, rules: str = "1234", banded: bool = True, live_start: bool = True, max_cells: int = MAX_CELLS):
        if prune not in PRUNES:
            raise ValueError(f"prune {prune!r} is not one of {PRUNES}")
        self.shard, self.k, self.m = shard, k, patterns.shape[1]
        if k >= self.m:
            raise ValueError(f"k = {k} matches everything for patterns of {self.m} symbols")
        self.z = np.ascontiguousarray(patterns[:, ::-1])
        self.suffix = prune if prune in ("suffix_list",) else "pattern_suffix" if prune in ("pattern_suffix", "both") else None
        self.walk = prune == "suffix_walk"
        self.similar = similar if prune in ("similar_paths", "both") else "free_start" if self.walk else None
        self.stop, self.rules, self.live_start = stop_at_hit, rules, live_start
        self.width = k if banded and self.similar != "anchored" else self.m + k
        self.max_nodes = max(64, max_cells // (self.m + 1 if self.similar else 2 * self.width + 1))
        self.dominance = prune == "dominance"
        self.big, self.key_type = packing(self.m, k)
        self.leaves = PatternLeaves(self.z) if self.suffix == "pattern_suffix" else None

    def run(self) -> Found:
        out = Found()
        for _ in self._work(out):
            pass
        return out

    def named_nodes(self):
        """(depth, pattern, path, columns) of all nodes, part by part: paths as code points, columns whole if not banded. Only without pruning."""
        out = Found()
        for _ in self._work(out, named=True):
            yield from out.named
            out.named.clear()

    def _work(self, out: Found, named: bool = False):
        m, k = self.m, self.k
        many = len(self.z)
        place = np.arange(-self.width, self.width + 1)
        band = np.where((place >= 0) & (place <= m), place, FAR).astype(np.int32)
        key = np.broadcast_to(np.arange(m + 1, dtype=self.key_type) * self.big, (many, m + 1)) if self.similar == "free_start" else None
        a = np.zeros((many, m + 1), np.int64) if self.similar == "anchored" else None
        zero = np.zeros(many, np.int64)
        todo = [_Part(0, zero, zero + self.shard.n, np.arange(many), np.broadcast_to(band, (many, len(band))), key, a, np.zeros((many, 0), np.uint32) if named else None)]
        out.count("nodes", 0, np.arange(many))
        if named:
            out.named.append((0, todo[0].pattern, todo[0].path, self._whole(todo[0].band, 0)))
        pool: list[tuple] = []
        while todo:
            part = todo.pop()
            if len(part.low) > self.max_nodes:
                at = self.max_nodes
                cut = lambda x, s: None if x is None else x[s]
                for s in (slice(at, None), slice(0, at)):
                    todo.append(_Part(part.depth, part.low[s], part.high[s], part.pattern[s], part.band[s], cut(part.key, s), cut(part.a, s), cut(part.path, s)))
                continue
            if part.depth < m + k or "4" not in self.rules:
                todo += self._expand(part, out, pool)
            while pool:
                self._follow(pool.pop(), out)
            yield

    def _whole(self, band: np.ndarray, depth: int) -> np.ndarray | None:
        return band[:, self.width - depth : self.width - depth + self.m + 1] if self.width == self.m + self.k else None

    def _expand(self, part: _Part, out: Found, pool: list) -> list[_Part]:
        shard, m, k, depth, big = self.shard, self.m, self.k, part.depth + 1, self.big
        base = shard.counts[1:-1]
        low, high = base + shard.all_ranks(part.low), base + shard.all_ranks(part.high)
        parent, symbol = np.nonzero(high > low)
        out.count("steps", depth, part.pattern, np.full(len(part.pattern), 2.0 * shard.sigma))
        out.count("cut_empty", depth, part.pattern, (high <= low).sum(1))
        made = []
        for at in range(0, len(parent), self.max_nodes):
            own, sym = parent[at : at + self.max_nodes], symbol[at : at + self.max_nodes] + 1
            pattern, lo, hi = part.pattern[own], low[own, sym - 1], high[own, sym - 1]
            out.count("nodes", depth, pattern)
            out.count("columns", depth, pattern)
            band, place = _band_step(part.band[own], depth, self.width, m, lambda at, s: self.z[pattern][:, at] != s[:, None], sym)  # noqa: B023
            out.count("cells", depth, pattern, np.full(len(own), float(((place >= 0) & (place <= m)).sum())))
            path = None
            if part.path is not None:
                path = np.column_stack([part.path[own], (shard.alphabet[sym - 1] - 1).astype(np.uint32)])
                out.named.append((depth, pattern, path, self._whole(band, depth)))
            key = a = None
            differs = self.z[pattern] != sym[:, None] if self.similar else None
            if self.similar == "free_start":
                key = key_step(part.key[own].astype(np.int64), differs, big).astype(self.key_type)
            elif self.similar == "anchored":
                full = lambda b, d: b[:, self.width - d : self.width - d + m + 1]
                a = a_step_anchored(part.a[own], full(part.band[own], part.depth), full(band, depth), differs)
            alive = np.ones(len(own), bool)
            last = key[:, m] // big if self.walk else band[:, m - depth + self.width] if 0 <= m - depth + self.width < band.shape[1] else np.full(len(own), FAR)
            if self.walk:
                last = np.where(key[:, m] % big == depth, last, FAR)
            hit = last <= k
            if hit.any():
                out.count("hits", depth, pattern[hit])
                out.add(pattern[hit], lo[hit], hi[hit], depth, last[hit])
                if self.stop and "1" in self.rules:
                    alive &= ~hit
            value = key // big if self.walk else band
            least = value.min(1)
            if "3" in self.rules and not self.walk:
                out.count("cut_high", depth, pattern[alive & (least > k)])
                alive &= least <= k
            if self.similar:
                live = value <= k
                if not self.live_start and not self.walk:
                    live &= place != 0
                top = value.shape[1] - 1 - live[:, ::-1].argmax(1)
                i = top if self.walk else np.clip(place[top], 0, m)
                kept = (key if key is not None else a)[np.arange(len(own)), i]
                kept = kept % big if key is not None else kept
                gone = alive & live.any(1) & (kept != depth)
                out.count("cut_similar", depth, pattern[gone])
                alive &= ~gone
            if self.dominance:
                alive &= ~self._dominated(lo, hi, pattern, band)
            if self.suffix:
                edge = alive & (least == k)
                if edge.any():
                    live = (band[edge] == k) & (place >= 0) & (place < m)
                    if not self.live_start:
                        live &= place > 0
                    item, b = np.nonzero(live)
                    rows = np.flatnonzero(edge)
                    out.count("to_suffix", depth, pattern[edge])
                    if len(item):
                        pool.append((depth, pattern[rows], lo[rows], hi[rows], item, place[b]))
                    alive &= ~edge
            take = lambda x: None if x is None else x[alive]  # noqa: B023, E731
            if alive.any():
                made.append(_Part(depth, lo[alive], hi[alive], pattern[alive], band[alive], take(key), take(a), take(path)))
        return made

    def _follow(self, state, out: Found) -> None:
        """Exact continuation of every live pattern suffix.

        With the pattern's suffix tree the live suffixes' leaves mark the edges up to the root, and the
        marked part is visited from the root down, an edge's symbol in one step for all suffixes below it.
        """
        depth, pattern, low, high, item, j = state
        own_tree = self.suffix != "suffix_list"
        if own_tree:
            order, shared = self.leaves.marked(pattern[item], item, j)
            item, j = item[order], j[order]
        done_symbols = 0
        while len(item):
            depth += 1
            if depth > self.m + self.k:
                return
            symbol = self.z[pattern[item], j]
            if own_tree:  # a new edge begins where the next symbol is not shared with the suffix before
                first = np.flatnonzero(shared <= done_symbols)
                group = np.cumsum(shared <= done_symbols) - 1
            else:
                first = group = np.arange(len(item))
            done_symbols += 1
            own = item[first]
            lo, hi = self.shard.step(low[own], high[own], symbol[first])
            who = pattern[own]
            out.count("steps", depth, who, np.full(len(who), 2.0))
            out.count("nodes", depth, who[hi > lo])
            out.count("cut_empty", depth, who[hi <= lo])
            pattern, low, high = who, lo, hi
            item, j, keep = group, j + 1, (hi > lo)[group]
            done = np.unique(item[keep & (j == self.m)])
            if len(done):
                out.count("hits", depth, pattern[done])
                out.add(pattern[done], low[done], high[done], depth, np.full(len(done), self.k))
                keep &= ~np.isin(item, done) if self.stop else j < self.m
            if own_tree and keep.any():
                at = np.flatnonzero(keep)  # what two suffixes share is the least of all between them
                shared = np.minimum.reduceat(shared, np.append(0, at[:-1] + 1))[: len(at)]
            item, j = item[keep], j[keep]

    def _dominated(self, low, high, pattern, band):
        """A wider range with a column nowhere larger over live entries stands at the same level (test oracle, quadratic)."""
        out = np.zeros(len(low), bool)
        for i in range(len(low)):
            same = (pattern == pattern[i]) & (low <= low[i]) & (high >= high[i]) & (high - low > high[i] - low[i])
            live = band[i] <= self.k
            out[i] = bool(((band[same][:, live] <= band[i][live]).all(1)).any()) if same.any() else False
        return out


class PatternLeaves:
    """Suffix trees of equal-length patterns: each suffix's leaf by its place in order, and what neighbours share."""

    def __init__(self, z: np.ndarray):
        many, self.m = z.shape
        codes = np.zeros((many, self.m + 1), np.int64)
        codes[:, :-1] = z + 1
        order = np.stack([suffix_array(c) for c in codes]) if many else np.zeros((0, self.m + 1), np.int64)
        shared = np.stack([common_prefixes(c, o, self.m) for c, o in zip(codes, order, strict=True)]).astype(np.int32) if many else order
        #: Place of each suffix's leaf among all leaves.
        self.leaf = np.argsort(order, axis=1)
        #: Least number of shared symbols over 1, 2, 4, ... neighbours.
        self.least = [shared]
        while 2 << len(self.least) - 1 <= self.m:
            wide, last = 1 << len(self.least) - 1, self.least[-1]
            self.least.append(np.minimum(last, np.concatenate([last[:, wide:], last[:, -1:].repeat(wide, 1)], axis=1)))

    def marked(self, pattern: np.ndarray, item: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Suffixes ``j`` in the order of their leaves within each item, and the symbols each shares with the one before, -1 for an item's first."""
        leaf = self.leaf[pattern, j]
        order = np.lexsort((leaf, item))
        pattern, item, leaf = pattern[order], item[order], leaf[order]
        shared = np.full(len(order), -1, np.int64)
        at = np.flatnonzero(item[1:] == item[:-1]) + 1
        low, high, own = leaf[at - 1] + 1, leaf[at] + 1, pattern[at]
        level = np.frexp((high - low).astype(float))[1] - 1
        for v in np.unique(level):
            some = level == v
            table = self.least[v]
            shared[at[some]] = np.minimum(table[own[some], low[some]], table[own[some], high[some] - (1 << int(v))])
        return order, shared

    def walk(self, number: int, starts) -> list[str]:
        """Paths of the marked nodes of one pattern as lists of (first suffix, symbols), by order; for tests."""
        starts = np.array(sorted(starts))
        order, shared = self.marked(np.full(len(starts), number), np.zeros(len(starts), np.int64), starts)
        out = []
        for j, s in zip(starts[order].tolist(), shared.tolist(), strict=True):
            out += [(j, n) for n in range(max(s, 0) + 1, self.m - j + 1)]
        return out


def kept_suffix(s: str, pattern: str, k: int, anchored: bool = False) -> str:
    """The suffix of path ``s`` that decides about continuations against the pattern."""
    from kdiff.operators.kernels import encode

    x, text = encode(pattern), encode(s)
    d, (big, _) = np.arange(len(x) + 1), packing(len(x), len(s))
    key, a = d[None, :] * big, np.zeros((1, len(x) + 1), np.int64)
    for c in text:
        before, d = d, column_step(d, c, x, True)
        key = key_step(key, (x != c)[None, :], big)
        a = a_step_anchored(a, before[None, :], d[None, :], (x != c)[None, :])
    live = np.flatnonzero(d <= k)
    if not len(live):
        return ""
    size = int(a[0, live[-1]] if anchored else key[0, live[-1]] % big)
    return s[len(s) - size :]


def trace(shard: Shard, pattern: str, k: int) -> list[dict]:
    """All nodes of the basic search tree, depth first, symbols in order; a node is expanded, a hit, or stopped by rule 2, 3 or 4."""
    z = shard.codes_of(pattern)[::-1]
    m = len(z)
    spelled = ["", *(chr(int(c) - 1) for c in shard.alphabet)]
    nodes: list[dict] = []

    def visit(parent, path, symbol, low, high, d):
        me = len(nodes)
        base = int(shard.counts[symbol]) if symbol else 0
        nodes.append({"node": me, "parent": parent, "path": path, "symbol": spelled[symbol], "low_rank": low - base + 1 if symbol else 1, "high_rank": high - base if symbol else shard.n, "low": low, "high": high, "d": d.tolist(), "fate": "expand"})
        if d[m] <= k:
            nodes[me]["fate"] = "hit"
        elif d.min() > k:
            nodes[me]["fate"] = "rule 3"
        elif len(path) == m + k:
            nodes[me]["fate"] = "rule 4"
        else:
            rows = np.array([low, high])
            ranks = shard.all_ranks(rows) + shard.counts[1:-1]
            some = False
            for s in range(1, shard.sigma + 1):
                a, b = (int(x) for x in ranks[:, s - 1])
                if b > a:
                    some = True
                    visit(me, path + spelled[s], s, a, b, column_step(d, s, z, True))
            if not some:
                nodes[me]["fate"] = "rule 2"

    visit(-1, "", 0, 0, shard.n, np.arange(m + 1))
    return nodes
