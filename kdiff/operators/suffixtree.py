"""Walk of the texts' suffix tree with free-start columns, each state visited once.

The tree's inner nodes are intervals of the suffix array whose suffixes share a prefix; where an interval
splits is where the common prefix of neighbours ends. The walk goes from the root down, all nodes of
a depth together. A node's state is its column of entries within k with the suffix of its path that
decides them; a state whose suffix is shorter than the path is that of the node of this suffix, which
the walk meets on its own, so it is left. Hits end at all occurrences of a node.
"""

from __future__ import annotations

import numpy as np

from kdiff.operators.fmindex import suffix_array
from kdiff.operators.kernels import SEPARATOR, Texts, key_step

#: Matrix entries of nodes that are worked on at once.
MAX_CELLS = 4_000_000


def common_prefixes(codes: np.ndarray, order: np.ndarray, most: int) -> np.ndarray:
    """Symbols that each suffix shares with the one before it in order, up to ``most``; a separator equals nothing."""
    out = np.zeros(len(order), np.int64)
    alive = np.arange(1, len(order))
    for depth in range(most):
        a, b = order[alive - 1] + depth, order[alive] + depth
        inside = np.maximum(a, b) < len(codes)
        alive, a, b = alive[inside], a[inside], b[inside]
        alive = alive[(codes[a] == codes[b]) & (codes[a] != SEPARATOR)]
        if not len(alive):
            break
        out[alive] = depth + 1
    return out


class SuffixTree:
    """Suffix array of some texts and the borders of its intervals by depth."""

    def __init__(self, texts: Texts, most: int):
        self.codes, self.most = texts.codes, most
        self.order = suffix_array(texts.codes)
        shared = common_prefixes(texts.codes, self.order, most)
        by = np.argsort(shared, kind="stable")
        cuts = np.searchsorted(shared[by], np.arange(most + 1))
        #: For each depth the places whose suffix shares just so many symbols with the one before.
        self.borders = [by[a:b] for a, b in zip(cuts, np.append(cuts[1:], len(by)), strict=True)]

    def children(self, low: np.ndarray, high: np.ndarray, depth: int):
        """(parent, low, high, symbol) of the intervals one symbol deeper; ends of texts have none."""
        edge = self.borders[depth]
        first, last = np.searchsorted(edge, low, side="right"), np.searchsorted(edge, high, side="left")
        many = last - first + 1
        parent = np.repeat(np.arange(len(low)), many)
        inner = np.arange(len(parent)) - np.repeat(np.cumsum(many) - many, many)
        at = first[parent] + inner
        lo = np.where(inner == 0, low[parent], edge[np.maximum(at - 1, 0)] if len(edge) else 0)
        hi = np.where(inner == many[parent] - 1, high[parent], edge[np.minimum(at, len(edge) - 1)] if len(edge) else 0)
        place = self.order[lo] + depth
        symbol = np.where(place < len(self.codes), self.codes[np.minimum(place, len(self.codes) - 1)], SEPARATOR)
        real = symbol != SEPARATOR
        return parent[real], lo[real], hi[real], symbol[real]

    def ends(self, x: np.ndarray, k: int):
        """(places, distances, nodes) where matches of ``x`` end, as the matrix over all texts gives them."""
        m = len(x)
        big = 1 << (m + k + 1).bit_length()
        some = max(64, MAX_CELLS // (m + 1))
        todo = [(0, np.zeros(1, np.int64), np.array([len(self.order)]), np.arange(m + 1, dtype=np.int64)[None, :] * big)]
        places, distances, nodes = [], [], 0
        while todo:
            depth, low, high, key = todo.pop()
            if depth >= min(m + k, self.most):
                continue
            parent, lo, hi, symbol = self.children(low, high, depth)
            for at in range(0, len(parent), some):
                own, a, b = parent[at : at + some], lo[at : at + some], hi[at : at + some]
                now = key_step(key[own], x[None, :] != symbol[at : at + some, None], big)
                nodes += len(own)
                distance, size = now // big, now % big
                hit = np.flatnonzero(distance[:, m] <= k)
                if len(hit):
                    many = b[hit] - a[hit]
                    rows = np.repeat(a[hit] - (np.cumsum(many) - many), many) + np.arange(int(many.sum()))
                    places.append(self.order[rows] + depth)
                    distances.append(np.repeat(distance[hit, m], many))
                # the state's suffix is the longest alignment of an entry within k
                stay = np.where(distance <= k, size, 0).max(1) == depth + 1
                if stay.any():
                    todo.append((depth + 1, a[stay], b[stay], now[stay]))
        if not places:
            return np.zeros(0, np.int64), np.zeros(0, np.int64), nodes
        at, d = np.concatenate(places), np.concatenate(distances)
        order = np.lexsort((d, at))
        first = np.append(True, np.diff(at[order]) != 0)
        return at[order][first], d[order][first], nodes
