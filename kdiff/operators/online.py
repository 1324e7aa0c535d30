"""Methods that read the text and need no stored index. All return the places where matches end.

Each takes separated texts, a pattern and k, and gives (places, distances, work): work counts
the matrix entries evaluated, the symbols verified and the windows.
"""

from __future__ import annotations

import numpy as np

from kdiff.operators import bitrows, kernels
from kdiff.operators.kernels import SEPARATOR, Texts
from kdiff.operators.suffixtree import SuffixTree

METHODS = ("dp", "online_cutoff", "online_stretch_linear", "online_stretch_sublinear", "exact_pieces", "suffix_tree_walk")
#: Different grams of a text at most whose longest matches are looked up.
MOST_GRAMS = 1 << 17
#: Bytes of greedy cuts that are kept for other k.
CUTS_BYTES = 128 << 20


def full_matrix(texts: Texts, x: np.ndarray, k: int):
    """Every entry of the free-start matrix."""
    return *kernels.ends(texts.codes, x, k), _whole(texts, x)


def _whole(texts: Texts, x: np.ndarray) -> dict[str, int]:
    return {"cells": int(texts.sizes.sum()) * len(x), "verified": int(texts.sizes.sum()), "windows": 0}


def cutoff_by_entry(texts: Texts, x: np.ndarray, k: int):
    """Columns down to the last entry within k; all texts advance together, one symbol at a time.

    A matrix holds a column for each text; rows below the deepest live entry are not touched. ``cells`` counts what is evaluated.
    """
    m, order = len(x), np.argsort(-texts.sizes, kind="stable")
    sizes, starts = texts.sizes[order], texts.starts[order]
    kind = np.int16 if m + k < 30_000 else np.int32
    codes, own = texts.codes.astype(np.uint32), x.astype(np.uint32)[:, None]
    i = np.arange(m + 1, dtype=kind)[:, None]
    column = np.repeat(np.minimum(i, kind(k + 1)), len(order), axis=1)
    deep, places, distances, cells = min(k + 1, m), [], [], 0
    for j in range(int(sizes.max(initial=0))):
        lanes = int(np.searchsorted(-sizes, -j, side="left"))  # texts longer than j
        symbols = codes[starts[:lanes] + j]
        old = column[: deep + 1, :lanes]
        new = old + kind(1)
        np.minimum(new[1:], old[:-1] + (own[:deep] != symbols), out=new[1:])
        new[0] = 0
        new -= i[: deep + 1]
        np.minimum.accumulate(new, axis=0, out=new)
        new += i[: deep + 1]
        np.minimum(new, kind(k + 1), out=new)
        cells += deep * lanes
        column[: deep + 1, :lanes] = new
        if deep == m and (hit := np.flatnonzero(new[m] <= k)).size:
            places.append(starts[hit] + j)
            distances.append(new[m, hit])
        # rows at and above the deepest live one are looked at next; a dead row is never entered again but from it
        live = (new <= k).any(1)
        deep = min(m, deep + 1 - int(live[::-1].argmax()))
    at = np.concatenate(places) if places else np.zeros(0, np.int64)
    d = np.concatenate(distances).astype(np.int64) if places else np.zeros(0, np.int64)
    order = np.argsort(at, kind="stable")
    return at[order], d[order], {"cells": cells, "verified": int(texts.sizes.sum()), "windows": 0}


def cutoff(texts: Texts, patterns: list[np.ndarray], k: int):
    """For each pattern columns down to the last entry within k, or, where patterns are so long that blocks of rows stay out, to its block."""
    out: list = [None] * len(patterns)
    rows = bitrows.first_rows(k, len(np.unique(np.concatenate(patterns)))) if patterns else 0
    long = [i for i, x in enumerate(patterns) if len(x) >= 2 * rows]
    for i, (at, d, cells) in zip(long, bitrows.ends_cut_off(texts.codes, [patterns[i] for i in long], k, rows) if long else [], strict=True):
        out[i] = at, d, {"cells": cells, "verified": int(texts.sizes.sum()), "windows": 0}
    return [found or cutoff_by_entry(texts, patterns[i], k) for i, found in enumerate(out)]


class Grams:
    """The text's next symbols as one number, of the symbols that some patterns have; all others are 0."""

    def __init__(self, patterns: list[np.ndarray]):
        self.symbols = np.unique(np.concatenate([*patterns, np.zeros(0, np.int64)]))
        self.base, self.size = len(self.symbols) + 1, 1
        while self.base ** (self.size + 1) <= MOST_GRAMS:
            self.size += 1

    def read(self, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(symbol, gram) of each place."""
        at = np.searchsorted(self.symbols, codes)
        at[at == len(self.symbols)] = 0
        symbol = np.where(self.symbols[at] == codes, at + 1, 0)
        gram, after = np.zeros(len(codes), np.int64), np.concatenate([symbol, np.zeros(self.size, np.int64)])
        for i in range(self.size):
            gram = gram * self.base + after[i : i + len(codes)]
        return symbol, gram


class Substrings:
    """Suffix automaton of a pattern; gives the longest match at many text places at once."""

    def __init__(self, x: np.ndarray):
        self.symbols = np.unique(x)
        rows, link, size, last = [[-1] * len(self.symbols)], [-1], [0], 0
        for c in np.searchsorted(self.symbols, x).tolist():
            new, at = len(rows), last
            rows.append([-1] * len(self.symbols))
            link.append(0)
            size.append(size[last] + 1)
            while at >= 0 and rows[at][c] < 0:
                rows[at][c] = new
                at = link[at]
            if at >= 0:
                to = rows[at][c]
                if size[to] != size[at] + 1:  # a shorter string shares the state: it gets its own
                    rows.append(list(rows[to]))
                    link.append(link[to])
                    size.append(size[at] + 1)
                    own = len(rows) - 1
                    while at >= 0 and rows[at][c] == to:
                        rows[at][c] = own
                        at = link[at]
                    link[to] = to = own
                link[new] = to
            last = new
        self.next = np.array(rows, np.int64)
        self.by_gram = None

    def look_up(self, grams: Grams) -> Substrings:
        """From now on ``lengths`` takes the first symbols at once, by the text's gram: how many match, and the state after them."""
        follow = np.full((len(self.next), grams.base), -1)
        follow[:, np.searchsorted(grams.symbols, self.symbols) + 1] = self.next
        node, size = np.zeros(1, np.int64), np.zeros(1, np.int64)
        for _ in range(grams.size):
            after = np.where(node[:, None] >= 0, follow[node], -1).ravel()
            node, size = after, np.repeat(size, grams.base) + (after >= 0)
        self.by_gram = grams.size, follow, node, size
        return self

    def lengths(self, codes: np.ndarray, places: np.ndarray, read: tuple[np.ndarray, np.ndarray] | None = None) -> np.ndarray:
        """Length of the longest prefix of the text from each place on that occurs in the pattern; ``read`` is what its grams read in the text."""
        if read is not None:
            return self._from_grams(*read, places)
        out = np.zeros(len(places), np.int64)
        alive, node, depth = np.arange(len(places)), np.zeros(len(places), np.int64), 0
        while len(alive):
            at = places[alive] + depth
            inside = at < len(codes)
            alive, node, at = alive[inside], node[inside], at[inside]
            c = np.searchsorted(self.symbols, codes[at])
            c[c == len(self.symbols)] = 0
            node = np.where(self.symbols[c] == codes[at], self.next[node, c], -1)
            on = node >= 0
            alive, node = alive[on], node[on]
            depth += 1
            out[alive] = depth
        return out

    def _from_grams(self, symbol: np.ndarray, gram: np.ndarray, places: np.ndarray) -> np.ndarray:
        depth, follow, states, sizes = self.by_gram
        own = gram[places]
        out = sizes[own]
        alive = np.flatnonzero(out == depth)
        node = states[own[alive]]
        while len(alive):
            at = places[alive] + depth
            inside = at < len(symbol)
            alive, node = alive[inside], follow[node[inside], symbol[at[inside]]]
            on = node >= 0
            alive, node = alive[on], node[on]
            depth += 1
            out[alive] = depth
        return out


def _verified(texts: Texts, x: np.ndarray, k: int, low: np.ndarray, high: np.ndarray):
    """Matrix over the union of the windows [low, high) of places, which stay inside their texts."""
    m = len(x)
    if not len(low):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), {"cells": 0, "verified": 0, "windows": 0}
    order = np.argsort(low, kind="stable")
    low, high = low[order], np.maximum.accumulate(high[order])
    first = np.concatenate([[True], low[1:] > high[:-1]])
    low, high = low[first], high[np.concatenate([np.flatnonzero(first)[1:] - 1, [len(high) - 1]])]
    size = high - low
    base = np.cumsum(size + 1) - size
    codes = np.zeros(int((size + 1).sum()) + 1, np.int64)
    which = np.repeat(np.arange(len(size)), size)
    inner = np.arange(len(which)) - np.repeat(np.cumsum(size) - size, size)
    codes[base[which] + inner] = texts.codes[low[which] + inner]
    at, d = kernels.ends(codes, x, k)
    row = np.searchsorted(base, at, side="right") - 1
    return low[row] + at - base[row], d, {"cells": int(size.sum()) * m, "verified": int(size.sum()), "windows": len(size)}


def greedy_cuts(texts: Texts, machine: Substrings, read=None) -> np.ndarray:
    """Where the texts' greedy cut into longest stretches that occur in the pattern goes on, a row a stretch; no k changes it."""
    end, now = texts.starts + texts.sizes, texts.starts.copy()
    jumps = [now.astype(np.int32)]
    while len(live := np.flatnonzero(now < end)):
        now[live] = np.minimum(now[live] + machine.lengths(texts.codes, now[live], read) + 1, end[live])
        jumps.append(now.astype(np.int32))
    return np.stack(jumps)


def stretch_linear(texts: Texts, x: np.ndarray, k: int, machine: Substrings | None = None, read=None, cuts: np.ndarray | None = None):
    """Texts are cut greedily into longest stretches that occur in the pattern; k + 1 of them that cover too little hold no match's start."""
    m = len(x)
    if k >= (m - 1) // 2:
        return full_matrix(texts, x, k)
    low = greedy_cuts(texts, machine or Substrings(x), read) if cuts is None else cuts
    high = np.empty_like(low)
    high[: max(0, len(low) - k - 2)] = low[k + 2 :]
    high[max(0, len(low) - k - 2) :] = texts.starts + texts.sizes
    wide = (high - low >= m - k) & (high > low)
    return _verified(texts, x, k, low[wide].astype(np.int64), high[wide].astype(np.int64))


def stretch_sublinear(texts: Texts, x: np.ndarray, k: int, machine: Substrings | None = None, read=None):
    """Blocks of half a match's least length; a block that k + 1 stretches do not leave is skipped, without reading the rest of it."""
    m = len(x)
    b = (m - k) // 2
    if b < 1 or k >= (m - 1) // 2:
        return full_matrix(texts, x, k)
    machine = machine or Substrings(x)
    many = texts.sizes // b
    row = np.repeat(np.arange(len(many)), many)
    start = texts.starts[row] + b * (np.arange(len(row)) - np.repeat(np.cumsum(many) - many, many))
    now = start.copy()
    for _ in range(k + 1):
        live = np.flatnonzero(now < start + b)
        now[live] += machine.lengths(texts.codes, now[live], read) + 1
    keep = now >= start + b
    row, start = row[keep], start[keep]
    low = np.maximum(start - (m + k - b), texts.starts[row])
    high = np.minimum(start + m + k, texts.starts[row] + texts.sizes[row])
    return _verified(texts, x, k, low, high)


def even_pieces(x: str, pieces: int) -> list[tuple[int, str]]:
    """(0-based offset, text) of exactly ``pieces`` pieces whose lengths differ by one at most."""
    bounds = [i * len(x) // pieces for i in range(pieces + 1)]
    return [(a, x[a:b]) for a, b in zip(bounds[:-1], bounds[1:], strict=True)]


class ExactPieces:
    """All patterns cut into k + 1 pieces; where a piece occurs exactly, the pattern is verified around it."""

    def __init__(self, patterns: list[str], k: int):
        import ahocorasick

        self.machine, found = ahocorasick.Automaton(), {}
        for number, x in enumerate(patterns):
            for offset, piece in even_pieces(x, k + 1):
                found.setdefault(piece, []).append((number, offset))
        for piece, uses in found.items():
            self.machine.add_word(piece, (len(piece), uses))
        self.machine.make_automaton()
        self.k, self.sizes = k, [len(x) for x in patterns]

    def windows(self, texts: list[str]) -> dict[int, tuple[list, list, list]]:
        """pattern number -> (text number, low, high) of windows, 0-based and half open."""
        out: dict[int, tuple[list, list, list]] = {}
        for t, text in enumerate(texts):
            for last, (size, uses) in self.machine.iter(text):
                begin = last - size + 1
                for number, offset in uses:
                    rows = out.setdefault(number, ([], [], []))
                    rows[0].append(t)
                    rows[1].append(max(0, begin - offset - self.k))
                    rows[2].append(min(len(text), begin - offset + self.sizes[number] + self.k))
        return out


class Shared:
    """What methods need of some patterns whatever their k, made once; and what they need of a slice, made once a slice."""

    def __init__(self, patterns: list[str], most: int):
        self.patterns, self.codes, self.most = patterns, [kernels.encode(x) for x in patterns], most
        self.made: dict = {}
        self.slice: Texts | None = None

    def _once(self, name: str, make, texts: Texts | None = None):
        if texts is not None and self.slice is not texts:
            self.slice = texts
            self.made = {n: v for n, v in self.made.items() if n == "machines"}
        if name not in self.made:
            self.made[name] = make()
        return self.made[name]

    def machines(self) -> tuple[Grams, list[Substrings]]:
        def make():
            grams = Grams(self.codes)
            return grams, [Substrings(x).look_up(grams) for x in self.codes]

        return self._once("machines", make)

    def grams(self, texts: Texts):
        return self._once("grams", lambda: self.machines()[0].read(texts.codes), texts)

    def cuts(self, texts: Texts, number: int) -> np.ndarray:
        """The greedy cut of a slice by one pattern, kept for the next k while the patterns are few."""
        held = self._once("cuts", dict, texts)
        if number in held:
            return held[number]
        made = greedy_cuts(texts, self.machines()[1][number], self.grams(texts))
        if sum(c.nbytes for c in held.values()) + made.nbytes <= CUTS_BYTES:
            held[number] = made
        return made

    def matrix(self, texts: Texts):
        """(places, distances) of each pattern from its whole matrix, whose entries no k changes, up to the most errors asked for."""
        def make():
            longest = max(map(len, self.codes), default=0) + self.most
            if bitrows.pays(texts.codes, longest):
                return bitrows.ends(texts.codes, self.codes, self.most)
            return [kernels.ends(texts.codes, x, self.most) for x in self.codes]

        return self._once("matrix", make, texts)


class Scanner:
    """One method for some patterns; what depends on the patterns alone is made once and serves every slice of a task."""

    def __init__(self, method: str, patterns: list[str], k: int, shared: Shared | None = None):
        self.method, self.k, self.shared = method, k, shared or Shared(patterns, k)
        self.codes = self.shared.codes
        self.pieces = ExactPieces(patterns, k) if method == "exact_pieces" else None
        self.machines = self.shared.machines()[1] if method in ("online_stretch_linear", "online_stretch_sublinear") else None

    def run(self, texts: Texts, strings: list[str]):
        """(pattern number, places, distances, work) for each pattern."""
        if self.method == "dp":
            for number, (at, d) in enumerate(self.shared.matrix(texts)):
                near = d <= self.k
                yield number, at[near], d[near], _whole(texts, self.codes[number])
            return
        if self.method == "online_cutoff":
            for number, found in enumerate(cutoff(texts, self.codes, self.k)):
                yield number, *found
            return
        found = self.pieces.windows(strings) if self.pieces else {}
        tree = SuffixTree(texts, max(map(len, self.codes), default=0) + self.k) if self.method == "suffix_tree_walk" else None
        for number, x in enumerate(self.codes):
            if self.pieces:
                t, low, high = (np.array(c, np.int64) for c in found.get(number, ([], [], [])))
                yield number, *_verified(texts, x, self.k, texts.starts[t] + low, texts.starts[t] + high)
            elif tree:
                at, d, nodes = tree.ends(x, self.k)
                yield number, at, d, {"cells": nodes * len(x), "verified": 0, "windows": 0}
            elif self.method == "online_stretch_linear":
                cuts = self.shared.cuts(texts, number) if self.k < (len(x) - 1) // 2 else None
                yield number, *stretch_linear(texts, x, self.k, self.machines[number], cuts=cuts)
            else:
                yield number, *stretch_sublinear(texts, x, self.k, self.machines[number], self.shared.grams(texts))


def run(method: str, texts: Texts, strings: list[str], patterns: list[str], k: int):
    """(pattern number, places, distances, work) of one method for each pattern."""
    return Scanner(method, patterns, k).run(texts, strings)


__all__ = ["METHODS", "SEPARATOR", "ExactPieces", "Scanner", "Substrings", "even_pieces", "run"]
