"""The free-start matrix of many stretches and patterns side by side, a column's differences as bits of words.

Entries of a column differ by one at most from one row to the next, so 64 rows are two words (where the value
rises, where it falls), and a text symbol moves them on by some additions and logical steps. Texts are cut into lanes
with m + k symbols of context, and all lanes of some patterns advance together. A lane reports the ends it owns.
"""

from __future__ import annotations

import numpy as np

#: Symbols that a lane owns, lanes times patterns that advance together, and lanes from which on this pays.
LANE, SIDE, FEW = 1_024, 1 << 15, 48
WORDS = {8: np.uint8, 16: np.uint16, 32: np.uint32, 64: np.uint64}


def pays(codes: np.ndarray, context: int) -> bool:
    """There are so many lanes in separated texts that a step for all of them is worth its calls."""
    if len(codes) < FEW * FEW:
        return False
    longest = int(np.diff(np.flatnonzero(codes == 0), prepend=-1, append=len(codes)).max())
    return len(codes) >= FEW * min(longest, max(LANE, 4 * context) + context)


class Lanes:
    """Lanes of separated texts, longest first, and their symbols by step as small numbers; 0 is a symbol no pattern has."""

    def __init__(self, codes: np.ndarray, patterns: list[np.ndarray], k: int):
        edges = np.flatnonzero(np.concatenate([[True], codes == 0, [True]])) - 1
        starts, sizes = edges[:-1] + 1, np.diff(edges) - 1
        starts, sizes = starts[sizes > 0], sizes[sizes > 0]
        context = max(map(len, patterns), default=0) + k
        lane = max(LANE, 4 * context)
        many = -(-sizes // lane)
        text = np.repeat(np.arange(len(sizes)), many)
        first = lane * (np.arange(len(text)) - np.repeat(np.cumsum(many) - many, many))
        before = np.minimum(first, context)
        size = np.minimum(first + lane, sizes[text]) - first + before
        order = np.argsort(-size, kind="stable")
        #: Place of each lane's first symbol, symbols, and symbols before the first one it owns.
        self.start, self.size, self.before = (starts[text] + first - before)[order], size[order], before[order]
        self.steps = int(self.size.max(initial=0))
        self.symbols = np.unique(np.concatenate([*patterns, np.zeros(0, np.int64)]))
        small = np.zeros(int(max(codes.max(initial=0), self.symbols.max(initial=0))) + 1, np.intp)
        small[self.symbols] = np.arange(1, len(self.symbols) + 1)
        self.codes, self.small = codes, small

    def running(self) -> np.ndarray:
        """Lanes that have a symbol, by step."""
        return np.searchsorted(-self.size, -np.arange(self.steps), side="left")

    def by_step(self, lanes: slice):
        """Symbols of some lanes, a row a step."""
        start = self.start[lanes]
        for at in range(0, self.steps, 256):
            places = start[None, :] + np.arange(at, min(at + 256, self.steps))[:, None]
            yield from self.small[self.codes[np.minimum(places, len(self.codes) - 1)]]

    def table(self, patterns: list[np.ndarray], top: int, height: int, kind) -> np.ndarray:
        """For each pattern and symbol the rows from ``top`` on, at most ``height``, that equal it, as bits."""
        out = np.zeros((len(patterns), len(self.symbols) + 1), kind)
        for p, x in enumerate(patterns):
            for i, s in enumerate(self.small[x[top : top + height]].tolist()):
                out[p, s] |= kind(1 << i)
        return out

    def owned(self, pattern, lane, step, distance, many: int):
        """(places, distances) for each pattern, by place, of the ends that lanes own."""
        pattern, lane, step, distance = (np.concatenate(c) if c else np.zeros(0, np.int64) for c in (pattern, lane, step, distance))
        keep = step >= self.before[lane]
        pattern, at, distance = pattern[keep], (self.start[lane] + step)[keep], distance[keep].astype(np.int64)
        order = np.lexsort((at, pattern))
        pattern, at, distance = pattern[order], at[order], distance[order]
        cuts = np.searchsorted(pattern, np.arange(many + 1))
        return [(at[a:b], distance[a:b]) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]


def _blocks(lanes: Lanes, patterns: int, together: int):
    """(patterns, lanes) that advance together."""
    side = max(1, min(len(lanes.start), together))
    group = max(1, together // side)
    for p in range(0, patterns, group):
        for s in range(0, len(lanes.start), side):
            yield slice(p, min(p + group, patterns)), slice(s, min(s + side, len(lanes.start)))


def ends(codes: np.ndarray, patterns: list[np.ndarray], k: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """(places, distances) where each pattern ends with at most ``k`` errors, from every entry of its matrix."""
    out: list = [None] * len(patterns)
    for words in sorted({-(-len(x) // 64) for x in patterns}):
        own = [i for i, x in enumerate(patterns) if -(-len(x) // 64) == words]
        some = [patterns[i] for i in own]
        lanes = Lanes(codes, some, k)
        found = [[], [], [], []]
        for ps, ls in _blocks(lanes, len(some), SIDE // 2):
            _whole_columns(lanes, some[ps], words, k, ps.start, ls, found)
        for i, hits in zip(own, lanes.owned(*found, len(some)), strict=True):
            out[i] = hits
    return out


def _whole_columns(lanes: Lanes, patterns, words: int, k: int, p0: int, ls: slice, found) -> None:
    one, high = np.uint64(1), np.uint64(63)
    shape = (len(patterns), ls.stop - ls.start)
    sizes = np.array([len(x) for x in patterns])[:, None]
    tables = [lanes.table(patterns, 64 * w, 64, np.uint64) for w in range(words)]
    last = (one << ((sizes - 1) % 64).astype(np.uint64)).astype(np.uint64)
    rise, fall = [np.full(shape, ~np.uint64(0)) for _ in range(words)], [np.zeros(shape, np.uint64) for _ in range(words)]
    score = np.broadcast_to(sizes.astype(np.int32), shape).copy()
    buffers = [np.empty(shape, np.uint64) for _ in range(4)]
    bits, ones = np.empty(shape, bool), np.empty(shape, bool)
    running = np.minimum(np.maximum(lanes.running() - ls.start, 0), shape[1])
    n = -1
    for j, symbol in enumerate(lanes.by_step(ls)):
        if running[j] != n:
            n = int(running[j])
            if not n:
                break
            cut = lambda a: a[:, :n] if n < shape[1] else a  # noqa: B023, E731
            rises, falls, sc = [cut(a) for a in rise], [cut(a) for a in fall], cut(score)
            x, t, u, eq = (cut(a) for a in buffers)
            if n < shape[1]:
                eq = np.empty((shape[0], n), np.uint64)
            b, c = cut(bits), cut(ones)
        for w in range(words):
            pv, mv = rises[w], falls[w]
            np.take(tables[w], symbol[:n], axis=1, out=eq, mode="clip")
            np.bitwise_or(eq, mv, out=x)
            if w:
                np.bitwise_or(eq, down, out=eq)
            np.bitwise_and(eq, pv, out=t)
            np.add(t, pv, out=t)
            np.bitwise_xor(t, pv, out=t)
            np.bitwise_or(t, eq, out=t)
            np.bitwise_or(t, pv, out=u)
            np.invert(u, out=u)
            np.bitwise_or(u, mv, out=u)  # where the row's value rises along the text
            np.bitwise_and(t, pv, out=t)  # where it falls
            if w == words - 1:
                np.not_equal(np.bitwise_and(u, last, out=eq), 0, out=b)
                np.not_equal(np.bitwise_and(t, last, out=eq), 0, out=c)
                np.add(sc, b, out=sc)
                np.subtract(sc, c.view(np.int8), out=sc)
            else:
                nu, nd = u >> high, t >> high
            np.left_shift(u, one, out=u)
            np.left_shift(t, one, out=t)
            if w:
                np.bitwise_or(u, up, out=u)
                np.bitwise_or(t, down, out=t)
            if w < words - 1:
                up, down = nu, nd
            np.bitwise_or(x, u, out=mv)
            np.invert(mv, out=mv)
            np.bitwise_or(mv, t, out=pv)
            np.bitwise_and(x, u, out=mv)
        if np.less_equal(sc, k, out=b).any():
            p, s = np.nonzero(b)
            for held, v in zip(found, (p + p0, s + ls.start, np.full(len(p), j), sc[p, s]), strict=True):
                held.append(v)


def first_rows(k: int, sigma: int) -> int:
    """Rows of the block that every lane computes: about as deep as entries within k reach in unlike text."""
    deep = (k + 1) * (1 + 13 / max(sigma, 1))
    return next((h for h in (8, 16, 32) if deep <= h), 64)


def ends_cut_off(codes: np.ndarray, patterns: list[np.ndarray], k: int, rows: int | None = None) -> list[tuple[np.ndarray, np.ndarray, int]]:
    """(places, distances, entries) for each pattern, columns only down to the block of the last entry within ``k``.

    The first rows are a block that all lanes compute; the further ones, of 64 rows, join for a lane when the
    entry above them comes within k and leave when all of theirs are beyond it.
    """
    lanes = Lanes(codes, patterns, k)
    rows = rows or first_rows(k, len(lanes.symbols))
    out: list = [None] * len(patterns)
    depth = [1 + max(0, -(-(len(x) - rows) // 64)) for x in patterns]
    for blocks in sorted(set(depth)):
        own = [i for i, d in enumerate(depth) if d == blocks]
        some, found, cells = [patterns[i] for i in own], [[], [], [], []], np.zeros(len(own), np.int64)
        for ps, ls in _blocks(lanes, len(some), SIDE):
            cells[ps] += _cut_columns(lanes, some[ps], rows, blocks, k, ps.start, ls, found)
        for i, hits, c in zip(own, lanes.owned(*found, len(some)), cells.tolist(), strict=True):
            out[i] = (*hits, c)
    return out


def _step(eq, pv, mv, up, down):
    """(rise, fall) of a block after a symbol, and the rows' differences along the text before they are shifted."""
    x = eq | mv
    if down is not None:
        eq = eq | down
    t = (((eq & pv) + pv) ^ pv) | eq
    along, back = mv | ~(t | pv), t & pv
    one = pv.dtype.type(1)
    u, d = along << one, back << one
    if up is not None:
        u, d = u | up, d | down
    return d | ~(x | u), x & u, along, back


def _cut_columns(lanes: Lanes, patterns, rows: int, blocks: int, k: int, p0: int, ls: slice, found) -> np.ndarray:
    kind, shape = WORDS[rows], (len(patterns), ls.stop - ls.start)
    sizes = np.array([len(x) for x in patterns])[:, None]
    top = np.array([0, *(rows + 64 * b for b in range(blocks))])  # rows above each block
    height = [np.minimum(sizes - top[b], rows if not b else 64) for b in range(blocks)]
    table = lanes.table(patterns, 0, rows, kind)
    tables = [None, *(lanes.table(patterns, int(top[b]), 64, np.uint64) for b in range(1, blocks))]
    bit0 = (np.uint64(1) << (height[0] - 1).astype(np.uint64)).astype(kind)
    rise, fall, score = np.full(shape, kind((1 << rows) - 1)), np.zeros(shape, kind), np.broadcast_to(height[0].astype(np.int32), shape).copy()
    flat = shape[0] * shape[1]
    low = [None] * blocks  # of further blocks: rise, fall, score, whether a lane is in, and which are
    for b in range(1, blocks):
        inside = np.full(flat, bool(top[b] <= k))
        low[b] = [np.full(flat, ~np.uint64(0)), np.zeros(flat, np.uint64), np.broadcast_to(top[b] + height[b], shape).ravel().astype(np.int64), inside, np.flatnonzero(inside)]
    of_pattern, of_lane = (a.ravel() for a in np.indices(shape))
    heights, last = [h.ravel() for h in height], np.array([len(x) for x in patterns])
    bits = [None, *((np.uint64(1) << (heights[b] - 1).astype(np.uint64)) for b in range(1, blocks))]
    running = np.minimum(np.maximum(lanes.running() - ls.start, 0), shape[1])
    cells, n = np.zeros(shape[0], np.int64), shape[1]
    buffers = [np.empty(shape, kind) for _ in range(5)]
    eq, x, t, along, u = buffers
    b1, b2 = np.empty(shape, bool), np.empty(shape, bool)
    one = kind(1)
    for j, symbol in enumerate(lanes.by_step(ls)):
        if running[j] != n:
            n = int(running[j])
            if not n:
                break
            for b in range(1, blocks):
                now = low[b][4]
                low[b][4] = now[of_lane[now] < n]
        cells += n * heights[0]
        # lanes that have ended go on with foreign symbols; what they find is not theirs
        np.take(table, symbol, axis=1, out=eq, mode="clip")
        np.bitwise_or(eq, fall, out=x)
        np.bitwise_and(eq, rise, out=t)
        np.add(t, rise, out=t)
        np.bitwise_xor(t, rise, out=t)
        np.bitwise_or(t, eq, out=t)
        np.bitwise_or(t, rise, out=along)
        np.invert(along, out=along)
        np.bitwise_or(along, fall, out=along)
        np.bitwise_and(t, rise, out=t)
        np.not_equal(np.bitwise_and(along, bit0, out=eq), 0, out=b1)
        np.not_equal(np.bitwise_and(t, bit0, out=eq), 0, out=b2)
        np.add(score, b1, out=score)
        np.subtract(score, b2.view(np.int8), out=score)
        np.left_shift(along, one, out=u)
        np.left_shift(t, one, out=eq)
        np.bitwise_or(x, u, out=fall)
        np.invert(fall, out=fall)
        np.bitwise_or(fall, eq, out=rise)
        np.bitwise_and(x, u, out=fall)
        near = np.flatnonzero(b1) if np.less_equal(score, k, out=b1).any() else np.zeros(0, np.intp)
        near = near[of_lane[near] < n] if n < shape[1] else near
        above = score.ravel()
        for b in range(1, blocks):
            pv, mv, sc, inside, now = low[b]
            if len(near):
                new = near[~inside[near]]
                if len(new):
                    if b == 1:
                        gone = (along.ravel()[new] & bit0[of_pattern[new], 0] != 0).astype(np.int64) - (t.ravel()[new] & bit0[of_pattern[new], 0] != 0)
                    else:
                        gone = moved_at(new)  # noqa: F821
                    pv[new], mv[new], sc[new], inside[new] = ~np.uint64(0), np.uint64(0), above[new] - gone + heights[b][of_pattern[new]], True
                    now = low[b][4] = np.concatenate([now, new])
            if not len(now):
                break
            p, s = of_pattern[now], of_lane[now]
            if b == 1:
                up, down = (along.ravel()[now] & bit0[p, 0] != 0).astype(np.uint64), (t.ravel()[now] & bit0[p, 0] != 0).astype(np.uint64)
            else:
                up, down = moved_up[now], moved_down[now]  # noqa: F821
            pv[now], mv[now], go, back = _step(tables[b][p, symbol[s]], pv[now], mv[now], up, down)
            go, back = go & bits[b][p] != 0, back & bits[b][p] != 0
            sc[now] += go.astype(np.int64) - back
            np.add.at(cells, p, heights[b][p]) if len(now) < 64 else cells.__iadd__(np.bincount(p, heights[b][p], minlength=shape[0]).astype(np.int64))
            if b < blocks - 1:
                moved_up, moved_down = np.zeros(flat, np.uint64), np.zeros(flat, np.uint64)
                moved_up[now], moved_down[now] = go, back
                moved_at = lambda new, a=moved_up, c=moved_down: a[new].astype(np.int64) - c[new].astype(np.int64)
                near = now[sc[now] <= k]
                above = sc
        hits = None
        if blocks == 1:
            hits, values = near, score.ravel()
        elif len(low[-1][4]):
            now, values = low[-1][4], low[-1][2]
            hits = now[values[now] <= k]
        if hits is not None and len(hits):
            for held, v in zip(found, (of_pattern[hits] + p0, of_lane[hits] + ls.start, np.full(len(hits), j), values[hits]), strict=True):
                held.append(v)
        for b in range(blocks - 1, 0, -1):  # from the last: a block stays while the one below it does
            sc, inside, now = low[b][2:]
            if len(now):
                before = low[b - 1][2] if b > 1 else score.ravel()
                stay = (sc[now] < k + heights[b][of_pattern[now]]) | (before[now] <= k)
                if b < blocks - 1:
                    stay |= low[b + 1][3][now]
                if not stay.all():
                    inside[now[~stay]] = False
                    low[b][4] = now[stay]
    return cells
