"""Suffix array, transformed array, ranks, and exact backward search of one shard."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from kdiff.operators.kernels import SEPARATOR, Texts

#: Symbols between counted ranks, and between kept suffix-array entries, by default.
BETA, GAMMA = 16, 16


def suffix_array(codes: np.ndarray) -> np.ndarray:
    """Places of all suffixes in order; separators are 0 and the array must end in one. Prefix doubling."""
    n = len(codes)
    _, rank = np.unique(codes, return_inverse=True)
    width = int(rank.max(initial=0)) + 2
    # first keys hold as many symbols as fit, so few rounds are left; 0 stands past the end
    packed, step = rank.astype(np.int64) + 1, 1
    while width ** (2 * step) < 1 << 62 and step < n:
        shifted = np.zeros(n, np.int64)
        shifted[: n - step] = packed[step:]
        packed = packed * width**step + shifted
        step *= 2
    order = np.argsort(packed)
    key = packed[order]
    new = np.ones(n, bool)
    new[1:] = key[1:] != key[:-1]
    rank = np.empty(n, np.int64)
    head = np.flatnonzero(new)  # a group's rank is the place of its first entry
    rank[order] = np.repeat(head, np.diff(np.append(head, n)))
    open_ = np.flatnonzero(~(new & np.append(new[1:], True)))  # places in groups of more than one
    while len(open_) and step < n:
        own = order[open_]
        second = np.full(len(own), -1, np.int64)
        inside = own + step < n
        second[inside] = rank[own[inside] + step]
        key = rank[own] * (n + 1) + second + 1
        turn = np.argsort(key)
        own, key = own[turn], key[turn]
        order[open_] = own
        new = np.ones(len(own), bool)
        new[1:] = key[1:] != key[:-1]
        head = np.flatnonzero(new)
        rank[own] = np.repeat(open_[head], np.diff(np.append(head, len(own))))
        open_ = open_[~(new & np.append(new[1:], True))]
        step *= 2
    return order


def transformed(codes: np.ndarray, order: np.ndarray) -> np.ndarray:
    """The symbol before each suffix, in suffix order."""
    return codes[order - 1]


def transformed_by_rotations(text: str) -> str:
    """Last column of the sorted rotations; for small texts that end in a unique least symbol."""
    return "".join(r[-1] for r in sorted(text[i:] + text[:i] for i in range(len(text))))


def inverse(column: np.ndarray) -> np.ndarray:
    """The text, with its end mark first in order and last in the text, from its transformed array."""
    n = len(column)
    back = np.empty(n, np.int64)
    back[np.argsort(column, kind="stable")] = np.arange(n)  # place of each symbol in the first column
    out, row = np.empty(n, column.dtype), 0
    for i in range(n - 1, 0, -1):
        out[i - 1] = column[row]
        row = back[row]
    out[n - 1] = column[row]
    return out


def rank_pairs(column: np.ndarray) -> np.ndarray:
    """1-based occurrence number of each entry among equal symbols."""
    order = np.argsort(column, kind="stable")
    sorted_ = column[order]
    first = np.searchsorted(sorted_, sorted_)
    out = np.empty(len(column), np.int64)
    out[order] = np.arange(len(column)) - first + 1
    return out


@dataclass
class Shard:
    """Searchable index of some texts: symbols 1..sigma in order of ``alphabet``, 0 for separators."""

    alphabet: np.ndarray
    column: np.ndarray  # transformed array, one byte or two a symbol
    counts: np.ndarray  # rows before each symbol's segment, sigma + 2 entries
    blocks: np.ndarray  # ranks of all symbols before every beta-th row
    beta: int
    samples: np.ndarray  # suffix-array entries of the rows marked
    marked: np.ndarray  # marks, and their number before each row's word, by rows
    gamma: int
    ids: np.ndarray
    starts: np.ndarray
    sizes: np.ndarray

    @property
    def n(self) -> int:
        return len(self.column)

    @property
    def sigma(self) -> int:
        return len(self.alphabet)

    def codes_of(self, text: str) -> np.ndarray:
        """Codes in this shard's alphabet; a symbol that the texts lack gets sigma + 1."""
        from kdiff.operators.kernels import encode

        x = encode(text)
        at = np.searchsorted(self.alphabet, x)
        at[at == self.sigma] = 0
        return np.where(self.alphabet[at] == x, at + 1, self.sigma + 1) if self.sigma else np.full(len(x), 1)

    def all_ranks(self, rows: np.ndarray) -> np.ndarray:
        """Occurrences of each symbol 1..sigma before each row, as a table."""
        block, rest = rows // self.beta, rows % self.beta
        out = self.blocks[block].astype(np.int64)
        for r in range(int(rest.max(initial=0))):
            own = np.flatnonzero(rest > r)
            symbol = self.column[block[own] * self.beta + r]
            real = symbol > 0
            out[own[real], symbol[real] - 1] += 1
        return out

    def ranks(self, rows: np.ndarray, symbols: np.ndarray) -> np.ndarray:
        """Occurrences of one symbol before each row."""
        block, rest = rows // self.beta, rows % self.beta
        out = self.blocks[block, symbols - 1].astype(np.int64)
        for r in range(int(rest.max(initial=0))):
            own = np.flatnonzero(rest > r)
            out[own] += self.column[block[own] * self.beta + r] == symbols[own]
        return out

    def step(self, low, high, symbols):
        """The range of rows whose suffix has one symbol more in front; empty where the symbol is foreign."""
        known = (symbols >= 1) & (symbols <= self.sigma)
        safe = np.where(known, symbols, 1)
        base = self.counts[safe]
        return np.where(known, base + self.ranks(low, safe), 0), np.where(known, base + self.ranks(high, safe), 0)

    def scan_step(self, low: int, high: int, symbol: int) -> tuple[int, int]:
        """The same range by scanning the rows between its first and last occurrence."""
        here = np.flatnonzero(self.column[low:high] == symbol)
        if not len(here):
            return 0, 0
        numbers = rank_pairs(self.column.astype(np.int64))[low + here[[0, -1]]]
        return int(self.counts[symbol] + numbers[0] - 1), int(self.counts[symbol] + numbers[1])

    def search(self, pattern: np.ndarray) -> list[tuple[int, int, int]]:
        """(symbol, low, high) after each symbol of the pattern from its last on; ends early at an empty range."""
        low, high, out = 0, self.n, []
        for symbol in pattern[::-1]:
            a, b = self.step(np.array([low]), np.array([high]), np.array([symbol]))
            low, high = int(a[0]), int(b[0])
            out.append((int(symbol), low, high))
            if low >= high:
                break
        return out

    def ranges(self, text: str) -> list[tuple[int, int, int]]:
        """(first, low, high) after each symbol of ``text`` from its last on: its symbol's first row, and the range of rows.

        Where nothing is found both ends are the row before which it would stand, so ranges of several shards add up.
        """
        from kdiff.operators.kernels import encode

        x, low, high, out = encode(text), 0, self.n, []
        for symbol, at in zip(x[::-1], np.searchsorted(self.alphabet, x)[::-1], strict=True):
            first = int(self.counts[at + 1])
            if at < self.sigma and self.alphabet[at] == symbol:
                a, b = self.step(np.array([low]), np.array([high]), np.array([at + 1]))
                low, high = int(a[0]), int(b[0])
            else:
                low = high = first
            out.append((first, low, high))
        return out

    def search_many(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """The range of rows of each of many texts, all stepped side by side; empty where a text does not occur."""
        sizes = np.array([len(t) for t in texts], np.int64)
        ends = np.cumsum(sizes)
        codes = self.codes_of("".join(texts))
        low, high = np.zeros(len(texts), np.int64), np.full(len(texts), self.n, np.int64)
        live, step = np.arange(len(texts)), 0
        while len(live):
            low[live], high[live] = self.step(low[live], high[live], codes[ends[live] - 1 - step])
            step += 1
            live = live[(low[live] < high[live]) & (sizes[live] > step)]
        return low, high

    def places(self, rows: np.ndarray) -> np.ndarray:
        """Text places of rows, walking at most gamma steps to a kept entry."""
        rows, steps = rows.copy(), np.zeros(len(rows), np.int64)
        out = np.full(len(rows), -1, np.int64)
        todo = np.arange(len(rows))
        while len(todo):
            word, bit = rows[todo] // 64, rows[todo] % 64
            kept = (self.marked[0, word] >> bit.astype(np.uint64)) & np.uint64(1) == 1
            done = todo[kept]
            if len(done):
                word, bit = rows[done] // 64, rows[done] % 64
                below = self.marked[0, word] & ((np.uint64(1) << bit.astype(np.uint64)) - np.uint64(1))
                out[done] = self.samples[self.marked[1, word].astype(np.int64) + np.bitwise_count(below)] + steps[done]
            todo = todo[~kept]
            if len(todo):
                symbol = self.column[rows[todo]].astype(np.int64)
                rows[todo] = self.counts[symbol] + self.ranks(rows[todo], symbol)
                steps[todo] += 1
        return out

    def locate(self, places: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        row = np.searchsorted(self.starts, places, side="right") - 1
        return row, places - self.starts[row]

    def bytes(self) -> dict[str, int]:
        return {"column": self.column.nbytes, "blocks": self.blocks.nbytes, "samples": self.samples.nbytes, "marked": self.marked.nbytes}


def build(texts: Texts, beta: int = BETA, gamma: int = GAMMA) -> Shard:
    """Index of ``texts``. Rows whose symbol is a separator are kept too, so a walk never leaves its text."""
    codes = texts.codes
    alphabet = np.unique(codes)
    alphabet = alphabet[alphabet != SEPARATOR]
    small = np.where(codes == SEPARATOR, 0, np.searchsorted(alphabet, codes) + 1)
    order = suffix_array(small)
    column = transformed(small, order).astype(np.uint8 if len(alphabet) < 255 else np.uint32)
    counts = np.concatenate([[0], np.cumsum(np.bincount(small, minlength=len(alphabet) + 1))])
    n, sigma = len(small), len(alphabet)
    blocks = np.zeros((n // beta + 1, sigma), np.int32)
    for s in range(1, sigma + 1):
        blocks[:, s - 1] = np.concatenate([[0], np.cumsum(column == s)])[::beta][: n // beta + 1]
    keep = (order % gamma == 0) | (column == 0)
    words = np.zeros((n // 64 + 1) * 64, bool)
    words[:n] = keep
    bits = np.packbits(words.reshape(-1, 64), axis=1, bitorder="little").view(np.uint64).ravel()
    before = np.concatenate([[0], np.cumsum(words.reshape(-1, 64).sum(1))[:-1]]).astype(np.uint64)
    return Shard(alphabet, column, counts, blocks, beta, order[keep], np.stack([bits, before]), gamma, texts.ids, texts.starts, texts.sizes)
