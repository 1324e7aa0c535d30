"""Vectorised word and shingle hashes over the UTF-8 bytes of an Arrow text column.

A word is a maximal run of bytes other than space and tab..carriage return. Hashes
have 64 bits and depend on the bytes (A-Z lower-cased on demand) alone, so every
executor and every run gives the same ones.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

U = np.uint64
#: Fixed odd multipliers of the hashes.
BASE, MIX_A, MIX_B, STEP = U(0x9E3779B97F4A7C15), U(0xBF58476D1CE4E5B9), U(0x94D049BB133111EB), U(0xD6E8FEB86659FD93)
INVERSE = U(pow(int(BASE), -1, 1 << 64))
#: Bytes handled at once; a longer text makes a slice of its own.
SLICE = 500_000

_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_FOLD = np.arange(256, dtype=np.uint8)
_FOLD[65:91] += 32
_powers: list[np.ndarray] = []


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit values."""
    x = (x ^ (x >> U(30))) * MIX_A
    x = (x ^ (x >> U(27))) * MIX_B
    return x ^ (x >> U(31))


def _power(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _powers or len(_powers[0]) < n:
        size = max(n, SLICE)
        with np.errstate(over="ignore"):
            _powers[:] = [np.concatenate([np.ones(1, U), np.full(size - 1, b)]).cumprod(dtype=U) for b in (BASE, INVERSE)]
    return _powers[0], _powers[1]


def text_slices(column, limit: int = SLICE) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, row offsets) of runs of rows with about ``limit`` bytes."""
    import pyarrow as pa

    if column.null_count:
        column = column.fill_null("")
    wide = pa.types.is_large_string(column.type)
    _, ends, data = column.buffers()
    if not len(column):
        return
    offsets = np.frombuffer(ends, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    row = 0
    while row < len(column):
        end = max(row + 1, int(np.searchsorted(offsets, offsets[row] + limit, side="right")) - 1)
        end = min(end, len(column))
        yield row, end, raw[offsets[row] : offsets[end]], offsets[row : end + 1] - offsets[row]
        row = end


def words(raw: np.ndarray, offsets: np.ndarray, fold: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(document of each word, hash, start byte, end byte), in order of the text."""
    if fold:
        raw = _FOLD[raw]
    inside = ~_SPACE[raw]
    before = np.empty_like(inside)
    if len(inside):
        before[0], before[1:] = False, inside[:-1]
    cuts = offsets[1:-1]
    before[cuts[cuts < len(raw)]] = False
    starts = np.flatnonzero(inside & ~before)
    after = np.empty_like(inside)
    if len(inside):
        after[-1], after[:-1] = False, inside[1:]
    after[cuts[cuts > 0] - 1] = False
    ends = np.flatnonzero(inside & ~after) + 1
    up, down = _power(len(raw) + 1)
    with np.errstate(over="ignore"):
        total = np.zeros(len(raw) + 1, U)
        np.cumsum((raw.astype(U) + U(1)) * up[: len(raw)], out=total[1:])
        hashes = mix((total[ends] - total[starts]) * down[starts] + (ends - starts).astype(U) * STEP)
    return np.searchsorted(offsets, starts, side="right") - 1, hashes, starts, ends


def shingles(doc: np.ndarray, hashes: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """(document, hash) of each n-word shingle; a document with fewer words gives one of all its words."""
    if not len(doc):
        return doc, hashes
    with np.errstate(over="ignore"):
        out = hashes.copy()
        for k in range(1, min(n, len(out))):
            out[: len(out) - k] = mix(out[: len(out) - k] * STEP + hashes[k:])
            # positions too near the end keep a shorter hash; they are dropped or replaced below
        full = np.zeros(len(doc), bool)
        if len(doc) >= n:
            full[: len(doc) - n + 1] = doc[: len(doc) - n + 1] == doc[n - 1 :]
        first = np.concatenate([[True], doc[1:] != doc[:-1]])
        lead = np.flatnonzero(first)
        size = np.diff(np.append(lead, len(doc)))
        short = size < n
        whole = np.zeros(int(short.sum()), U)
        for i, (at, length) in enumerate(zip(lead[short], size[short], strict=True)):
            h = hashes[at]
            for k in range(1, length):
                h = mix(h * STEP + hashes[at + k])
            whole[i] = mix(h + U(int(length)) * BASE)
    at = np.concatenate([np.flatnonzero(full), lead[short]])
    values = np.concatenate([out[full], whole])
    order = np.argsort(at, kind="stable")
    return doc[at[order]], values[order]


def distinct(doc: np.ndarray, values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (document, value) pairs, sorted by both."""
    order = np.lexsort((values, doc))
    doc, values = doc[order], values[order]
    new = np.ones(len(doc), bool)
    new[1:] = (doc[1:] != doc[:-1]) | (values[1:] != values[:-1])
    return doc[new], values[new]
