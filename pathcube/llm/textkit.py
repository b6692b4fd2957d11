"""Vectorised text primitives over Arrow string columns.

A column is walked in chunks of whole documents of about ``limit`` bytes; in a chunk all
documents are handled together by numpy, so no Python code runs per word. A word is a run
of bytes other than 0x20 and 0x09-0x0D, which is the same on bytes and on code points.

Hashes of byte ranges come from one prefix sum of ``(b + 1) * BASE**i`` modulo the prime 2**61 - 1:
(P[j] - P[i]) * BASE**-i depends on the bytes of the range alone, and two ranges of n bytes that differ
share it for at most n of the 2**61 possible bases. A mixing step follows. Hashes only propose: ``same_ranges``
compares bytes, and ``word_ids`` and ``window_ids`` give numbers that are equal exactly where the bytes are.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U = np.uint64
PRIME = 2**61 - 1
BASE = 0x1B873593CC9E2D51 % PRIME
UNBASE = pow(BASE, -1, PRIME)
P61, LOW31, LOW30 = U(PRIME), U(2**31 - 1), U(2**30 - 1)
#: Texts of one step of numpy: small enough for arrays of it to stay in a core's cache.
LIMIT = 1 << 18


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads every input bit."""
    x = np.asarray(x, dtype=U)
    x = (x ^ (x >> U(30))) * U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U(27))) * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
#: Bytes that are neither letters and digits of ASCII nor parts of other characters.
MARK = np.array([b < 128 and not chr(b).isalnum() for b in range(256)])
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
#: First bytes of code points.
HEAD = (np.arange(256) & 0xC0) != 0x80


def _fold(x: np.ndarray) -> np.ndarray:
    """Values below 2**64 modulo 2**61 - 1."""
    x = (x & P61) + (x >> U(61))
    return np.where(x >= P61, x - P61, x)


def _shift31(x: np.ndarray) -> np.ndarray:
    """x * 2**31 modulo the prime up to one fold, for x below 2**62."""
    return (x >> U(30)) + ((x & LOW30) << U(31))


def multiply(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """a * b modulo 2**61 - 1, both below it: halves of 30 and 31 bits, as 2**61 counts as 1."""
    ah, al, bh, bl = a >> U(31), a & LOW31, b >> U(31), b & LOW31
    return _fold(((ah * bh) << U(1)) + _shift31(ah * bl + al * bh) + al * bl)


def _table(base: int, n: int) -> np.ndarray:
    out = np.ones(1, U)
    while len(out) < n:
        out = np.concatenate([out, multiply(out, U(pow(base, len(out), PRIME)))])
    return out


_up, _down = np.ones(1, U), np.ones(1, U)


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """BASE**i and BASE**-i for i below n at least."""
    global _up, _down
    if len(_up) < n:
        _up, _down = _table(BASE, n), _table(UNBASE, n)
    return _up, _down


def as_bytes(column: pa.Array | pa.ChunkedArray) -> pa.Array:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return pc.fill_null(column.cast(pa.large_binary()), b"")


def chunks(column, limit: int = LIMIT) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, last row + 1, bytes, offsets of the rows in them); a null is empty."""
    arr = as_bytes(column)
    n = len(arr)
    if not n:
        return
    offs = np.frombuffer(arr.buffers()[1], np.int64)[arr.offset : arr.offset + n + 1]
    data = np.frombuffer(arr.buffers()[2], np.uint8) if arr.buffers()[2] is not None else np.zeros(0, np.uint8)
    lo = 0
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offs, offs[lo] + limit, "right")) - 1)
        yield lo, hi, data[offs[lo] : offs[hi]], offs[lo : hi + 1] - offs[lo]
        lo = hi


def pieces_of(batch: pa.RecordBatch, text: str, limit: int = 1 << 21, rows: int = 2048) -> Iterator[pa.RecordBatch]:
    """Slices of a batch of at most ``rows`` rows and about ``limit`` bytes of ``text``; a longer text is one alone."""
    column = batch.column(batch.schema.get_field_index(text))
    size = np.asarray(pc.fill_null(pc.binary_length(column), 0)).astype(np.int64)
    end = np.concatenate([[0], np.cumsum(size)])
    lo = 0
    while lo < len(size):
        hi = min(max(lo + 1, int(np.searchsorted(end, end[lo] + limit, "right")) - 1), lo + rows, len(size))
        yield batch.slice(lo, hi - lo)
        lo = hi


def per_row(flags: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """Sum of ``flags`` over each row's range."""
    run = np.zeros(len(flags) + 1, np.int64)
    np.cumsum(flags, out=run[1:])
    return run[offs[1:]] - run[offs[:-1]]


def per_row_u64(values: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """Sum modulo 2**64 of each row's values."""
    run = np.zeros(len(values) + 1, U)
    np.cumsum(values, out=run[1:])
    return run[offs[1:]] - run[offs[:-1]]


def words(buf: np.ndarray, offs: np.ndarray, gap: np.ndarray = SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start, end and row of every run of bytes outside ``gap``."""
    n = len(buf)
    solid = ~gap[buf]
    begin, stop = solid.copy(), solid.copy()
    begin[1:] &= ~solid[:-1]
    stop[:-1] &= ~solid[1:]
    at = offs[:-1][offs[:-1] < n]
    begin[at] = solid[at]
    at = offs[1:][offs[1:] > 0] - 1
    stop[at] = solid[at]
    ws, we = np.flatnonzero(begin), np.flatnonzero(stop) + 1
    return ws, we, np.searchsorted(offs, ws, "right") - 1


def prefix_hash(buf: np.ndarray) -> np.ndarray:
    up, _ = powers(len(buf) + 1)
    letter, up = buf.astype(U) + U(1), up[: len(buf)]
    # a letter has 9 bits: its products with the halves of a power stay below 2**40
    term = _fold(_shift31(letter * (up >> U(31))) + letter * (up & LOW31))
    high, low = np.cumsum(term >> U(31)), np.cumsum(term & LOW31)
    out = np.zeros(len(buf) + 1, U)
    out[1:] = _fold(_shift31(high) + low)
    return out


def range_hash(prefix: np.ndarray, start: np.ndarray, end: np.ndarray, mixed: bool = True) -> np.ndarray:
    _, down = powers(len(prefix))
    h = multiply(_fold(prefix[end] + (P61 - prefix[start])), down[start])
    return mix64(h ^ (end - start).astype(U) * U(0xA0761D6478BD642F)) if mixed else h


def spread(start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """All places of the ranges, one range after another."""
    cut = np.cumsum(size) - size
    return np.repeat(start - cut, size) + np.arange(int(size.sum()))


def same_ranges(buf: np.ndarray, a: np.ndarray, b: np.ndarray, size: np.ndarray, step: int = 1 << 18, other: np.ndarray | None = None) -> np.ndarray:
    """Whether ``size`` bytes at a in ``buf`` equal those at b (in ``other``, by default ``buf``); compared in steps of about ``step`` bytes."""
    other = buf if other is None else other
    ok = np.ones(len(a), bool)
    end = np.concatenate([[0], np.cumsum(size)])
    lo = 0
    while lo < len(a):
        hi = max(lo + 1, int(np.searchsorted(end, end[lo] + step, "right")) - 1)
        n = size[lo:hi]
        bad = buf[spread(a[lo:hi], n)] != other[spread(b[lo:hi], n)]
        if bad.any():
            ok[lo:hi] = per_row(bad, end[lo : hi + 1] - end[lo]) == 0
        lo = hi
    return ok


def _numbered(h: np.ndarray, alike, key) -> np.ndarray:
    """Equal numbers for equal things: by hash, then ``alike(i, leaders)``; where a hash misled, by ``key(i)`` itself."""
    _, first, ids = np.unique(h, return_index=True, return_inverse=True)
    every = np.arange(len(h))
    other = every[first[ids] != every]
    wrong = other[~alike(other, first[ids[other]])] if len(other) else other
    if len(wrong):
        known: dict = {}
        n = len(first)
        for i in wrong.tolist():
            ids[i] = known.setdefault((int(h[i]), key(i)), n + len(known))
    return ids


def range_ids(buf: np.ndarray, start: np.ndarray, end: np.ndarray, h: np.ndarray) -> np.ndarray:
    """Numbers of byte ranges, equal exactly where the bytes are; ``h`` are their hashes."""
    size = end - start

    def alike(i, j):
        ok = size[i] == size[j]
        at = np.flatnonzero(ok)
        ok[at] = same_ranges(buf, start[i[at]], start[j[at]], size[i[at]])
        return ok

    return _numbered(h, alike, lambda i: buf[start[i] : end[i]].tobytes())


def word_ids(buf: np.ndarray, ws: np.ndarray, we: np.ndarray, prefix: np.ndarray | None = None) -> np.ndarray:
    return range_ids(buf, ws, we, range_hash(prefix_hash(buf) if prefix is None else prefix, ws, we))


def window_ids(ids: np.ndarray, at: np.ndarray, width: int, h: np.ndarray) -> np.ndarray:
    """Numbers of windows of ``width`` successive ``ids`` from ``at``, equal exactly where those are; ``h`` are their hashes."""
    wide = np.arange(width)

    def alike(i, j):
        ok = np.ones(len(i), bool)
        for lo in range(0, len(i), 1 << 15):
            x, y = at[i[lo : lo + (1 << 15)]], at[j[lo : lo + (1 << 15)]]
            ok[lo : lo + (1 << 15)] = (ids[x[:, None] + wide] == ids[y[:, None] + wide]).all(1)
        return ok

    return _numbered(h, alike, lambda i: ids[at[i] : at[i] + width].tobytes())


def windows(h: np.ndarray, row: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of ``width`` successive items, and where they start; none crosses rows."""
    n = len(h) - width + 1
    if n <= 0:
        return np.zeros(0, U), np.zeros(0, np.int64)
    acc = np.zeros(n, U)
    for j in range(width):
        acc = mix64(acc * U(0xC2B2AE3D27D4EB4F) + h[j : j + n])
    at = np.flatnonzero(row[:n] == row[width - 1 :])
    return acc[at], at


def in_row(h: np.ndarray, row: np.ndarray) -> np.ndarray:
    """Hashes that differ between rows too."""
    return mix64(h ^ mix64(row.astype(U) + U(0x632BE59BD9B4E019)))


def runs(batches, keys: list[str]) -> Iterator[pa.Table]:
    """Tables of equal keys, one after another, from batches sorted by ``keys``."""
    held: list[pa.RecordBatch] = []
    last = None
    for batch in batches:
        n = batch.num_rows
        if not n:
            continue
        new = np.zeros(n, bool)
        for k in keys:
            col = batch.column(k)
            v = col.to_numpy(zero_copy_only=False)
            new[1:] |= v[1:] != v[:-1]
        first = tuple(batch.column(k)[0].as_py() for k in keys)
        new[0] = last is not None and first != last
        last = tuple(batch.column(k)[n - 1].as_py() for k in keys)
        cut = [0, *np.flatnonzero(new), n]
        for i, (a, b) in enumerate(zip(cut[:-1], cut[1:], strict=True)):
            if (i or a == 0 and new[0]) and held:
                yield pa.Table.from_batches(held)
                held = []
            if b > a:
                held.append(batch.slice(a, b - a))
    if held:
        yield pa.Table.from_batches(held)
