"""Suffix-array dedup: a sparse, hash-compared suffix sort over a cluster.

Every byte covered by a string of ``LENGTH`` bytes that also starts earlier is removed.

1. A window of ``LENGTH`` bytes has an anchor, its smallest ``GRAM``-byte string by hash, so equal windows have equal
   anchors at equal places. Successive windows with one anchor form a block: only anchors are suffixes to be sorted.
2. Blocks meet by anchor. Of equal blocks all but the first are removed as a whole; blocks are equal if a
   128-bit cryptographic digest of their bytes is, not by a polynomial hash. Equal blocks of a batch are reduced to their first before
   they move, and the others travel under keys of their own, so a passage of very many documents loads no task.
3. Anchors with several different blocks give their bytes, and are dealt by ``GRAM`` + ``SIDE`` bytes, to the left for
   windows that reach far left, else to the right, which splits anchors that very many documents share. An anchor with over
   ``PART`` different blocks is cut in parts of so many.
4. There the suffixes from the anchors are merge-sorted. Two are compared by their longest common
   extension, found by binary search over prefix polynomial hashes. Neighbours' extensions give, for each
   distance r to the window's start, the classes of equal right parts; hashes give those of equal left parts.
   All but the first window of a class are removed, after its bytes have been compared with the first's.
   Of a cut anchor, the first windows of all parts are merged by digest, and all but the first of those are removed too.
5. Removed windows return to their documents, whose remaining bytes are digested.

A document is a doc_id with a text: rows alike in both are one document, kept or removed together; rows of one doc_id with
different texts are several, in the order of a hash of the text. Nulls: a null text is empty; a null doc_id comes before all
others. Texts below ``LENGTH`` bytes stay. Very long texts are read whole, one at a time. An empty table gives none.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathcube.llm import textkit as K
from pathcube.llm.store import materialise

#: Fixed by the contract.
LENGTH = 100
GRAM = 24
GRAMS = LENGTH - GRAM + 1
SIDE = 38
#: Different blocks of one anchor that are sorted together.
PART = 8192
PLACE = np.uint64((1 << 30) - 1)
NO_ID = -(2**63)


def blocks(buf: np.ndarray, offs: np.ndarray):
    """row, first window (in the row), windows, anchor's distance, anchor hash, digest (two halves) of every block."""
    n = len(buf)
    empty = tuple(np.zeros(0, np.int64) for _ in range(4)) + (np.zeros(0, np.uint64), np.zeros((0, 2), np.int64))
    if n < LENGTH:
        return empty
    prefix = K.prefix_hash(buf)
    at = np.arange(n - GRAM + 1)
    gram = K.range_hash(prefix, at, at + GRAM)
    low = (gram & ~PLACE) | at.astype(np.uint64)
    starts, ends = offs[:-1], offs[1:]
    for e in ends[(ends > 0) & (ends < n)].tolist():
        low[max(0, e - GRAM + 1) : e] = ~np.uint64(0)
    size = 1
    while size * 2 <= GRAMS:
        low = np.minimum(low[:-size], low[size:])
        size *= 2
    if GRAMS > size:
        low = np.minimum(low[: size - GRAMS], low[GRAMS - size :])
    whole = np.zeros(n, bool)
    for s, e in zip(starts.tolist(), ends.tolist(), strict=True):
        if e - s >= LENGTH:
            whole[s : e - LENGTH + 1] = True
    first = np.flatnonzero(whole)
    if not len(first):
        return empty
    anchor = (low[first] & PLACE).astype(np.int64)
    new = np.ones(len(first), bool)
    new[1:] = (anchor[1:] != anchor[:-1]) | (first[1:] != first[:-1] + 1)
    cut = np.flatnonzero(new)
    lo, p = first[cut], anchor[cut]
    count = np.diff(np.concatenate([cut, [len(first)]]))
    row = np.searchsorted(offs, lo, "right") - 1
    return row, lo - offs[row], count, p - lo, gram[p], digests(buf, lo, lo + count - 1 + LENGTH)


def digests(buf: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """(ranges, 2): a 128-bit digest of each range's bytes."""
    data, take = memoryview(np.ascontiguousarray(buf)), hashlib.blake2b
    return np.frombuffer(b"".join([take(data[a:z], digest_size=16).digest() for a, z in zip(start.tolist(), end.tolist(), strict=True)]), np.int64).reshape(-1, 2)


BLOCK = ["anchor", "d1", "d2", "doc", "tag", "pack"]


def _emit_blocks(batches):
    """Every block once: the first of a batch's equal ones, and the rest, marked by a negative pack, under spread keys."""
    for whole in batches:
        for b in K.pieces_of(whole, "text"):
            doc, tag = b.column("doc").to_numpy(), b.column("tag").to_numpy()
            parts = []
            for lo, _hi, buf, offs in K.chunks(b.column("text")):
                row, first, count, away, anchor, body = blocks(buf, offs)
                if len(row):
                    parts.append((anchor.view(np.int64), body[:, 0], body[:, 1], doc[lo + row], tag[lo + row], (first << 7 | count) << 7 | away))
            if parts:
                a, d1, d2, doc, tag, pack = (np.concatenate(x) for x in zip(*parts, strict=True))
                a, pack = a.copy(), pack.copy()
                gone = _not_first(a, d1, d2, doc, tag, pack)
                a[gone] = K.mix64((doc[gone] * 31 + pack[gone]).astype(np.uint64)).view(np.int64)
                pack[gone] = ~pack[gone]
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in (a, d1, d2, doc, tag, pack)], BLOCK)


def _not_first(a, d1, d2, doc, tag, pack) -> np.ndarray:
    """Rows whose block an earlier row of these has; a repeated row of the first is none."""
    order = np.argsort(d1, kind="stable")
    near = np.zeros(len(d1), bool)
    same = d1[order[1:]] == d1[order[:-1]]
    near[order[1:][same]] = near[order[:-1][same]] = True
    some = np.flatnonzero(near)
    some = some[np.lexsort((pack[some], tag[some], doc[some], d2[some], a[some], d1[some]))]
    if not len(some):
        return some
    new = np.ones(len(some), bool)
    new[1:] = (a[some[1:]] != a[some[:-1]]) | (d1[some[1:]] != d1[some[:-1]]) | (d2[some[1:]] != d2[some[:-1]])
    head = some[np.flatnonzero(new)][np.cumsum(new) - 1]
    return some[~new & ~((doc[some] == doc[head]) & (tag[some] == tag[head]) & (pack[some] == pack[head]))]


SIFTED = "anchor long, doc long, tag long, pack long, whole boolean, part int"


def _sift(batches, most: int = PART):
    """From blocks sorted by anchor, digest, document and place: anchor, doc, tag, pack, whole, part.

    whole: an equal block came before, so all windows go. Otherwise the first of equal blocks, if the
    anchor has others to compare it with; these are numbered, and ``part`` counts them by ``most``.
    """
    last = None  # the last row: anchor, digest
    lead = None  # its block's first: doc, tag, pack
    wait = None  # the last first block, until the next one shows whether it is alone: row, linked, number
    for b in batches:
        a, h, g, d, t, p = (b.column(c).to_numpy() for c in BLOCK)
        known = p < 0
        out = [(a[known], d[known], t[known], ~p[known], np.ones(int(known.sum()), bool), np.zeros(int(known.sum()), np.int32))]
        if known.any():
            a, h, g, d, t, p = (x[~known] for x in (a, h, g, d, t, p))
        n = len(a)
        if n:
            same = np.zeros(n, bool)
            same[1:] = (a[1:] == a[:-1]) & (h[1:] == h[:-1]) & (g[1:] == g[:-1])
            same[0] = last == (a[0], h[0], g[0])
            heads = np.flatnonzero(~same)
            group = np.cumsum(~same)  # 0: goes on from the last batch
            ld, lt, lp = (np.concatenate([[lead[k] if lead else 0], x[heads]])[group] for k, x in enumerate((d, t, p)))
            gone = same & ~((d == ld) & (t == lt) & (p == lp))
            m = int(gone.sum())
            out.append((a[gone], d[gone], t[gone], p[gone], np.ones(m, bool), np.zeros(m, np.int32)))
            if len(heads):
                ha, hd, ht, hp = a[heads], d[heads], t[heads], p[heads]
                linked = np.zeros(len(heads), bool)
                linked[1:] = ha[1:] == ha[:-1]
                linked[0] = wait is not None and wait[0][0] == ha[0]
                at = np.arange(len(heads))
                number = at - np.maximum.accumulate(np.where(linked, 0, at))
                if linked[0]:  # the anchor of the last batch goes on
                    number[: int(np.argmin(linked)) if not linked.all() else len(linked)] += wait[2] + 1
                if wait is not None and (wait[1] or linked[0]):
                    out.append(_one(wait, most))
                pick = (linked | np.concatenate([linked[1:], [False]]))[:-1]
                out.append((ha[:-1][pick], hd[:-1][pick], ht[:-1][pick], hp[:-1][pick], np.zeros(int(pick.sum()), bool), (number[:-1][pick] // most).astype(np.int32)))
                wait = ((ha[-1], hd[-1], ht[-1], hp[-1]), bool(linked[-1]), int(number[-1]))
                lead = (hd[-1], ht[-1], hp[-1])
            last = (a[-1], h[-1], g[-1])
        yield _sifted(out)
    if wait is not None and wait[1]:
        yield _sifted([_one(wait, most)])


def _one(wait, most):
    return (*[np.array([x]) for x in wait[0]], np.zeros(1, bool), np.array([wait[2] // most], np.int32))


def _sifted(parts):
    return pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*parts, strict=True)], ["anchor", "doc", "tag", "pack", "whole", "part"])


def _squeeze(batches):
    codec = pa.Codec("zstd", 1)
    for whole in batches:
        for b in K.pieces_of(whole, "text"):
            texts = K.as_bytes(b.column("text"))
            packed = [codec.compress(t.as_py(), asbytes=True) for t in texts]
            size = np.array([t.as_buffer().size if t.is_valid else 0 for t in texts], np.int64)
            yield pa.RecordBatch.from_arrays([b.column("doc"), b.column("tag"), pa.array(size), pa.array(packed, pa.binary())], ["doc", "tag", "size", "z"])


def _open(z: pa.Array, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    codec = pa.Codec("zstd", 1)
    data = b"".join(codec.decompress(x.as_py(), int(s), asbytes=True) if s else b"" for x, s in zip(z, size.tolist(), strict=True))
    return np.frombuffer(data, np.uint8), np.concatenate([[0], np.cumsum(size)])


def _slices(batch, most: int = 1 << 20):
    """Parts of a batch whose texts have about ``most`` bytes."""
    size = batch.column("size").to_numpy()
    group = np.cumsum(size) // most
    cut = [0, *(np.flatnonzero(group[1:] != group[:-1]) + 1).tolist(), len(size)]
    for lo, hi in zip(cut[:-1], cut[1:], strict=True):
        if hi > lo:
            yield batch.slice(lo, hi - lo), size[lo:hi]


def _flat(column) -> tuple[np.ndarray, np.ndarray]:
    """Values of a list column and the row of each; null lists are empty."""
    n = np.asarray(column.value_lengths().fill_null(0))
    return np.asarray(column.flatten()), np.repeat(np.arange(len(n)), n)


def take_ranges(buf: np.ndarray, start: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return buf[K.spread(start, size)], np.concatenate([[0], np.cumsum(size)])


CONTEXT = ["key", "doc", "tag", "start", "away", "cut", "ctx"]


def _contexts(batches):
    """For each block its bytes, dealt by a part of them; ``parts`` tells the part of a cut anchor (else -1)."""
    for whole in batches:
        for b, size in _slices(whole):
            buf, offs = _open(b.column("z"), size)
            pack, row = _flat(b.column("packs"))
            part, _ = _flat(b.column("parts"))
            if not len(pack):
                continue
            away, count, first = pack & 127, (pack >> 7) & 127, pack >> 14
            lo = offs[row] + first
            p = lo + away
            left = np.clip(away - SIDE + 1, 0, count)
            prefix = K.prefix_hash(buf)
            doc, tag = b.column("doc").to_numpy()[row], b.column("tag").to_numpy()[row]
            for has, s, n, a, z, salt in ((left > 0, lo, left, p - SIDE, p + GRAM, 1), (left < count, lo + left, count - left, p, p + GRAM + SIDE, 2)):
                i = np.flatnonzero(has)
                if not len(i):
                    continue
                key = K.mix64(K.mix64(K.range_hash(prefix, a[i], z[i]) + np.uint64(salt)) + (part[i] + 1).astype(np.uint64))
                text, cut = take_ranges(buf, s[i], n[i] - 1 + LENGTH)
                ctx = pa.Array.from_buffers(pa.binary(), len(i), [None, pa.py_buffer(cut.astype(np.int32)), pa.py_buffer(text.tobytes())])
                yield pa.RecordBatch.from_arrays(
                    [pa.array(key.view(np.int64)), pa.array(doc[i]), pa.array(tag[i]), pa.array(s[i] - offs[row[i]]), pa.array((p - s)[i]), pa.array(part[i] >= 0), ctx], CONTEXT
                )


class Suffixes:
    """Suffixes buf[at:end], compared by common extensions from prefix hashes."""

    def __init__(self, buf: np.ndarray, at: np.ndarray, end: np.ndarray):
        self.buf, self.at, self.end = buf, at, end
        self.prefix = K.prefix_hash(buf)

    def extension(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Length of the longest common extension of suffixes a and b: binary search over hashes."""
        x, y = self.at[a], self.at[b]
        lo = np.zeros(len(a), np.int64)
        hi = np.minimum(self.end[a] - x, self.end[b] - y)
        while (lo < hi).any():
            mid = (lo + hi + 1) >> 1
            same = K.range_hash(self.prefix, x, x + mid, False) == K.range_hash(self.prefix, y, y + mid, False)
            lo, hi = np.where(same, mid, lo), np.where(same, hi, mid - 1)
        return lo

    def before(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        n = self.extension(a, b)
        return self.byte_after(a, n) < self.byte_after(b, n)

    def sorted_lines(self, group: np.ndarray):
        """The order, each suffix's common extension with the one before it in its group, and which have one.

        Hashes made the order, bytes confirm it: neighbours must share their extension and then rise. If one
        pair does not, a hash collided, and the suffixes are sorted by their bytes.
        """
        order = self.sort(group)
        for sure in (False, True):
            lcp = np.zeros(len(order), np.int64)
            same = np.flatnonzero(group[order[1:]] == group[order[:-1]]) + 1
            a, b = order[same - 1], order[same]
            if sure:
                lcp[same] = [_common(self.text(x), self.text(y)) for x, y in zip(a.tolist(), b.tolist(), strict=True)]
                break
            lcp[same] = self.extension(a, b)
            x, y = self.byte_after(a, lcp[same]), self.byte_after(b, lcp[same])
            if K.same_ranges(self.buf, self.at[a], self.at[b], lcp[same]).all() and ((x < y) | (x == -1)).all():
                break
            order = np.array(sorted(range(len(group)), key=lambda i: (group[i], self.text(i))), np.int64)
        return order, lcp, same

    def text(self, i: int) -> bytes:
        return self.buf[self.at[i] : self.end[i]].tobytes()

    def byte_after(self, a: np.ndarray, n: np.ndarray) -> np.ndarray:
        """The byte n places into each suffix; -1 at its end."""
        x = self.at[a] + n
        return np.where(x < self.end[a], self.buf[np.minimum(x, len(self.buf) - 1)].astype(np.int64), -1)

    def sort(self, group: np.ndarray) -> np.ndarray:
        """Order by ascending ``group`` (given so), then by suffix: merges of runs of 1, 2, 4, ... inside groups."""
        n = len(group)
        order = np.arange(n)
        first = np.searchsorted(group, group)
        last = np.searchsorted(group, group, "right")
        place = np.arange(n) - first
        run = 1
        while True:
            live = np.flatnonzero((last - first) > run)
            if not len(live):
                return order
            mine = place[live] // run
            is_left = mine % 2 == 0
            # the sibling run's bounds
            slo = np.minimum(first[live] + np.where(is_left, mine + 1, mine - 1) * run, last[live])
            shi = np.minimum(slo + run, last[live])
            lo, hi = slo.copy(), shi.copy()
            while True:
                go = np.flatnonzero(lo < hi)
                if not len(go):
                    break
                mid = (lo[go] + hi[go]) >> 1
                me, other = order[live[go]], order[mid]
                # of equals those of the left run come first
                below = np.where(is_left[go], self.before(other, me), ~self.before(me, other))
                lo[go] = np.where(below, mid + 1, lo[go])
                hi[go] = np.where(below, hi[go], mid)
            base = first[live] + (mine // 2) * 2 * run
            to = base + (place[live] - mine * run) + (lo - slo)
            nxt = order.copy()
            nxt[to] = order[live]
            order = nxt
            run *= 2


def _common(a: bytes, b: bytes) -> int:
    n = min(len(a), len(b))
    return next((i for i in range(n) if a[i] != b[i]), n)


def repeated_windows(group, doc, tag, start, away, cut_up, buf, cut):
    """(context, window in it) of every window whose string starts earlier in its group; the same, with digests, of the first windows of cut groups."""
    end = cut[1:]
    windows = np.diff(cut) - LENGTH + 1
    s = Suffixes(buf, cut[:-1] + away, end)
    order, lcp, same = s.sorted_lines(group)
    fresh = np.ones(len(order), bool)
    fresh[same] = False
    place = start + away
    early = np.lexsort((place, tag, doc))  # by document and place, the same for every r
    place_of = np.empty(len(order), np.int64)
    place_of[order] = np.arange(len(order))
    found, firsts = [(np.zeros(0, np.int64),) * 2], [(np.zeros(0, np.int64),) * 2 + (np.zeros((0, 2), np.int64),)]
    least, most = int((away - windows + 1).min()), int(away.max())
    for r in range(max(0, least), most + 1):
        live = early[(r <= away[early]) & (r > away[early] - windows[early])]
        if not len(live) or len(live) < 2 and not cut_up[live].any():
            continue
        right = np.cumsum(fresh | (lcp < LENGTH - r))[place_of[live]]
        left = K.range_hash(s.prefix, s.at[live] - r, s.at[live], False)
        key = K.mix64(left + K.mix64(right.astype(np.uint64)))
        by = np.argsort(key, kind="stable")
        k = key[by]
        new = np.ones(len(k), bool)
        new[1:] = k[1:] != k[:-1]
        leads = live[by[np.flatnonzero(new)]]
        a, b = live[by], leads[np.cumsum(new) - 1]
        hit = np.flatnonzero(~new)
        hit = hit[(doc[a[hit]] != doc[b[hit]]) | (tag[a[hit]] != tag[b[hit]]) | (place[a[hit]] != place[b[hit]])]
        a, b = a[hit], b[hit]
        at = s.at - r
        if len(a) and not K.same_ranges(buf, at[a], at[b], np.full(len(a), LENGTH)).all():
            a, leads = _by_bytes(live, group, at, buf, doc, tag, place)  # a hash collision: this distance is settled on the bytes themselves
        found.append((a, away[a] - r))
        leads = leads[cut_up[leads]]
        if len(leads):
            firsts.append((leads, away[leads] - r, digests(buf, at[leads], at[leads] + LENGTH)))
    return tuple(np.concatenate(x) for x in zip(*found, strict=True)), tuple(np.concatenate(x) for x in zip(*firsts, strict=True))


def _by_bytes(live, group, at, buf, doc, tag, place):
    first: dict[tuple, int] = {}
    out = []
    for c in live.tolist():
        f = first.setdefault((int(group[c]), buf[at[c] : at[c] + LENGTH].tobytes()), c)
        if (doc[f], tag[f], place[f]) != (doc[c], tag[c], place[c]):
            out.append(c)
    return np.array(out, np.int64), np.array(list(first.values()), np.int64)


RESOLVED = "doc long, tag long, pack long, d1 long, d2 long"


def _resolve(batches, rows: int = 20_000):
    held: list[pa.RecordBatch] = []

    def solve(table):
        key = table.column("key").to_numpy()
        _, group, times = np.unique(key, return_inverse=True, return_counts=True)
        keep = np.flatnonzero((times[group] > 1) | np.asarray(table.column("cut")))
        if not len(keep):
            return None
        table = table.take(pa.array(keep)).combine_chunks()
        group = group[keep]
        order = np.argsort(group, kind="stable")
        table, group = table.take(pa.array(order)).combine_chunks(), group[order]
        ctx = K.as_bytes(table.column("ctx"))
        cut = np.frombuffer(ctx.buffers()[1], np.int64)[ctx.offset : ctx.offset + len(ctx) + 1]
        buf = np.frombuffer(ctx.buffers()[2], np.uint8)[cut[0] : cut[-1]]
        doc, tag, start, away, cut_up = (np.asarray(table.column(c)) for c in ("doc", "tag", "start", "away", "cut"))
        (c, w), (f, at, digest) = repeated_windows(group, doc, tag, start, away, cut_up, buf, cut - cut[0])
        order = np.lexsort((w, c))
        c, w = c[order], w[order]
        new = np.ones(len(c), bool)
        new[1:] = (c[1:] != c[:-1]) | (w[1:] != w[:-1] + 1)
        first = np.flatnonzero(new)
        n = np.diff(np.concatenate([first, [len(c)]]))
        c, w = c[first], w[first]
        every = np.concatenate([c, f])
        pack = np.concatenate([(start[c] + w) << 14 | n << 7, (start[f] + at) << 14 | 1 << 7])
        lone = np.concatenate([np.ones(len(c), bool), np.zeros(len(f), bool)])
        d = np.concatenate([np.zeros((len(c), 2), np.int64), digest])
        return pa.RecordBatch.from_arrays([pa.array(doc[every]), pa.array(tag[every]), pa.array(pack), pa.array(d[:, 0], mask=lone), pa.array(d[:, 1], mask=lone)], ["doc", "tag", "pack", "d1", "d2"])

    n = 0
    for b in batches:
        while b.num_rows:
            key = b.column("key").to_numpy()
            part = b
            if n + len(key) > rows:
                last = key[-1] if not held else held[-1].column("key")[-1].as_py()
                over = np.flatnonzero(key != last) if held else np.flatnonzero(key == last)[:1]
                cut = int(over[0]) if len(over) else len(key)
                if held:  # the group at the border stays whole
                    part = b.slice(0, cut)
                    if part.num_rows:
                        held.append(part)
                    if cut < len(key):
                        done = solve(pa.Table.from_batches(held))
                        held, n = [], 0
                        if done is not None:
                            yield done
                    else:
                        n += part.num_rows
                    b = b.slice(cut)
                    continue
            held.append(part)
            n += part.num_rows
            break
    if held:
        done = solve(pa.Table.from_batches(held))
        if done is not None:
            yield done


def _cut_out(batches):
    for whole in batches:
        for b, size in _slices(whole):
            buf, offs = _open(b.column("z"), size)
            pack, row = _flat(b.column("packs"))
            count, first = (pack >> 7) & 127, pack >> 14
            lo = offs[row] + first
            d = np.zeros(len(buf) + 1, np.int64)
            np.add.at(d, lo, 1)
            np.add.at(d, lo + count - 1 + LENGTH, -1)
            gone = np.cumsum(d[:-1]) > 0
            edge = gone.copy()
            edge[1:] &= ~gone[:-1]
            at = offs[:-1][offs[:-1] < len(buf)]
            edge[at] = gone[at]
            n_removed, n_spans = K.per_row(gone, offs), K.per_row(edge, offs)
            kept = buf[~gone].tobytes()
            ends = np.concatenate([[0], np.cumsum(size - n_removed)])
            digest = [hashlib.sha256(kept[a:z]).hexdigest() for a, z in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)]
            pieces = pa.Array.from_buffers(pa.large_binary(), len(size), [None, pa.py_buffer(ends.astype(np.int64)), pa.py_buffer(kept)])
            yield pa.RecordBatch.from_arrays(
                [b.column("doc"), pa.array(size), pa.array(n_removed), pa.array(n_spans), pa.array(digest), pieces.cast(pa.binary())],
                ["doc", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"],
            )


def remove_repeats(docs: DataFrame, key: str = "doc_id", text: str = "text", bytes_too: bool = True, part: int = PART) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 and, if asked, the kept bytes of every document."""
    slim = docs.select(F.coalesce(F.col(key).cast("long"), F.lit(NO_ID)).alias("doc"), F.xxhash64(text).alias("tag"), F.col(text).alias("text"))
    rows = slim.mapInArrow(_emit_blocks, "anchor long, d1 long, d2 long, doc long, tag long, pack long")
    dealt = rows.repartition("anchor").sortWithinPartitions(*BLOCK)
    sifted = materialise(dealt.mapInArrow(lambda batches: _sift(batches, part), SIFTED), "blocks")
    squeezed = slim.mapInArrow(_squeeze, "doc long, tag long, size long, z binary")
    leads = sifted.where("not whole")
    cut = sifted.where("part > 0").select("anchor").distinct()
    split = bool(cut.head(1))
    if split:
        leads = leads.join(cut.withColumn("cut", F.lit(True)), "anchor", "left").withColumn("part", F.when(F.col("cut"), F.col("part")).otherwise(-1))
    else:
        leads = leads.withColumn("part", F.lit(-1))
    compared = leads.groupBy("doc", "tag").agg(F.collect_list(F.struct("pack", "part")).alias("b")).select("doc", "tag", F.col("b.pack").alias("packs"), F.col("b.part").alias("parts"))
    contexts = squeezed.join(compared.hint("merge"), ["doc", "tag"]).mapInArrow(
        _contexts, "key long, doc long, tag long, start long, away long, cut boolean, ctx binary"
    )
    near = contexts.repartition("key").sortWithinPartitions("key").mapInArrow(_resolve, RESOLVED)
    if split:
        near = materialise(near, "resolved")
        firsts = near.where("d1 is not null").select("d1", "d2", F.struct("doc", "tag", "pack").alias("w"))
        lead = firsts.groupBy("d1", "d2").agg(F.min("w").alias("lead"), F.count(F.lit(1)).alias("n")).where("n > 1")
        later = firsts.join(lead, ["d1", "d2"]).where("w != lead").select("w.*")
        near = near.where("d1 is null").select("doc", "tag", "pack").unionByName(later)
    gone = materialise(sifted.where("whole").select("doc", "tag", "pack").unionByName(near.select("doc", "tag", "pack")), "removed")
    lists = gone.groupBy("doc", "tag").agg(F.collect_list("pack").alias("packs"))
    out = squeezed.join(lists.hint("merge"), ["doc", "tag"], "left").mapInArrow(
        _cut_out, "doc long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary"
    )
    columns = ["n_bytes", "n_removed", "n_spans", "kept_sha256", *(["kept"] if bytes_too else [])]
    return out.select(F.when(F.col("doc") != NO_ID, F.col("doc")).alias("doc_id"), *columns)


def substring_report(docs: DataFrame) -> DataFrame:
    return remove_repeats(docs, bytes_too=False)


#: Every 100-byte string of every text, grouped by its bytes; all but the first of a group are covered.
SUBSTRING_SQL = """
WITH d AS (SELECT doc_id, encode(coalesce(text, '')) AS b FROM documents),
w AS (SELECT doc_id, p, b[p : p + 99] AS s FROM (SELECT doc_id, b, unnest(range(1, octet_length(b) - 98)) AS p FROM d WHERE octet_length(b) >= 100)),
later AS (SELECT doc_id, p FROM w QUALIFY row_number() OVER (PARTITION BY s ORDER BY doc_id, p) > 1),
marked AS (SELECT doc_id, p, CASE WHEN p - lag(p) OVER (PARTITION BY doc_id ORDER BY p) <= 100 THEN 0 ELSE 1 END AS new FROM later),
numbered AS (SELECT doc_id, p, sum(new) OVER (PARTITION BY doc_id ORDER BY p) AS run FROM marked),
runs AS (SELECT doc_id, min(p) AS a, max(p) + 99 AS z FROM numbered GROUP BY doc_id, run),
sums AS (SELECT doc_id, CAST(sum(z - a + 1) AS BIGINT) AS n_removed, count(*) AS n_spans FROM runs GROUP BY doc_id),
stops AS (SELECT doc_id, a, z FROM runs UNION ALL SELECT doc_id, octet_length(b) + 1, octet_length(b) + 1 FROM d),
gaps AS (SELECT doc_id, coalesce(lag(z) OVER (PARTITION BY doc_id ORDER BY a), 0) + 1 AS f, a - 1 AS t FROM stops),
kept AS (SELECT doc_id, string_agg(CASE WHEN f <= t THEN hex(b[f : t]) ELSE '' END, '' ORDER BY f) AS h FROM gaps JOIN d USING (doc_id) GROUP BY doc_id)
SELECT doc_id, octet_length(b) AS n_bytes, coalesce(n_removed, 0) AS n_removed, coalesce(n_spans, 0) AS n_spans, sha256(unhex(h)) AS kept_sha256
FROM d LEFT JOIN sums USING (doc_id) JOIN kept USING (doc_id)"""
