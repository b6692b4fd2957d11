"""SentencePiece encoding and decoding by suffix-array matching.

A batch's texts are cut at spaces; each distinct part is encoded once, found again by its hash. Every text is decoded
again and compared byte by byte: as decoding puts the parts back in place, a hash that stood for two parts shows, and
the texts that it touched are encoded anew from their own bytes. The parts are joined to
one text, whose suffixes are sorted. Every piece of the vocabulary is found by binary search
in the sorted suffixes: its occurrences are one range. Occurrences are edges from start to
end; sorted by end, they are relaxed: an edge extends the best encoding of what stands before
it if a byte-pair encoder would not have merged across the seam. For merges by score exactly
one edge into each position passes, so the result is the library's encoding.

Nulls and empty texts have no tokens. Characters outside the vocabulary, and U+2581 itself, become byte
pieces, so decoding gives back every text. A text is encoded whole, whatever its length.
Repeated rows get equal results. An empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, IntegerType

from pathcube.llm import textkit as K

SPACE_MARK = "▁"
FAR = 1 << 30


class Vocabulary:
    """Pieces, their ranks as merges, and how each is merged."""

    def __init__(self, path: str | None = None):
        import sentencepiece

        if path is None:
            from pathcube import _tokenizer_assets

            path = _tokenizer_assets.path("piece_bpe_32k.model")
        model = sentencepiece.SentencePieceProcessor(model_file=path)
        n = model.get_piece_size()
        self.byte_id = np.zeros(256, np.int32)
        usable: dict[str, int] = {}
        self.text: list[bytes] = [b""] * n
        for i in range(n):
            piece = model.id_to_piece(i)
            if model.is_byte(i):
                self.byte_id[int(piece[3:5], 16)] = i
                self.text[i] = bytes([int(piece[3:5], 16)])
            elif not (model.is_control(i) or model.is_unknown(i) or model.is_unused(i)):
                usable[piece] = i
                self.text[i] = piece.replace(SPACE_MARK, " ").encode()
        scores = np.array([model.get_score(i) for i in range(n)])
        order = {s: r for r, s in enumerate(sorted({-s for s in scores[list(usable.values())]}))}
        self.rank = np.full(n, -1, np.int64)
        self.left = np.full(n, -1, np.int64)
        self.right = np.full(n, -1, np.int64)
        pairs: dict[int, int] = {}
        self.reachable = np.zeros(n, bool)
        for piece, i in usable.items():
            if len(piece) == 1:
                self.reachable[i] = True
                continue
            for cut in range(1, len(piece)):
                a, b = usable.get(piece[:cut]), usable.get(piece[cut:])
                if a is not None and b is not None:
                    pairs[a * n + b] = order[-scores[i]]
            last = self._merge(piece, usable, scores)
            if last is not None:
                self.reachable[i] = True
                self.rank[i] = order[-scores[i]]
                self.left[i], self.right[i] = last
        self.n = n
        self.pair_key = np.array(sorted(pairs), np.int64)
        self.pair_rank = np.array([pairs[k] for k in self.pair_key], np.int64)
        # pieces by their bytes, one added to each so that zero can pad
        found = [i for i in usable.values() if self.reachable[i]]
        self.longest = max(len(self.text[i]) for i in found)
        raised = [bytes(b + 1 for b in self.text[i]) for i in found]
        self.find_id = np.array(found, np.int32)
        self.find_len = np.array([len(r) for r in raised], np.int64)
        self.find_low = np.array(raised, f"S{self.longest}")
        self.find_high = np.array([r.ljust(self.longest, b"\xff") for r in raised], f"S{self.longest}")
        lengths = np.array([len(t) for t in self.text], np.int64)
        self.text_at = np.concatenate([[0], np.cumsum(lengths)])
        self.text_flat = np.frombuffer(b"".join(self.text), np.uint8)
        slots = 1 << 20
        self.memo_key = np.full(slots, -1, np.int64)
        self.memo_ok = np.zeros(slots, bool)
        self.forget()

    def forget(self):
        self.known = np.zeros(0, np.uint64)
        self.known_at = np.zeros(0, np.int64)
        self.known_len = np.zeros(0, np.int64)
        self.known_ids = np.zeros(0, np.int32)

    @staticmethod
    def _merge(piece, usable, scores):
        """The last merge that makes ``piece``, or None if merging by score never makes it."""
        parts = list(piece)
        last = None
        while len(parts) > 1:
            best = None
            for k in range(len(parts) - 1):
                i = usable.get(parts[k] + parts[k + 1])
                if i is not None and (best is None or scores[i] > best[0]):
                    best = (scores[i], k)
            if best is None:
                return None
            k = best[1]
            last = (usable.get(parts[k], -1), usable.get(parts[k + 1], -1))
            parts[k : k + 2] = [parts[k] + parts[k + 1]]
        return last

    def _seam(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Whether b may follow a: no merge across the seam came before both were complete."""
        ok = np.ones(len(a), bool)
        live = np.arange(len(a))
        a, b = a.astype(np.int64), b.astype(np.int64)
        la, lb = np.full(len(a), FAR), np.full(len(a), FAR)
        while len(live):
            key = a * self.n + b
            at = np.minimum(np.searchsorted(self.pair_key, key), len(self.pair_key) - 1)
            r = np.where(self.pair_key[at] == key, self.pair_rank[at], FAR + 1)
            bad = (r < la) & (r <= lb)
            ok[live[bad]] = False
            ra, rb = self.rank[a], self.rank[b]
            go = ~bad & ((ra >= 0) | (rb >= 0))
            live, a, b, la, lb, ra, rb = (x[go] for x in (live, a, b, la, lb, ra, rb))
            of_a = ra > rb
            la, lb = np.where(of_a, ra, la), np.where(of_a, lb, rb)
            a, b = np.where(of_a, self.right[a], a), np.where(of_a, b, self.left[b])
        return ok

    def fits(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        key = a.astype(np.int64) * self.n + b
        slot = (K.mix64(key.astype(np.uint64)) & np.uint64(len(self.memo_key) - 1)).astype(np.int64)
        miss = self.memo_key[slot] != key
        out = self.memo_ok[slot]
        if miss.any():
            new, back = np.unique(key[miss], return_inverse=True)
            got = self._seam(new // self.n, new % self.n)
            out[miss] = got[back]
            self.memo_key[slot[miss]] = key[miss]
            self.memo_ok[slot[miss]] = got[back]
        return out

    def occurrences(self, text: np.ndarray):
        """(start, length, id) of every piece in ``text`` (bytes, 0xFE between parts)."""
        n, width = len(text), self.longest
        raised = np.zeros(n + width, np.uint8)
        raised[:n] = text + np.uint8(1)
        grid = np.lib.stride_tricks.sliding_window_view(raised, width)[:n]
        word = np.zeros(n, np.uint64)
        for j in range(8):
            word = (word << np.uint64(8)) | raised[j : j + n]
        rank, size = np.unique(word, return_inverse=True)[1].astype(np.int64), 8
        while size < width:  # suffixes by their first 8, 16, ... bytes
            nxt = np.full(n, -1, np.int64)
            nxt[: max(0, n - size)] = rank[size:]
            rank = np.unique(rank * (n + 1) + nxt + 1, return_inverse=True)[1].astype(np.int64)
            size *= 2
        suffixes = np.argsort(rank, kind="stable")
        lined = np.ascontiguousarray(grid[suffixes]).view(f"S{width}").ravel()
        lo = np.searchsorted(lined, self.find_low, "left")
        hi = np.searchsorted(lined, self.find_high, "right")
        times = hi - lo
        at = np.repeat(lo - (np.cumsum(times) - times), times) + np.arange(times.sum())
        return suffixes[at], np.repeat(self.find_len, times), np.repeat(self.find_id, times)

    def encode_parts(self, text: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids and offsets of the parts of ``text``, each followed by one byte 0xFE."""
        n = len(text)
        start, length, ids = self.occurrences(text)
        heads = np.flatnonzero(K.HEAD[text] | (text == 0xFE))
        size = np.diff(np.concatenate([heads, [n]]))
        one = np.zeros(n, bool)
        width = np.zeros(n, np.int64)
        width[heads] = size
        one[start[length == width[start]]] = True
        out = heads[~one[heads]]  # outside the vocabulary, and the separators
        start = np.concatenate([start, out])
        length = np.concatenate([length, width[out]])
        ids = np.concatenate([ids, np.zeros(len(out), ids.dtype)])
        # where no edge passes over a position, encoding starts anew
        cover = np.zeros(n + 1, np.int64)
        longer = length > 1
        np.add.at(cover, start[longer] + 1, 1)
        np.add.at(cover, (start + length)[longer], -1)
        cut = np.cumsum(cover[:-1]) == 0
        origin = np.maximum.accumulate(np.where(cut, np.arange(n), 0))
        level = start + length - origin[start]
        order = np.argsort(level, kind="stable")
        start, length, ids, level = start[order], length[order], ids[order], level[order]
        first = cut[start]
        token = np.zeros(n + 1, np.int32)
        back = np.zeros(n + 1, np.int64)
        edge = np.concatenate([[0], np.flatnonzero(level[1:] != level[:-1]) + 1, [len(level)]])
        for lo, hi in zip(edge[:-1], edge[1:], strict=True):
            s, e, i, f = start[lo:hi], length[lo:hi], ids[lo:hi], first[lo:hi]
            ok = f.copy()
            rest = np.flatnonzero(~f)
            if len(rest):
                ok[rest] = self.fits(token[s[rest]], i[rest])
            e = s[ok] + e[ok]
            token[e] = i[ok]
            back[e] = s[ok]
        # walk back from the ends, all parts at once, then byte pieces for what is outside
        taken = np.zeros(n + 1, bool)
        at = offs[1:] - 1
        own = offs[:-1]
        live = at > own
        at, own = at[live], own[live]
        while len(at):
            taken[at] = True
            at = back[at]
            go = at > own
            at, own = at[go], own[go]
        end = np.flatnonzero(taken)
        begin, tok = back[end], token[end]
        times = np.where(tok == 0, end - begin, 1)
        where = np.repeat(begin - (np.cumsum(times) - times), times) + np.arange(times.sum())
        whole = np.repeat(tok, times)
        flat = np.where(whole == 0, self.byte_id[text[where]], whole).astype(np.int32)
        run = np.concatenate([[0], np.cumsum(times)])
        return flat, run[np.searchsorted(end, offs, "right")]

    def learn(self, text: np.ndarray, start: np.ndarray, end: np.ndarray, hashes: np.ndarray, block: int = 1 << 18):
        """Encode the parts text[start:end] and remember them by ``hashes``."""
        size = end - start + 1
        group = np.cumsum(size) // block
        for lo, hi in _steps(group):
            n = size[lo:hi]
            offs = np.concatenate([[0], np.cumsum(n)])
            at = np.repeat(start[lo:hi] - offs[:-1], n) + np.arange(offs[-1])
            part = text[np.minimum(at, len(text) - 1)].copy()
            part[offs[1:] - 1] = 0xFE
            ids, cut = self.encode_parts(part, offs)
            key = np.concatenate([self.known, hashes[lo:hi]])
            pos = np.concatenate([self.known_at, cut[:-1] + len(self.known_ids)])
            cnt = np.concatenate([self.known_len, np.diff(cut)])
            order = np.argsort(key, kind="stable")
            self.known, self.known_at, self.known_len = key[order], pos[order], cnt[order]
            self.known_ids = np.concatenate([self.known_ids, ids])


def _steps(group: np.ndarray):
    cut = np.concatenate([[0], np.flatnonzero(group[1:] != group[:-1]) + 1, [len(group)]])
    return [(int(a), int(b)) for a, b in zip(cut[:-1], cut[1:], strict=True) if b > a]


_loaded: dict[str | None, Vocabulary] = {}


def vocabulary(path: str | None = None) -> Vocabulary:
    if path not in _loaded:
        _loaded[path] = Vocabulary(path)
    return _loaded[path]


def _parts(buf: np.ndarray, offs: np.ndarray):
    """Texts with a space before each, and the starts and rows of their parts (spaces, then the rest)."""
    some = np.flatnonzero(np.diff(offs))
    text = np.insert(buf, offs[some], 0x20)
    shift = np.zeros(len(offs), np.int64)
    shift[1:] = np.cumsum(np.diff(offs) > 0)
    offs = offs + shift
    gap = text == 0x20
    begin = gap.copy()
    begin[1:] &= ~gap[:-1]
    begin[offs[:-1][np.diff(offs) > 0]] = True
    return text, offs, np.flatnonzero(begin)


def encode_column(column, v: Vocabulary, most_known: int = 300_000) -> tuple[np.ndarray, np.ndarray]:
    """Flat ids and offsets for the rows of a string column; the parts of all rows are learned first."""
    if len(v.known) > most_known:
        v.forget()
    kept, fresh = [], {}
    texts, starts, ends, hashes = [], [], [], []
    base = 0
    fresh_seen = np.zeros(0, np.uint64)
    for _lo, _hi, buf, offs in K.chunks(column):
        text, offs, start = _parts(buf, offs)
        end = np.concatenate([start[1:], [len(text)]]).astype(np.int64)
        if len(start):
            h = K.range_hash(K.prefix_hash(text), start, end)
            u, first = np.unique(h, return_index=True)
            new = ~_has(v.known, u) & ~_has(fresh_seen, u)
            pick = first[new]
            n = end[pick] - start[pick]
            cut = np.concatenate([[0], np.cumsum(n)])
            at = np.repeat(start[pick] - cut[:-1], n) + np.arange(cut[-1])
            texts.append(text[at])
            starts.append(cut[:-1] + base)
            ends.append(cut[1:] + base)
            hashes.append(u[new])
            base += int(cut[-1])
            fresh_seen = np.sort(np.concatenate([fresh_seen, u[new]]))
        else:
            h = np.zeros(0, np.uint64)
        kept.append((h, np.searchsorted(start, offs)))
    if base:
        v.learn(np.concatenate(texts), np.concatenate(starts), np.concatenate(ends), np.concatenate(hashes))
    flat, sizes = [np.zeros(0, np.int32)], []
    for h, rows in kept:
        at = np.searchsorted(v.known, h)
        n = v.known_len[at]
        cut = np.concatenate([[0], np.cumsum(n)])
        where = np.repeat(v.known_at[at] - cut[:-1], n) + np.arange(cut[-1])
        flat.append(v.known_ids[where])
        sizes.append(np.diff(cut[rows]))
    sizes = np.concatenate(sizes) if sizes else np.zeros(0, np.int64)
    return np.concatenate(flat), np.concatenate([[0], np.cumsum(sizes)])


def _has(ordered: np.ndarray, values: np.ndarray) -> np.ndarray:
    if not len(ordered):
        return np.zeros(len(values), bool)
    return ordered[np.minimum(np.searchsorted(ordered, values), len(ordered) - 1)] == values


def decode_ids(flat: np.ndarray, offs: np.ndarray, v: Vocabulary) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of the texts that rows of ids stand for."""
    size = v.text_at[flat + 1] - v.text_at[flat]
    cut = np.concatenate([[0], np.cumsum(size)])
    at = np.repeat(v.text_at[flat] - cut[:-1], size) + np.arange(cut[-1])
    out, rows = v.text_flat[at], cut[offs]
    lead = rows[:-1][np.diff(rows) > 0]  # the space that encoding put first
    shift = np.zeros(len(rows), np.int64)
    shift[1:] = np.cumsum(np.diff(rows) > 0)
    return np.delete(out, lead), rows - shift


def encode_alone(column, v: Vocabulary) -> tuple[np.ndarray, np.ndarray]:
    """The same from each text's own bytes: nothing is looked up by hash."""
    flat, sizes = [np.zeros(0, np.int32)], []
    for _lo, _hi, buf, offs in K.chunks(column):
        text, offs, start = _parts(buf, offs)
        end = np.concatenate([start[1:], [len(text)]]).astype(np.int64)
        if not len(start):
            sizes.append(np.zeros(len(offs) - 1, np.int64))
            continue
        n = end - start + 1
        cut = np.concatenate([[0], np.cumsum(n)])
        part = text[np.minimum(K.spread(start, n), len(text) - 1)].copy()
        part[cut[1:] - 1] = 0xFE
        ids, at = v.encode_parts(part, cut)
        flat.append(ids)
        sizes.append(np.diff(at[np.searchsorted(start, offs)]))
    sizes = np.concatenate(sizes) if sizes else np.zeros(0, np.int64)
    return np.concatenate(flat), np.concatenate([[0], np.cumsum(sizes)])


def decodes_to(column, flat: np.ndarray, offs: np.ndarray, v: Vocabulary) -> np.ndarray:
    """Whether each row's ids decode to the bytes of its text."""
    ok = np.zeros(len(column), bool)
    for a, z, buf, rows in K.chunks(column):
        back, cut = decode_ids(flat[offs[a] : offs[z]], offs[a : z + 1] - offs[a], v)
        n = np.diff(rows)
        same = np.diff(cut) == n
        at = np.flatnonzero(same)
        same[at] = K.same_ranges(back, cut[:-1][at], rows[:-1][at], n[at], other=buf)
        ok[a:z] = same
    return ok


def encode_checked(column, v: Vocabulary) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Flat ids, offsets, and whether decoding gives back the text, for the rows of a string column."""
    flat, offs = encode_column(column, v)
    ok = decodes_to(column, flat, offs, v)
    if not ok.all():
        again = np.flatnonzero(~ok)
        some = column.take(pa.array(again))
        new, cut = encode_alone(some, v)
        ok[again] = decodes_to(some, new, cut, v)
        size = np.diff(offs)
        start = offs[:-1].copy()
        start[again] = len(flat) + cut[:-1]
        size[again] = np.diff(cut)
        flat, offs = np.concatenate([flat, new])[K.spread(start, size)], np.concatenate([[0], np.cumsum(size)])
    return flat, offs, ok


def encode_texts(docs: DataFrame, text: str = "text", model: str | None = None, into: str = "ids") -> DataFrame:
    """``docs`` with ``into`` (array<int>), n_tokens, and round_trip: decoding the ids gives the text."""
    names = [c for c in docs.columns if c not in (into, "n_tokens", "round_trip")]
    schema = docs.select(*names).schema.add(into, ArrayType(IntegerType())).add("n_tokens", "long").add("round_trip", "boolean")

    def run(batches):
        v = vocabulary(model)
        try:
            for whole in batches:
                for b in K.pieces_of(whole, text, 1 << 20):
                    flat, offs, ok = encode_checked(b.column(b.schema.get_field_index(text)), v)
                    ids = pa.ListArray.from_arrays(pa.array(offs.astype(np.int32)), pa.array(flat))
                    yield pa.RecordBatch.from_arrays(
                        [*[b.column(b.schema.get_field_index(c)) for c in names], ids, pa.array(np.diff(offs)), pa.array(ok)], [*names, into, "n_tokens", "round_trip"]
                    )
        finally:
            v.forget()  # a worker outlives its task; what it has learned would stay in memory

    return docs.select(*names).mapInArrow(run, schema)


def decode_texts(encoded: DataFrame, ids: str = "ids", model: str | None = None, into: str = "text") -> DataFrame:
    """``encoded`` with the text of its ids; null ids are the empty text."""
    names = [c for c in encoded.columns if c != into]
    schema = encoded.select(*names).schema.add(into, "string")

    def run(batches):
        v = vocabulary(model)
        for b in batches:
            column = b.column(b.schema.get_field_index(ids))
            size = np.asarray(column.value_lengths().fill_null(0))
            flat = np.asarray(column.flatten()).astype(np.int64)
            data, rows = decode_ids(flat, np.concatenate([[0], np.cumsum(size)]), v)
            texts = pa.Array.from_buffers(pa.large_binary(), len(size), [None, pa.py_buffer(rows.astype(np.int64)), pa.py_buffer(data.tobytes())])
            yield pa.RecordBatch.from_arrays([*[b.column(b.schema.get_field_index(c)) for c in names], texts.cast(pa.binary()).cast(pa.string())], [*names, into])

    return encoded.select(*names).mapInArrow(run, schema)


def pieces_report(docs: DataFrame) -> DataFrame:
    """doc_id, n_tokens, round_trip and the ids of every document."""
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return encode_texts(slim).select("doc_id", "n_tokens", "round_trip", "ids")
