"""MinHash near-duplicates by a multi-index Hamming join.

1. Texts become sets of ``width``-word shingles. Documents with equal sets (two independent 64-bit sums over the
   set, and its size) are one class, so copies never meet each other again. Inside a text and inside a block,
   words and shingles are told apart by their bytes, never by a hash alone.
2. Each class has a signature of ``CHUNKS`` x ``PER_CHUNK`` minima of ``BITS`` bits. The signature
   distance of two classes is the number of values that differ. If it is at most
   ``CHUNKS * (ERRORS + 1) - 1``, some chunk has at most ``ERRORS`` differences (pigeonhole), so
   indexing every chunk once for each choice of ``ERRORS`` values left out finds the pair.
3. Rows of one index key are compared by signature in blocks. Out come not pairs but a
   spanning forest of the pairs that are near enough, whose components bound where links can be.
4. In each such component full shingle sets are compared; the links that join something are kept. Two sets are
   compared only if they share one of their rarest shingles (those without which ``share`` cannot be reached)
   and are not connected yet. A component of over ``BLOCK`` classes is cut in blocks, in three rounds: inside blocks;
   between the first members of the groups found; and, where a component still has several groups, the blocks of all
   its classes against those outside its largest group. Near copies of one text end after the second round, so work grows with
   their number, not with its square.
5. Components of those links are the answer.

A key with over ``HOT`` rows is not compared at once: its rows are keyed again by a second
chunk (all other chunks, ``SECOND`` values left out), which keeps the guarantee, and dealt anew.

Nulls and texts without words: an empty set, linked with nothing. Fewer words than ``width``:
the whole sequence is the only shingle. A row without doc_id is linked with nothing and kept. Rows with the same doc_id are one document for the result's
component_id. An empty table gives an empty result.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathcube.llm import textkit as K
from pathcube.llm.nodes import components, files_for
from pathcube.llm.store import discard, materialise

CHUNKS, PER_CHUNK, BITS, ERRORS, SECOND = 8, 4, 16, 1, 2
VALUES = CHUNKS * PER_CHUNK
#: Guaranteed by the index is CHUNKS * (ERRORS + 1) - 1 = 15; pairs that it finds beyond are kept up to here.
FARTHEST = 19
HOT, BLOCK = 20_000, 1024
_rows = np.random.default_rng(10)
MULTIPLY = _rows.integers(0, 2**63, VALUES, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
ADD = _rows.integers(0, 2**63, VALUES, dtype=np.uint64)


def shingle_sets(column, width: int, lower: bool = True, limit: int = K.LIMIT):
    """For each row its distinct shingles: (hashes, offsets) over the whole column, sorted; exact inside a text."""
    values, sizes = [np.zeros(0, np.uint64)], []
    for lo, hi, buf, offs in K.chunks(column, limit):
        own, token, h = _shingles(K.LOWER[buf] if lower else buf, offs, width)
        order = np.lexsort((token, h, own))
        own, token, h = own[order], token[order], h[order]
        keep = np.ones(len(own), bool)
        keep[1:] = (token[1:] != token[:-1]) | (own[1:] != own[:-1])
        values.append(h[keep])
        sizes.append(np.bincount(own[keep], minlength=hi - lo))
    sizes = np.concatenate(sizes) if sizes else np.zeros(0, np.int64)
    return np.concatenate(values), np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64)


def _shingles(buf: np.ndarray, offs: np.ndarray, width: int):
    """Row, number (equal exactly where the words are) and hash of every shingle of a chunk; short texts are one shingle."""
    ws, we, row = K.words(buf, offs)
    prefix = K.prefix_hash(buf)
    h = K.range_hash(prefix, ws, we)
    ids = K.range_ids(buf, ws, we, h)
    sh, at = K.windows(h, row, width)
    token = K.window_ids(ids, at, width, sh) if len(at) else np.zeros(0, np.int64)
    own = row[at] if len(at) else np.zeros(0, np.int64)
    count = np.bincount(row, minlength=len(offs) - 1)
    first = np.concatenate([[0], np.cumsum(count)])
    short = np.flatnonzero((count > 0) & (count < width))
    if len(short):
        known: dict[bytes, int] = {}
        base = int(token.max()) + 1 if len(token) else 0
        numbers = np.array([known.setdefault(ids[first[i] : first[i + 1]].tobytes(), base + len(known)) for i in short], np.int64)
        whole = np.array([_sequence(h[first[i] : first[i + 1]]) for i in short], np.uint64)
        own, token, sh = np.concatenate([own, short]), np.concatenate([token, numbers]), np.concatenate([sh, whole])
    return own, token, sh


def exact_sets(column, width: int):
    """(numbers, offsets): the distinct shingles of each row of a bounded column, equal between rows exactly where the words are."""
    for _, hi, buf, offs in K.chunks(column, 1 << 62):
        own, token, _ = _shingles(K.LOWER[buf], offs, width)
        top = int(token.max(initial=0)) + 1
        both = np.unique(own * top + token)
        return both % top, np.searchsorted(both // top, np.arange(hi + 1))
    return np.zeros(0, np.int64), np.zeros(1, np.int64)


def _sequence(h: np.ndarray) -> np.uint64:
    acc = np.array([len(h)], np.uint64)
    for i in range(len(h)):
        acc = K.mix64(acc * np.uint64(0xC2B2AE3D27D4EB4F) + h[i : i + 1])
    return acc[0]


def signatures(values: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """(rows, VALUES) of BITS-bit minima; rows must not be empty sets."""
    out = np.zeros((len(offs) - 1, VALUES), np.uint16)
    for lo in range(0, len(offs) - 1, 512):
        hi = min(lo + 512, len(offs) - 1)
        part = values[offs[lo] : offs[hi]]
        cut = offs[lo:hi] - offs[lo]
        for j in range(VALUES):
            x = part * MULTIPLY[j] + ADD[j]
            x ^= x >> np.uint64(29)
            x *= np.uint64(0xBF58476D1CE4E5B9)
            low = np.minimum.reduceat(x, cut)
            out[lo:hi, j] = (K.mix64(low) & np.uint64(0xFFFF)).astype(np.uint16)
    return out


def describe(docs: DataFrame, width: int, text: str, key: str) -> DataFrame:
    """key, n_shingles, two halves of the set's fingerprint, sig (binary) of every document."""

    def run(batches):
        for b in (x for whole in batches for x in K.pieces_of(whole, "text")):
            values, offs = shingle_sets(b.column("text"), width)
            n = np.diff(offs)
            s1 = K.per_row_u64(K.mix64(values), offs)
            s2 = K.per_row_u64(K.mix64(values ^ np.uint64(0x5851F42D4C957F2D)), offs)
            sig = np.zeros((len(n), VALUES), np.uint16)
            some = np.flatnonzero(n)
            if len(some):
                sig[some] = signatures(values, np.concatenate([offs[some], offs[-1:]]))
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id"), pa.array(n), pa.array(s1.view(np.int64)), pa.array(s2.view(np.int64)), _binary(sig)],
                ["doc_id", "n_shingles", "s1", "s2", "sig"],
            )

    return docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(
        run, "doc_id long, n_shingles long, s1 long, s2 long, sig binary"
    )


def _binary(rows: np.ndarray) -> pa.Array:
    size = rows.shape[1] * rows.itemsize
    offs = np.arange(len(rows) + 1, dtype=np.int32) * np.int32(size)
    return pa.Array.from_buffers(pa.binary(), len(rows), [None, pa.py_buffer(offs), pa.py_buffer(np.ascontiguousarray(rows).tobytes())])


def _sigs(column) -> np.ndarray:
    data = b"".join(column.to_pylist())
    return np.frombuffer(data, np.uint16).reshape(len(column), VALUES)


def index_keys(sig: np.ndarray, errors: int, chunks=range(CHUNKS)) -> np.ndarray:
    """(rows, keys): for each chunk and each choice of values left out, the others and which they are."""
    out = []
    for c in chunks:
        part = sig[:, c * PER_CHUNK : (c + 1) * PER_CHUNK].astype(np.uint64)
        for m, left in enumerate(combinations(range(PER_CHUNK), PER_CHUNK - errors)):
            k = np.full(len(sig), c * 8 + m, np.uint64)
            for j in left:
                k = (k << np.uint64(BITS)) | part[:, j]
            out.append(k)
    return np.stack(out, 1)


def _key_rows(batches):
    for b in batches:
        for lo in range(0, b.num_rows, 1024):
            part = b.slice(lo, 1024)
            sig = _sigs(part.column("sig"))
            keys = index_keys(sig, ERRORS)
            times = keys.shape[1]
            pick = np.repeat(np.arange(len(sig)), times)
            yield pa.RecordBatch.from_arrays(
                [pa.array(K.mix64(keys).ravel().view(np.int64)), part.column("rep").take(pa.array(pick)), _binary(sig[pick])], ["key", "rep", "sig"]
            )


class Forest:
    """Union by smaller root over 0..n-1."""

    def __init__(self, n: int):
        self.up = list(range(n))

    def find(self, x: int) -> int:
        up = self.up
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    def join(self, a: int, b: int) -> bool:
        a, b = self.find(a), self.find(b)
        if a == b:
            return False
        self.up[max(a, b)] = min(a, b)
        return True

    def labels(self) -> np.ndarray:
        up = np.array(self.up)
        while not np.array_equal(up, up[up]):
            up = up[up]
        return up


def near_pairs(a: np.ndarray, b: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
    """Where rows of a and b differ in at most ``most`` values."""
    same = np.zeros((len(a), len(b)), np.uint8)
    for j in range(VALUES):
        same += a[:, j][:, None] == b[:, j][None, :]
    return np.nonzero(same >= VALUES - most)


def _forest_edges(rep: np.ndarray, sig: np.ndarray) -> list[tuple[int, int]]:
    n = len(rep)
    if n == 2:
        return [(int(rep[0]), int(rep[1]))] if (sig[0] != sig[1]).sum() <= FARTHEST else []
    forest, out = Forest(n), []
    for i in range(0, n, 512):
        for j in range(0, i + 1, 512):
            x, y = near_pairs(sig[i : i + 512], sig[j : j + 512], FARTHEST)
            for p, q in zip((x + i).tolist(), (y + j).tolist(), strict=True):
                if p > q and forest.join(p, q):
                    out.append((int(rep[p]), int(rep[q])))
    return out


def _compare_keys(batches):
    """Forest edges (a, b) of each key; rows of a hot key come out keyed anew (key, a, sig)."""
    names = ["key", "a", "b", "sig"]
    edges: list[tuple[int, int]] = []

    def flush():
        a, b = zip(*edges, strict=True)
        n = len(a)
        edges.clear()
        return pa.RecordBatch.from_arrays([pa.nulls(n, pa.int64()), pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.nulls(n, pa.binary())], names)

    for kind, table in _bounded_runs(batches):
        rep, sig = table.column("rep").to_numpy(), _sigs(table.column("sig"))
        if kind == "hot":
            base = table.column("key").to_numpy().view(np.uint64)
            for lo in range(0, len(rep), 1024):
                part = sig[lo : lo + 1024]
                keys = index_keys(part, SECOND)
                keys = K.mix64(keys ^ K.mix64(base[lo : lo + 1024] + np.uint64(7))[:, None])
                pick = np.repeat(np.arange(len(part)), keys.shape[1])
                yield pa.RecordBatch.from_arrays(
                    [pa.array(keys.ravel().view(np.int64)), pa.array(rep[lo : lo + 1024][pick]), pa.nulls(len(pick), pa.int64()), _binary(part[pick])], names
                )
        else:
            edges += _forest_edges(rep, sig)
            if len(edges) > 50_000:
                yield flush()
    if edges:
        yield flush()


def _bounded_runs(batches):
    """Runs of equal keys of two rows or more; one of over HOT rows comes in parts, as hot."""
    held, n, hot = [], 0, False
    last = None
    for b in batches:
        if not b.num_rows:
            continue
        key = b.column("key").to_numpy()
        cut = [0, *(np.flatnonzero(key[1:] != key[:-1]) + 1).tolist(), len(key)]
        for lo, hi in zip(cut[:-1], cut[1:], strict=True):
            if key[lo] != last:
                if n > 1 and held:
                    yield ("hot" if hot else "run"), pa.Table.from_batches(held)
                held, n, hot, last = [], 0, False, key[lo]
            held.append(b.slice(lo, hi - lo))
            n += hi - lo
            if n > HOT:
                hot = True
                yield "hot", pa.Table.from_batches(held)
                held = []
    if n > 1 and held:
        yield ("hot" if hot else "run"), pa.Table.from_batches(held)


def candidate_edges(classes: DataFrame) -> DataFrame:
    """(a, b): a forest of the pairs within the signature distance, over all index keys."""
    rows = classes.where("n_shingles > 0").select("rep", "sig").mapInArrow(_key_rows, "key long, rep long, sig binary")
    edges = None
    for level in range(CHUNKS):
        dealt = rows.repartition("key").sortWithinPartitions("key")
        found = materialise(dealt.mapInArrow(_compare_keys, "key long, a long, b long, sig binary"), "near")
        got = found.where("b is not null").select("a", "b")
        edges = got if edges is None else edges.unionByName(got)
        rows = found.where("b is null").select("key", F.col("a").alias("rep"), "sig")
        if not rows.head(1):
            break
        if level == 2:  # the same rows stay together whatever is left out: near under every key
            hub = rows.groupBy("key").agg(F.min("rep").alias("hub"))
            edges = edges.unionByName(rows.join(hub, "key").where("rep != hub").select(F.col("rep").alias("a"), F.col("hub").alias("b")))
            break
    return edges.distinct()


def _links(width: int, share: int):
    def run(batches):
        out: list[tuple[int, int]] = []
        for table in K.runs(batches, ["root", "i", "j"]):
            if table.num_rows < 2:
                continue
            table = table.combine_chunks()
            rep, part = table.column("rep").to_numpy(), table.column("part").to_numpy()
            found = link_sets(*exact_sets(table.column("text"), width), share, part)
            out += [(int(rep[x]), int(rep[y])) for x, y in found]
        if out:
            a, b = zip(*out, strict=True)
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    return run


def link_sets(token, offs, share: int, part, step: int = 64) -> list[tuple[int, int]]:
    """Links (100 * intersection >= share * union) that join something not joined yet, between rows of different ``part``; part < 0: of any.

    Tokens are ranked from rare to frequent. Of a set of n only the first n - ceil(share n / 100) + 1 are posted: two
    sets that link share one of those. Candidates that are connected already are left out again after every ``step`` comparisons.
    """
    n = len(offs) - 1
    size = np.diff(offs)
    if n < 2 or not len(token):
        return []
    _, token, times = np.unique(token, return_inverse=True, return_counts=True)
    rank = np.empty(len(times), np.int64)
    rank[np.argsort(times, kind="stable")] = np.arange(len(times))
    own = np.repeat(np.arange(n), size)
    token = rank[token]
    token = token[np.lexsort((token, own))]
    posted = size - -(-share * size // 100) + 1
    head = np.arange(len(token)) - offs[own] < posted[own]
    order = np.argsort(token[head], kind="stable")
    post_row, post_token = own[head][order], token[head][order]
    begin = np.searchsorted(post_token, np.arange(len(times) + 1))
    root = np.arange(n)
    mark = np.zeros(len(times), bool)
    out = []
    for x in range(1, n):
        mine = token[offs[x] : offs[x + 1]]
        lead = mine[: posted[x]]
        if not len(mine):
            continue
        near = post_row[K.spread(begin[lead], begin[lead + 1] - begin[lead])]
        near = near[(near < x) & (root[near] != root[x])]
        if part[x] >= 0:
            near = near[part[near] != part[x]]
        near = np.unique(near)
        near = near[(100 * np.minimum(size[near], size[x]) >= share * np.maximum(size[near], size[x]))]
        if not len(near):
            continue
        mark[mine] = True
        while len(near):
            some, near = near[:step], near[step:]
            cut = np.concatenate([[0], np.cumsum(size[some])])
            both = np.add.reduceat(mark[token[K.spread(offs[some], size[some])]].astype(np.int64), cut[:-1])
            for y in some[100 * both >= share * (size[some] + size[x] - both)].tolist():
                if root[y] != root[x]:
                    root[root == max(root[x], root[y])] = min(root[x], root[y])
                    out.append((x, y))
            near = near[root[near] != root[x]]
        mark[mine] = False
    return out


def _dealt(docs: DataFrame, placed: DataFrame, width: int, share: int) -> DataFrame:
    """Links (a, b) inside the groups (root, i, j) of ``placed`` (node, root, i, j, part)."""
    texts = docs.join(placed, "node").select("root", "i", "j", F.col("node").alias("rep"), "part", "text")
    dealt = texts.repartition("root", "i", "j").sortWithinPartitions("root", "i", "j", "rep")
    return dealt.mapInArrow(_links(width, share), "a long, b long")


def confirm(docs: DataFrame, wide: DataFrame, width: int, share: int, block: int, words: int = 1 << 20) -> DataFrame:
    """Links (a, b), enough for the components of all links. ``docs``: node, text. ``wide``: node, root, n_shingles of every proposed class."""
    whole = F.lit(-1)
    sizes = wide.groupBy("root").agg(F.count(F.lit(1)).alias("n"), F.sum("n_shingles").alias("w"))
    sizes = sizes.select("root", "n", F.greatest(F.ceil(F.col("n") / block), F.ceil(F.col("w") / words)).cast("int").alias("blocks"))
    placed = wide.join(sizes, "root").withColumn("at", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
    # by shuffle: what is placed grows with the input
    links = _dealt(docs, placed.select("node", "root", F.col("at").alias("i"), F.col("at").alias("j"), whole.alias("part")).hint("merge"), width, share)
    large = placed.where("blocks > 1")
    many = large.count()
    if not many:
        return links
    files = files_for(many)
    links = materialise(links, "links")
    # groups so far, in the components that were cut; a class without a link is a group of its own
    rows = materialise(large.repartition(files), "large")
    # the later rounds read the texts of these components alone
    docs = materialise(docs.join(rows.select("node"), "node"), "texts")
    for again in (False, True):
        found = components(links, written=True).select("node", F.col("root").alias("own"))
        grouped = materialise(rows.join(found, "node", "left").withColumn("own", F.coalesce("own", "node")).repartition(files), "grouped")
        if again:
            break
        firsts = grouped.where("node = own")
        several = firsts.groupBy("root").agg(F.count(F.lit(1)).alias("m")).where("m > 1")
        cut = firsts.join(several, "root").withColumn("k", F.pmod(F.xxhash64("node"), F.ceil(F.col("m") / block)).cast("int"))
        links = links.unionByName(materialise(_dealt(docs, cut.select("node", "root", F.col("k").alias("i"), F.col("k").alias("j"), whole.alias("part")), width, share), "links"))
    groups = grouped.groupBy("root", "own").agg(F.count(F.lit(1)).alias("m"), F.sum("n_shingles").alias("w"))
    shape = groups.groupBy("root").agg(F.max(F.struct("m", F.col("own").alias("main"))).alias("top"), F.sum("m").alias("all"), F.sum("w").alias("all_w"), F.count(F.lit(1)).alias("groups"))
    shape = materialise(
        shape.where("groups > 1").select(
            "root", F.col("top.main").alias("main"), F.greatest(F.ceil(F.col("all") / block), F.ceil(F.col("all_w") / words)).cast("int").alias("rows"),
            F.greatest(F.ceil((F.col("all") - F.col("top.m")) / block), F.lit(1)).cast("int").alias("others"),
        ).repartition(files),
        "shape",
    )
    if not shape.head(1):
        return links
    left = grouped.join(shape, "root").withColumns({"at": F.pmod(F.xxhash64("node"), F.col("rows")).cast("int"), "to": F.pmod(F.xxhash64("node", F.lit(1)), F.col("others")).cast("int")})
    span = lambda n: F.sequence(F.lit(0), F.col(n) - 1)
    every = left.select("node", "root", "own", F.col("at").alias("i"), F.explode(span("others")).alias("j"))
    few = left.where("own != main").select("node", "root", "own", F.explode(span("rows")).alias("i"), F.col("to").alias("j"))
    pairs = every.unionByName(few).distinct().select("node", "root", "i", "j", F.col("own").alias("part"))
    return links.unionByName(_dealt(docs, pairs, width, share))


def near_duplicates(docs: DataFrame, width: int = 5, share: int = 80, text: str = "text", key: str = "doc_id") -> DataFrame:
    """doc_id, n_shingles, component_id, kept of every document."""
    described = materialise(describe(docs, width, text, key), "shingles")
    classes = described.where("n_shingles > 0 and doc_id is not null").groupBy("s1", "s2", "n_shingles").agg(F.min("doc_id").alias("rep"), F.min("sig").alias("sig"))
    classes = materialise(classes, "classes")
    wide = components(candidate_edges(classes), written=True)
    wide = materialise(wide.join(classes.select(F.col("rep").alias("node"), "n_shingles"), "node").repartition(files_for(wide.count())), "groups")
    texts = docs.select(F.col(key).cast("long").alias("node"), F.col(text).alias("text"))
    found = components(confirm(texts, wide, width, share, BLOCK))
    joined = (
        described.join(classes.select("s1", "s2", "n_shingles", "rep"), ["s1", "s2", "n_shingles"], "left")
        .withColumn("rep", F.when(F.col("doc_id").isNotNull(), F.col("rep")))
        .join(found.withColumnRenamed("node", "rep"), "rep", "left")
        .withColumn("component_id", F.coalesce("root", "rep", "doc_id"))
    )
    return joined.select("doc_id", "n_shingles", "component_id", (F.col("doc_id").eqNullSafe(F.col("component_id"))).alias("kept"))


def keep_one(docs: DataFrame, width: int = 5, share: int = 80, text: str = "text", key: str = "doc_id") -> DataFrame:
    """``docs`` with one row of each group of near-duplicates: the one of the smallest ``key``.

    Rows alike in key and text are one document, of which one row stays. Rows that have no key, or share it but not the text, are
    documents of their own, told apart by a row number, and come after all others: no text is lost to another one
    of the same key, and copies without a key go like any others.
    """
    of_text = F.xxhash64(F.col(text))
    odd = docs.groupBy(F.col(key).alias("__odd")).agg((F.min(of_text) != F.max(of_text)).alias("several")).where("several or __odd is null").select("__odd")
    if odd.head(1):
        odd = materialise(odd, "odd")
        shared = docs[key].eqNullSafe(F.col("__odd"))
        marked = docs.join(odd, shared, "left_semi").withColumn("__row", F.lit(2**62) + F.monotonically_increasing_id())
        keyed = docs.join(odd, shared, "left_anti").withColumn("__row", F.col(key).cast("long")).unionByName(materialise(marked, "marked"))
    else:
        keyed = docs.withColumn("__row", F.col(key).cast("long"))
    kept = near_duplicates(keyed, width, share, text, "__row").where("kept").select(F.col("doc_id").alias("__row"))
    return keyed.join(kept.hint("merge"), "__row", "left_semi").dropDuplicates(["__row"]).select(*[F.col(f"`{c}`") for c in docs.columns])


def neardup_report(docs: DataFrame) -> DataFrame:
    """Four-word shingles and 80 of 100, as the contract of op10 fixes."""
    return near_duplicates(docs, width=4, share=80)


#: Classes of equal sets; pairs that share one of their rarest fifth of shingles, as all links do, are compared; components by passing on the smallest id.
NEARDUP_SQL = r"""
WITH RECURSIVE words AS (
  SELECT row_number() OVER () AS id, doc_id, coalesce(regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+'), []) AS w FROM documents),
runs AS (
  SELECT id, len(w) AS m, t, concat_ws(' ', t, lead(t) OVER p, lead(t, 2) OVER p, lead(t, 3) OVER p) AS s, lead(t, 3) OVER p AS last, row_number() OVER p AS i
  FROM (SELECT id, w, unnest(w) AS t, generate_subscripts(w, 1) AS j FROM words) WINDOW p AS (PARTITION BY id ORDER BY j)),
sets AS MATERIALIZED (
  SELECT doc_id, coalesce(s, []) AS s FROM words LEFT JOIN (
    SELECT id, list_sort(list(DISTINCT s)) AS s FROM runs WHERE last IS NOT NULL OR (m < 4 AND i = 1) GROUP BY id) USING (id)),
classes AS MATERIALIZED (SELECT s, len(s) AS n, min(doc_id) AS rep FROM sets WHERE len(s) > 0 AND doc_id IS NOT NULL GROUP BY s),
lists AS (SELECT rep, n, unnest(s) AS t FROM classes),
often AS (SELECT t, count(*) AS f FROM lists GROUP BY t),
rare AS (SELECT rep, n, t FROM lists JOIN often USING (t) QUALIFY row_number() OVER (PARTITION BY rep ORDER BY f, t) <= n // 5 + 1),
meet AS (SELECT DISTINCT x.rep AS a, y.rep AS b FROM rare x JOIN rare y ON x.t = y.t AND x.rep < y.rep WHERE 100 * least(x.n, y.n) >= 80 * greatest(x.n, y.n)),
shared AS (SELECT a, b, x.n AS na, y.n AS nb, len(list_intersect(x.s, y.s)) AS k FROM meet JOIN classes x ON x.rep = a JOIN classes y ON y.rep = b),
near AS (SELECT a, b FROM shared WHERE 100 * k >= 80 * (na + nb - k)),
links AS MATERIALIZED (SELECT a, b FROM near UNION ALL SELECT b, a FROM near),
reach(node, root) AS (SELECT rep, rep FROM classes UNION SELECT l.b, r.root FROM reach r JOIN links l ON l.a = r.node WHERE l.b > r.root),
roots AS (SELECT node, min(root) AS root FROM reach GROUP BY node)
SELECT d.doc_id, len(d.s) AS n_shingles, coalesce(r.root, d.doc_id) AS component_id, d.doc_id IS NOT DISTINCT FROM coalesce(r.root, d.doc_id) AS kept
FROM sets d LEFT JOIN classes c ON c.s = d.s AND d.doc_id IS NOT NULL LEFT JOIN roots r ON r.node = c.rep"""
