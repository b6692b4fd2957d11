"""Secret scans: rules of fixed shape, then a token-efficiency test.

The base rules find assignments, access keys and hexadecimal runs. The method's own part looks at
every run of key characters with letters, without the base spans and UUIDs inside it: natural words need
few tokens of a public byte-pair vocabulary, random strings need many, so a part of 20 characters or more with under
``efficiency`` characters per token is reported. Known digests (hexadecimal of usual digest lengths), UUIDs
and plain identifiers (words of under 20 letters joined by _ or -, with short numbers) are left out.

A null text is empty and has no spans; a text is read whole, however long. Equal rows get equal
results. An empty table gives an empty result.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections import OrderedDict

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathcube.llm import textkit as K

#: Fixed by the scan's contract.
ASSIGN = re.compile(r"""(?ai:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")
KINDS = ["assign", "access", "hex", "random"]

SHORTEST = 20
RUN = re.compile(r"[A-Za-z0-9+/_=-]{20,}")
LONGEST = 512
LETTERS, DIGITS = re.compile(r"[A-Za-z]"), re.compile(r"[0-9]")
WORD = re.compile(r"[A-Za-z]{20,}")
UUID = re.compile(r"(?i)[0-9a-f]{8}(-[0-9a-f]{4}){3}-[0-9a-f]{12}")
DIGEST = re.compile(r"(?i)(?:[0-9a-f]{32}|[0-9a-f]{40}|[0-9a-f]{56}|[0-9a-f]{64}|[0-9a-f]{96}|[0-9a-f]{128})")
NAME = re.compile(r"(?:[A-Za-z]*[0-9]{0,4}[_/+=-])*[A-Za-z]*[0-9]{0,4}")
EFFICIENCY = 2.2


class Vocabulary:
    """Tokens per string under a tiktoken vocabulary file; the last strings are remembered."""

    def __init__(self, path: str | None = None, remembered: int = 20_000):
        from pathcube import _tokenizer_assets
        import tiktoken

        path = path or _tokenizer_assets.path("byte_bpe_50k.tiktoken")
        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}
        self.encoding = tiktoken.Encoding("scan", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.known: OrderedDict[str, int] = OrderedDict()
        self.remembered = remembered

    def tokens(self, s: str) -> int:
        n = self.known.get(s)
        if n is None:
            n = self.known[s] = len(self.encoding.encode_ordinary(s))
            if len(self.known) > self.remembered:
                self.known.popitem(last=False)
        return n


_loaded: dict[str | None, Vocabulary] = {}


def vocabulary_at(path: str | None = None) -> Vocabulary:
    """One vocabulary a worker, whatever tasks it runs."""
    if path not in _loaded:
        _loaded[path] = Vocabulary(path)
    return _loaded[path]


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind, end) of the fixed rules; a match that is too short uses up its characters."""
    out = []
    for m in ASSIGN.finditer(text):
        if m.end(2) - m.start(2) >= 6:
            out.append((m.start(), 0, m.end()))
    if "AKIA" in text:
        out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    out += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return out


def _free(runs, taken: list[tuple[int, int]]):
    """What ``taken`` (sorted) leaves of each of ``runs`` (start, end; ascending), in parts of ``SHORTEST`` or more; both are walked once."""
    k = 0
    for start, end in runs:
        while k < len(taken) and taken[k][0] < end:
            a, b = taken[k]
            if a - start >= SHORTEST:
                yield start, a
            start = max(start, b)
            if b > end:  # it may reach into the next run
                break
            k += 1
        if end - start >= SHORTEST:
            yield start, end


def random_spans(text: str, base: list[tuple[int, int, int]], vocabulary: Vocabulary, efficiency: float = EFFICIENCY):
    taken: list[tuple[int, int]] = []
    for a, b in sorted([*((a, b) for a, _, b in base), *(m.span() for m in UUID.finditer(text))]):
        if taken and a <= taken[-1][1]:
            taken[-1] = (taken[-1][0], max(b, taken[-1][1]))
        else:
            taken.append((a, b))
    for lo, hi in _free((m.span() for m in RUN.finditer(text)), taken):
        s = text[lo:hi]
        if not LETTERS.search(s) or DIGEST.fullmatch(s):
            continue
        if DIGITS.search(s) and NAME.fullmatch(s) and not WORD.search(s):
            continue
        # long parts are cut evenly: the vocabulary's merges take long on one long string
        n, begin = -(-len(s) // LONGEST), None
        for i in range(n):
            a, b = i * len(s) // n, (i + 1) * len(s) // n
            poor = b - a < efficiency * vocabulary.tokens(s[a:b])
            if poor and begin is None:
                begin = a
            if begin is not None and (not poor or i == n - 1):
                yield lo + begin, 3, lo + (b if poor else a)
                begin = None


def scan(text: str | None, vocabulary: Vocabulary, efficiency: float = EFFICIENCY) -> tuple[list, list]:
    """Base spans and all spans, each sorted by start, then kind."""
    text = text or ""
    base = sorted(base_spans(text))
    return base, sorted([*base, *random_spans(text, base, vocabulary, efficiency)])


def _joined(spans) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


def scan_documents(docs: DataFrame, text: str = "text", vocabulary: str | None = None, efficiency: float = EFFICIENCY) -> DataFrame:
    """doc_id, counts and digest of the base spans, and all spans as one string of kind:start:end, base first in ``kind`` order at equal starts."""

    def run(batches):
        v = vocabulary_at(vocabulary)
        for b in (x for whole in batches for x in K.pieces_of(whole, "text")):
            counts, digests, spans = [[], [], []], [], []
            for t in b.column("text").to_pylist():
                base, found = scan(t, v, efficiency)
                for k in range(3):
                    counts[k].append(sum(1 for x in base if x[1] == k))
                digests.append(hashlib.sha256(_joined(base).encode()).hexdigest())
                spans.append(_joined(found))
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id"), *[pa.array(c, pa.int64()) for c in counts], pa.array(digests, pa.string()), pa.array(spans, pa.string())],
                ["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"],
            )

    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(text).alias("text"))
    return slim.mapInArrow(run, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")


def redact(docs: DataFrame, text: str = "text", mark: str = "[secret]", vocabulary: str | None = None, efficiency: float = EFFICIENCY) -> DataFrame:
    """``docs`` with every span of ``text`` replaced by ``mark``; overlapping spans become one."""
    schema = docs.schema

    def clean(t, v):
        if not t:
            return t
        found = scan(t, v, efficiency)[1]
        if not found:
            return t
        out, at = [], 0
        for a, _, b in found:
            if a >= at:
                out += [t[at:a], mark]
            at = max(at, b)
        return "".join([*out, t[at:]])

    def run(batches):
        v = vocabulary_at(vocabulary)
        for b in (x for whole in batches for x in K.pieces_of(whole, text)):
            i = b.schema.get_field_index(text)
            new = pa.array([clean(t, v) for t in b.column(i).to_pylist()], b.schema.field(i).type)
            yield b.set_column(i, b.schema.field(i), new)

    return docs.mapInArrow(run, schema)
