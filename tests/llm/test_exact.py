"""Results never rest on a hash alone: texts made to collide, hashes cut to a few bits, rows that share or lack an id."""

import hashlib
import random

import numpy as np
import pyarrow as pa
import pytest

from pathcube.llm import chat, neardup, pieces, quality, secrets, shard, substrings, textkit
from tests.llm.test_text import components_by_hand, counts_by_hand, repeats_by_hand


def alternating(n):
    """The string over a and b that collides with its complement under every polynomial hash modulo a power of two."""
    t = "a"
    while len(t) < n:
        t += t.translate(str.maketrans("ab", "ba"))
    return t[:n], t[:n].translate(str.maketrans("ab", "ba"))


@pytest.fixture(scope="module")
def twins():
    return [x for n in (1024, 2048, 4096) for x in alternating(n)]


def library():
    from pathcube import _tokenizer_assets
    import sentencepiece

    return sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path("piece_bpe_32k.model"))


def test_colliding_words(spark, twins):
    df = spark.createDataFrame([(i, t, "en", "s") for i, t in enumerate(twins)], "doc_id long, text string, lang string, source string")
    near = {r.doc_id: r.component_id for r in neardup.neardup_report(df).collect()}
    assert near == {i: i for i in range(len(twins))}
    model = library()
    for r in pieces.pieces_report(df).collect():
        assert r.round_trip and list(r.ids) == model.encode(twins[r.doc_id])


def test_colliding_lines_and_windows():
    a, b = alternating(2048)
    texts = [f"{a} x\n{b} x\n{a} x", f"{a}\n{b}", " ".join([a] * 9 + [b] * 9), " ".join([a, b] * 20)]
    got = quality.count_texts(pa.array(texts))
    for i, t in enumerate(texts):
        assert tuple(int(got[k][i]) for k in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")) == counts_by_hand(t)


def few_bits(monkeypatch, bits):
    whole = textkit.range_hash
    monkeypatch.setattr(textkit, "range_hash", lambda *a, **k: whole(*a, **k) & np.uint64((1 << bits) - 1))


def test_hashes_of_few_bits(monkeypatch):
    rng = random.Random(5)
    texts = ["\n".join(" ".join(rng.choice("abcdefgh") * rng.randint(1, 3) for _ in range(rng.randint(1, 9))) for _ in range(rng.randint(1, 20))) for _ in range(30)]
    few_bits(monkeypatch, 3)
    got = quality.count_texts(pa.array(texts))
    for i, t in enumerate(texts):
        assert tuple(int(got[k][i]) for k in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")) == counts_by_hand(t)
    v, model = pieces.Vocabulary(), library()
    flat, offs, ok = pieces.encode_checked(pa.array(texts), v)
    assert ok.all() and all(flat[offs[i] : offs[i + 1]].tolist() == model.encode(t) for i, t in enumerate(texts))
    token, offs = neardup.exact_sets(pa.array(texts), 4)
    want = [{tuple(w[k : k + 4]) for k in range(max(1, len(w) - 3))} for w in (t.split() for t in texts)]
    for i in range(len(texts)):
        for j in range(i):
            assert len(set(token[offs[i] : offs[i + 1]]) & set(token[offs[j] : offs[j + 1]])) == len(want[i] & want[j])


def strings_here(rows, part=substrings.PART):
    """The operator's steps in this process, as Spark would run them in one task."""
    doc = [substrings.NO_ID if r[0] is None else r[0] for r in rows]
    tag = [int.from_bytes(hashlib.sha256((r[1] or "").encode()).digest()[:7]) for r in rows]
    slim = pa.RecordBatch.from_arrays([pa.array(doc, pa.int64()), pa.array(tag, pa.int64()), pa.array([r[1] for r in rows], pa.string())], ["doc", "tag", "text"])
    table = lambda batches: pa.Table.from_batches(list(batches))
    emitted = table(substrings._emit_blocks([slim])).sort_by([(c, "ascending") for c in substrings.BLOCK])
    sifted = table(substrings._sift(emitted.to_batches(max_chunksize=50), part)).to_pylist()
    split = {r["anchor"] for r in sifted if not r["whole"] and r["part"] > 0}
    gone, lead = {}, {}
    for r in sifted:
        at = (r["doc"], r["tag"])
        if r["whole"]:
            gone.setdefault(at, []).append(r["pack"])
        else:
            lead.setdefault(at, []).append((r["pack"], r["part"] if r["anchor"] in split else -1))
    texts = table(substrings._squeeze([slim]))
    keys = list(zip(texts["doc"].to_pylist(), texts["tag"].to_pylist(), strict=True))
    lists = lambda k: pa.array([[x[k] for x in lead.get(at, [])] for at in keys], pa.list_(pa.int64()))
    batch = texts.append_column("packs", lists(0)).append_column("parts", lists(1)).combine_chunks().to_batches()[0]
    contexts = list(substrings._contexts([batch]))
    if contexts:
        firsts = {}
        for r in table(substrings._resolve(table(contexts).sort_by("key").to_batches(max_chunksize=30), 100)).to_pylist():
            w = (r["doc"], r["tag"], r["pack"])
            if r["d1"] is None:
                gone.setdefault(w[:2], []).append(w[2])
            else:
                firsts.setdefault((r["d1"], r["d2"]), set()).add(w)
        for same in firsts.values():
            for w in sorted(same)[1:]:
                gone.setdefault(w[:2], []).append(w[2])
    batch = texts.append_column("packs", pa.array([gone.get(at, []) for at in keys], pa.list_(pa.int64()))).combine_chunks().to_batches()[0]
    return table(substrings._cut_out([batch])).to_pylist(), len(split)


def shared_passages(seed=7):
    rng = random.Random(seed)
    noise = lambda k: "".join(rng.choice("abcdefghij ") for _ in range(k))
    p = noise(170)
    return [(i, noise(rng.randint(0, 60)) + p[rng.randint(0, 9) : 100 + i % 60] + noise(rng.randint(0, 60))) for i in range(60)] + [(60 + i, p) for i in range(5)]


@pytest.mark.parametrize(("bits", "part"), [(64, 8192), (6, 8192), (64, 3), (6, 5)])
def test_strings_with_few_bits_and_cut_anchors(monkeypatch, bits, part):
    rows = shared_passages()
    if bits < 64:
        few_bits(monkeypatch, bits)
    got, split = strings_here(rows, part)
    assert split or part == 8192
    want = repeats_by_hand(rows)
    for r in got:
        assert (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) == want[r["doc"]][:4]


def test_cut_anchors_on_the_cluster(spark):
    rows = shared_passages(9)
    got = substrings.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string").repartition(4), part=4).collect()
    want = repeats_by_hand(rows)
    assert len(got) == len(rows) and all((r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) == want[r.doc_id][:4] for r in got)


def test_strings_of_rows_that_share_or_lack_an_id(spark):
    rng = random.Random(2)
    noise = lambda k: "".join(rng.choice("abcdefgh ") for _ in range(k))
    start = noise(152)
    rows = [(None, start + noise(30 + i)) for i in range(4)] + [(5, start + noise(40)), (5, start + noise(41)), (7, start), (7, start)]
    got = substrings.substring_report(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert len(got) == 8
    removed = sorted((r.n_removed >= 152, r.doc_id is None) for r in got)
    # one of the rows without an id is the first; of all others the whole beginning goes
    assert removed == sorted([(False, True)] + [(True, True)] * 3 + [(True, False)] * 4)


def test_pipeline_keeps_texts_that_share_an_id(spark):
    a, b = " ".join(f"a{i}" for i in range(40)), " ".join(f"b{i}" for i in range(40))
    rows = [(1, a, 1), (1, b, 2), (2, a, 3), (None, b, 4), (None, b + " c", 5), (None, "q r s t u v w", 6), (9, None, 7), (9, None, 8)]
    df = spark.createDataFrame(rows, "doc_id long, text string, __row2 int")
    kept = neardup.keep_one(df)
    assert kept.columns == df.columns
    got = kept.collect()
    texts = [r.text for r in got]
    assert texts.count(a) == 1 and sum(t is not None and t.startswith("b0") for t in texts) == 1 and "q r s t u v w" in texts and texts.count(None) == 1


def test_groups_far_above_a_block(spark, monkeypatch):
    """Two families of near copies and a bridge between blocks, in blocks of 8."""
    rng = random.Random(12)
    rows = []
    for f in range(3):
        base = [f"f{f}w{i}" for i in range(50)]
        for i in range(70):
            w = list(base)
            for _ in range(rng.randint(0, 2)):
                w[rng.randrange(50)] = f"x{rng.randint(0, 500)}"
            rows.append((len(rows), " ".join(w)))
    mixed = [f"f0w{i}" for i in range(30)] + [f"f1w{i}" for i in range(20)]
    rows += [(len(rows) + i, " ".join(mixed[: 50 - i])) for i in range(5)]
    monkeypatch.setattr(neardup, "BLOCK", 8)
    monkeypatch.setattr(neardup, "FARTHEST", 32)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in neardup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), 4).collect()}
    assert got == components_by_hand(rows, 4, 80)


def test_long_runs_and_many_spans():
    v = secrets.vocabulary_at()
    rng = random.Random(4)
    key = "".join(rng.choice("ABCDEFGHJKLMNPQRSTUVWXYZabcdefghjkmnpqrstuvwxyz23456789") for _ in range(100_000))
    assert secrets.scan(key, v)[1] == [(0, 3, 100_000)]
    glued = key[:30] + "0123456789abcdef01234567"
    assert (0, 3, 30) in secrets.scan(glued, v)[1]
    many = " ".join("%024x" % rng.getrandbits(96) for _ in range(20_000))
    base, spans = secrets.scan(many, v)
    assert len(base) == 20_000 and spans == base


def test_taken_parts_are_walked_once():
    rng = random.Random(6)
    for _ in range(300):
        runs, at = [], 0
        for _ in range(rng.randint(0, 6)):
            at += rng.randint(1, 30)
            runs.append((at, at := at + rng.randint(20, 90)))
        taken, at = [], 0
        while at < 400 and rng.random() < 0.9:
            at += rng.randint(1, 60)
            taken.append((at, at := at + rng.randint(1, 60)))
        want = []
        for a, z in runs:
            free = [not any(s <= i < e for s, e in taken) for i in range(a, z)]
            i = 0
            while i < len(free):
                j = i
                while j < len(free) and free[j]:
                    j += 1
                if j - i >= secrets.SHORTEST:
                    want.append((a + i, a + j))
                i = j + 1
        assert list(secrets._free(runs, taken)) == want


def test_loss_spans_cut_out_assistant_texts(spark):
    rows = [(1, 0, "user", "a<b"), (1, 1, "assistant", "x\\y # 🙂"), (1, 2, "assistant", ""), (1, 3, "system", "s"), (1, 4, "assistant", "z"), (2, 0, None, None)]
    out = chat.format_conversations(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"))
    got = {r.conv_id: r for r in out.select("*", chat.learned_text(out.formatted, out.loss).alias("learned")).collect()}
    assert got[1].learned == "x\\y # 🙂z" and got[2].learned == ""
    cut = [got[1].formatted[s.start : s.start + s.length] for s in got[1].loss]
    assert len(cut) == 3 and cut[2] == "z"


def test_draws_are_exact_at_every_size():
    from math import comb

    for x, g, b, n in ((3, 10, 20, 7), (50, 400, 700, 130), (0, 5, 9, 3), (7, 7, 9, 10), (12, 900, 17, 25)):
        want = comb(g, x) * comb(b, n - x) / comb(g + b, n)
        assert abs(shard.hypergeometric(x, g, b, n) / want - 1) < 1e-12


def test_shards_with_many_parts(spark):
    docs = spark.range(3000).selectExpr("id as doc_id", "concat('t', id) as text")
    out = shard.shard_uniformly(docs, [docs.doc_id], 16, rows=4).groupBy("shard").agg({"slot": "max", "doc_id": "count"}).collect()
    assert sorted(r["count(doc_id)"] for r in out) == [187] * 8 + [188] * 8 and all(r["max(slot)"] == r["count(doc_id)"] - 1 for r in out)


CLASH = "doc_id long, text string, lang string, source string, shard string, slot int, kept string, distance string, size string, target string, copies int, score string, rank string, spans string, __key string"


def test_extra_columns_with_clashing_names(spark):
    rows = [(i, f"word{i} " * 30 if i % 5 else None, "en", "s", *["x", 1, "x", "x", "x", "x", 1, "x", "x", "x", "x"]) for i in range(40)]
    df = spark.createDataFrame(rows, CLASH)
    from pathcube.llm import mix, ordinal

    lab = spark.createDataFrame([(1, 1, 0)], "doc_id long, quality int, toxic int")
    for f in (shard.shard_documents, mix.mix_report, secrets.scan_documents, pieces.pieces_report, quality.quality_report, neardup.neardup_report, substrings.substring_report):
        assert f(df).count() == 40, f
    assert ordinal.classify(df, ordinal.train(df, lab)).count() == 40
