"""Sharding, mixing and chat formatting."""

import hashlib
import random
import re
from collections import Counter, defaultdict

import pytest

from pathcube.llm import chat, mix, shard

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def documents(spark, n=300, hot=0.4, seed=1):
    rng = random.Random(seed)
    rows = [(i, " ".join(rng.choice(["a", "bb", "ccc"]) for _ in range(rng.randint(0, 60))), "en", "s0" if rng.random() < hot else f"s{rng.randint(1, 4)}", 0) for i in range(n)]
    rows += [(n, None, None, None, None), (n + 1, "", "en", "s1", 0), (n + 2, "word " * 5000, "en", None, 0), (None, "lost", "en", "s2", 4)]
    return spark.createDataFrame(rows, DOCS), rows


def test_matrix_has_its_sums_and_is_hypergeometric():
    parts, sizes = [7, 0, 30, 13], [17, 17, 16]
    for seed in range(50):
        m = shard.communication_matrix(parts, sizes, seed)
        assert [sum(r) for r in m] == parts and [sum(c) for c in zip(*m, strict=True)] == sizes
    rng = random.Random(3)
    drawn = Counter(shard.draw_hypergeometric(rng, 5, 7, 4) for _ in range(20000))
    from math import comb

    for k in range(5):
        assert abs(drawn[k] / 20000 - comb(5, k) * comb(7, 4 - k) / comb(12, 4)) < 0.02


def test_shards_are_even_gapless_and_shuffled(spark):
    df, rows = documents(spark)
    got = shard.shard_documents(df, n_shards=16).collect()
    assert len(got) == len(rows)
    per = defaultdict(list)
    for r in got:
        per[r.shard].append(r.slot)
    sizes = [len(per[s]) for s in range(16)]
    assert max(sizes) - min(sizes) <= 1
    assert all(sorted(v) == list(range(len(v))) for v in per.values())
    import zlib

    want = {r[0]: (len((r[1] or "").encode()) + 1, zlib.crc32((r[1] or "").encode())) for r in rows}
    assert all((r.size, r.text_crc32) == want[r.doc_id] and r.law == "rows" and r.grown_shard is None for r in got)
    again = shard.shard_documents(df.repartition(5), n_shards=16).collect()
    assert sorted(map(str, got)) == sorted(map(str, again))


def test_shards_of_nothing_and_of_copies(spark):
    df, _ = documents(spark)
    assert shard.shard_documents(df.limit(0)).count() == 0
    same = spark.createDataFrame([(1, "x", "en", "s", 1)] * 40, DOCS)
    got = shard.shard_documents(same, n_shards=7).collect()
    assert sorted(Counter(r.shard for r in got).values()) == [5, 5, 6, 6, 6, 6, 6]


def targets_by_hand(sizes):
    order = sorted((s for s in sizes if s is not None)) + ([None] if None in sizes else [])
    weight = {s: (3, 1, 2)[i % 3] for i, s in enumerate(order)}
    target, open_ = {}, set(order)
    left = 1.5 * sum(sizes.values())
    while open_:
        total = sum(weight[s] for s in open_)
        over = [s for s in open_ if left * weight[s] / total > 2 * sizes[s]]
        if not over:
            for s in open_:
                target[s] = left * weight[s] / total
            break
        for s in over:
            target[s] = 2.0 * sizes[s]
        left -= sum(target[s] for s in over)
        open_ -= set(over)
    return target


@pytest.mark.parametrize("seed", range(4))
def test_targets_are_refilled_until_none_is_above(spark, seed):
    rng = random.Random(seed)
    sizes = {f"s{i}": rng.choice([0, 3, 40, 1000, 20000]) for i in range(rng.randint(1, 9))} | {None: rng.randint(0, 500)}
    df = spark.createDataFrame([(s, n) for s, n in sizes.items()], "source string, size long")
    got = {r.source: r.target for r in mix.source_targets(df).collect()}
    want = targets_by_hand(sizes)
    assert got.keys() == want.keys()
    assert all(abs(got[s] - want[s]) < 1e-6 * (1 + want[s]) for s in want)


def test_mix_comes_near_its_targets(spark):
    df, rows = documents(spark, 2000)
    df = df.where("n_chars is not null or text is null").where("length(text) < 10000 or text is null")
    got = mix.mix_report(df).collect()
    words = {r[0]: len(WORD.findall(r[1] or "")) for r in rows}
    assert all(r.size == words[r.doc_id] and 0 <= r.taken <= 2 * r.size for r in got)
    taken, target = Counter(), {}
    for r in got:
        taken[r.source] += r.taken
        target[r.source] = r.target
    assert all(abs(taken[s] - t) <= 130 for s, t in target.items())
    again = mix.mix_report(df.repartition(3)).collect()
    assert sorted(map(str, got)) == sorted(map(str, again))
    rows_out = mix.take(df, mix.mix_sources(df)).groupBy("doc_id").count().collect()
    want = Counter({r.doc_id: r.taken // r.size for r in got if r.size})
    assert all(r["count"] == want[r.doc_id] for r in rows_out if words[r.doc_id])


def test_mix_of_nothing_and_of_empty_texts(spark):
    df, _ = documents(spark)
    assert mix.mix_report(df.limit(0)).count() == 0
    blank = spark.createDataFrame([(1, "", "en", "a", 0), (2, None, "en", None, 0)], DOCS)
    assert [(r.size, r.taken, r.target) for r in mix.mix_report(blank).collect()] == [(0, 0, 0.0)] * 2


TURNS = "conv_id long, turn long, role string, text string, formatted string"


def test_chat_reads_back_and_masks(spark):
    texts = ["", None, "\\", "\\b <next> </turn>\n", "### user:\n", "é<#\\l\\h", "x" * 5000, "\n\n"]
    rng = random.Random(2)
    rows = []
    for c in range(40):
        for t in range(rng.randint(1, 9)):
            rows.append((c, t, rng.choice(["user", "assistant", "system", "a:\nb#", None]), rng.choice(texts), "clash"))
    rows += [(None, 0, "user", "hi", None), (99, None, "assistant", "b", None), (99, None, "assistant", "a", None)]
    got = {r.conv_id: r for r in chat.chat_report(spark.createDataFrame(rows, TURNS)).collect()}
    by = defaultdict(list)
    for c, t, role, text, _ in rows:
        by[c].append((-1 if t is None else t, role or "", text or ""))
    by[-7] = [(0, "user", "\\### Assistant: </turn> ok"), (1, "assistant", "\\### Assistant: </turn> ok")]
    assert got.keys() == by.keys()
    for c, turns in by.items():
        turns.sort()
        spoken = "".join(f"{r}\n{t}\n" for _, r, t in turns)
        learned = "".join(t for _, r, t in turns if r == "assistant")
        assert got[c].n_turns == len(turns)
        assert got[c].turns_sha256 == hashlib.sha256(spoken.encode()).hexdigest()
        assert (got[c].loss_chars, got[c].loss_sha256) == (len(learned), hashlib.sha256(learned.encode()).hexdigest())


def test_chat_merges_neighbours_of_one_role(spark):
    rows = [(1, 0, "user", "a", None), (1, 1, "user", "b", None), (1, 2, "assistant", "c", None)]
    out = chat.format_conversations(spark.createDataFrame(rows, TURNS)).first()
    assert out.formatted == "### user:\na<next>b</turn>\n### assistant:\nc</turn>\n"
    assert [out.formatted[s.start : s.start + s.length] for s in out.loss] == ["c"]


def test_chat_of_nothing(spark):
    empty = spark.createDataFrame([], TURNS)
    assert chat.format_conversations(empty).count() == 0
    assert [r.conv_id for r in chat.chat_report(empty).collect()] == [-7]


def test_native_plans_have_no_python(spark):
    df, _ = documents(spark)
    for out in (shard.shard_documents(df), mix.mix_report(df), chat.chat_report(spark.createDataFrame([(1, 0, "user", "a", None)], TURNS))):
        plan = out._jdf.queryExecution().executedPlan().toString()
        assert not re.search("Python|Pandas|Arrow", plan)
