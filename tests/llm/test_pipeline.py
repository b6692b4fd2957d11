"""The pipeline, stage by stage, against brute force on its own inputs."""

import random
import re
from collections import Counter

import corpus_pipeline as C
from pathcube.llm.store import materialise

from tests.llm.test_text import components_by_hand, counts_by_hand, secrets_by_hand

DOCS = "doc_id long, text string, lang string, source string, n_chars long, n_words long, l string, distance double"


def folder(spark, tmp_path):
    rng = random.Random(11)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 7)))
    rows = [(i, " ".join(word() for _ in range(rng.randint(40, 90))), "en", f"s{i % 3}" if i % 7 else None) for i in range(300)]
    rows += [(300 + i, rows[i][1] + " tail", "en", "s0") for i in range(30)]
    rows += [(400, "short text", "en", "s0"), (401, None, "en", None), (402, "", None, "s1"), (403, rows[5][1] + " password=abc12345", "en", "s2")]
    rows += [(404, " ".join(word() for _ in range(50)) + " token: zX9qLm2Vt7Rk4Wp8", "en", "s1"), rows[3]]
    full = [(*r, len(r[1] or ""), 1, "z", 0.5) for r in rows]
    spark.createDataFrame(full, DOCS).write.parquet(f"{tmp_path}/documents.parquet")
    return str(tmp_path)


def test_stages_do_what_they_say(spark, tmp_path):
    d = folder(spark, tmp_path)
    docs = spark.read.parquet(f"{d}/documents.parquet")
    columns = docs.columns
    at = []
    for name, stage in C.STAGES:
        docs = materialise(stage(spark, docs, d), name)
        at.append(docs)
        if name != "encoding":
            assert docs.columns == columns
    quality, near, scanned, mixed, encoded = at
    kept = {r.doc_id for r in quality.collect()}
    raw = spark.read.parquet(f"{d}/documents.parquet").collect()
    for r in raw:
        c = counts_by_hand(r.text)
        if c[0] < 20 or 100 * c[4] > 30 * c[0]:
            assert r.doc_id not in kept
    assert len(kept) >= 330
    want = components_by_hand([(r.doc_id, r.text) for r in quality.collect()], 5, 80)
    assert sorted(r.doc_id for r in near.collect()) == sorted({v[1] for v in want.values()})
    before = {r.doc_id: r.text for r in near.collect()}
    for r in scanned.collect():
        assert not secrets_by_hand(r.text) and r.n_chars == len(r.text)
        if not secrets_by_hand(before[r.doc_id]):
            assert r.text == before[r.doc_id]
    many = Counter(r.doc_id for r in mixed.collect())
    assert max(many.values()) <= 2 and set(many) <= set(before)
    words = {r.doc_id: len(re.findall(r"[^\x20\x09-\x0D]+", r.text)) for r in scanned.collect()}
    assert abs(sum(words[i] * n for i, n in many.items()) - 1.5 * sum(words.values())) < 200
    assert encoded.count() == mixed.count() and encoded.where("not round_trip").count() == 0
    assert C.run(spark, d).count() == encoded.count()


def test_pipeline_of_nothing(spark, tmp_path):
    spark.createDataFrame([], DOCS).write.parquet(f"{tmp_path}/documents.parquet")
    assert C.run(spark, str(tmp_path)).count() == 0
