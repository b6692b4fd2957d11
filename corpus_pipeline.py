"""Corpus pipeline: quality rules, near-duplicates, secrets, mixing, encoding.

Each stage takes (spark, docs, sf_dir) and works on all that its predecessor kept. All stages
but the last return the columns of documents. ``run`` applies them to a folder's documents and
writes each stage's rows to the shared folder before the next one reads them.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathcube.llm import mix, neardup, pieces, quality, secrets
from pathcube.llm.store import materialise, small_batches, table


def quality_rules(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the rules or the robust distance reject go. A text travels once, all other columns as one."""
    small_batches(docs)
    rest = F.struct(*[F.col(f"`{c}`") for c in docs.columns if c != "text"]).alias("__rest")
    judged = quality.judge(docs.select(rest, "lang", "source", "text"), ["__rest", "text"])
    return judged.where("kept").select(*[F.col(f"__rest.`{c}`") if c != "text" else F.col("text") for c in docs.columns])


def near_duplicates(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The smallest doc_id of each group of near-duplicates stays (five words, 0.8); rows that share or lack an id are documents of their own."""
    return neardup.keep_one(docs)


def secret_scan(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every span that the scan finds is replaced by a mark; no document goes."""
    clean = secrets.redact(docs)
    return clean.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else clean


def source_mix(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows as often as the mix takes them, twice at most."""
    return mix.take(docs, mix.mix_sources(docs))


def encoding(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, lang, source, ids, n_tokens, round_trip."""
    return pieces.encode_texts(docs.select("doc_id", "lang", "source", "text")).drop("text")


STAGES = [
    ("quality_rules", quality_rules),
    ("near_duplicates", near_duplicates),
    ("secret_scan", secret_scan),
    ("source_mix", source_mix),
    ("encoding", encoding),
]

#: SQL can express neither the robust distances nor the encoding; tests compare with brute force.
ORACLE_SQL = None


def run(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return docs
