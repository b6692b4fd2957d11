"""Registry of this subpackage's queries and of the SQL that checks them."""

from __future__ import annotations

import corpus_pipeline
from pathcube.llm import chat, mix, neardup, ordinal, pieces, quality, secrets, shard, substrings, topk
from pathcube.llm.store import table


def _over(name, report):
    return lambda spark, sf_dir: report(table(spark, sf_dir, name))


def queries():
    return {
        "op1_suffix_pieces": _over("documents", pieces.pieces_report),
        "op2_hypergeometric_sharding": _over("documents", shard.shard_documents),
        "op3_mcd_quality": _over("documents", quality.quality_report),
        "op4_suffix_dedup": _over("documents", substrings.substring_report),
        "op5_fair_queueing_mix": _over("documents", mix.mix_report),
        "op6_relational_chat": _over("conversations", chat.chat_report),
        "op7_secret_scan": _over("documents", secrets.scan_documents),
        "op8_ordinal_grades": ordinal.ordinal_query,
        "op9_exact_topk": _over("embeddings", topk.topk_report),
        "pipeline": corpus_pipeline.run,
        "op10_minhash_neardup": _over("documents", neardup.neardup_report),
    }


def oracle_sql():
    sql = {
        "op4_suffix_dedup": substrings.SUBSTRING_SQL,
        "op5_fair_queueing_mix": mix.MIX_SQL,
        "op6_relational_chat": chat.CHAT_SQL,
        "op9_exact_topk": topk.TOPK_SQL,
        "op10_minhash_neardup": neardup.NEARDUP_SQL,
    }
    if corpus_pipeline.ORACLE_SQL:
        sql["pipeline"] = corpus_pipeline.ORACLE_SQL
    return sql
