"""Queries of this subpackage and the SQL that they are checked against."""

from __future__ import annotations

import os

from copartite.llm import chat, decontaminate, gam, language_model, near_copies, pieces, quality_rules, repeats, shards, toxicity


def piece_model() -> str:
    """The vocabulary file that the queries encode with: PIECE_MODEL, or the public one of this machine."""
    return os.environ.get("PIECE_MODEL", "/opt/tokenizers/piece_bpe_32k.model")


def op4_pieces(spark, sf_dir):
    return pieces.encode_checked(spark.read.parquet(f"{sf_dir}/documents.parquet"), piece_model())


QUERIES = {
    "op1_host_quality": quality_rules.op1_host_quality,
    "op2_shards": shards.op2_shards,
    "op3_rotation": chat.op3_rotation,
    "op4_pieces": op4_pieces,
    "op5_near_copies": near_copies.op5_near_copies,
    "op6_repeats": repeats.op6_repeats,
    "op7_toxicity": toxicity.op7_toxicity,
    "op8_decontaminate": decontaminate.op8_decontaminate,
    "op9_quality": gam.op9_quality,
    "op10_language_model": language_model.op10_language_model,
}
ORACLES = {
    "op1_host_quality": quality_rules.OP1_SQL,
    "op2_shards": shards.OP2_SQL,
    "op3_rotation": chat.OP3_SQL,
    "op6_repeats": repeats.OP6_SQL,
    "op8_decontaminate": decontaminate.OP8_SQL,
}
