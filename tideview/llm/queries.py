"""The queries of the text operators, opN_<name>(spark, sf_dir), and their DuckDB SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import bpe, cascade, chat, lbl, licenses, linededup, packing, pivots, simhash, suffixes


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = [
        packing.op1_harmonic_packing,
        pivots.op2_pivot_near_vectors,
        cascade.op3_quality_cascade,
        licenses.op4_license_notices,
        simhash.op5_simhash_near_dups,
        chat.op6_chat_format,
        linededup.op7_line_dedup,
        lbl.op8_lm_scores,
        bpe.op9_bpe_encode,
        suffixes.op10_repeated_passages,
        chat.chat_typed_parts,
        pivots.near_vector_copies,
        pivots.near_vector_copy_classes,
    ]
    return {f.__name__: f for f in found}


def oracle_sql() -> dict[str, str]:
    return {
        "op1_harmonic_packing": packing.packing_sql(),
        "op2_pivot_near_vectors": pivots.OP2_SQL,
        "op3_quality_cascade": cascade.OP3_SQL,
        "op6_chat_format": chat.OP6_SQL,
        "chat_typed_parts": chat.TYPED_SQL,
        "near_vector_copies": pivots.COPIES_SQL,
        "near_vector_copy_classes": pivots.COPY_CLASSES_SQL,
        "op7_line_dedup": linededup.OP7_SQL,
    }
