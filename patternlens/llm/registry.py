"""The queries of the corpus operators and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

import corpus_pipeline
from patternlens.llm import bpe, edit_fingerprint, exact_dedup, html_text, language_id, minhash_dedup, mixing, quality, secret_scan, token_files


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_minhash_dedup": minhash_dedup.op1_minhash_dedup,
        "op2_bpe_automaton": bpe.op2_bpe_automaton,
        "op3_source_mix": mixing.op3_source_mix,
        "op4_language_id": language_id.op4_language_id,
        "op5_secret_scan": secret_scan.op5_secret_scan,
        "op6_html_text": html_text.op6_html_text,
        "op7_edit_fingerprint": edit_fingerprint.op7_edit_fingerprint,
        "op8_quality": quality.op8_quality,
        "op9_exact_dedup": exact_dedup.op9_exact_dedup,
        "op10_token_files": token_files.op10_token_files,
        "pipeline": corpus_pipeline.run,
        "mix_targets": mixing.mix_targets,
    }


def oracle_sql() -> dict[str, str]:
    sql = {"op9_exact_dedup": exact_dedup.OP9_SQL, "mix_targets": mixing.MIX_TARGETS_SQL}
    return sql | ({"pipeline": corpus_pipeline.ORACLE_SQL} if corpus_pipeline.ORACLE_SQL else {})
