"""Queries of the training-data operators, and their SQL where SQL can express them."""

from __future__ import annotations

from quietcount.llm import bpe, jpeg, language, lines, lm, minhash, mixing, quality, search, sharding


def queries() -> dict:
    return {
        "op1_segment_line_dedup": lines.op1_segment_line_dedup,
        "op2_ordinal_quality": quality.op2_ordinal_quality,
        "op3_merge_replay_bpe": bpe.op3_merge_replay_bpe,
        "op4_string_kernel_language": language.op4_string_kernel_language,
        "op5_karmarkar_karp_shards": sharding.op5_karmarkar_karp_shards,
        "op6_jpeg_media": jpeg.op6_jpeg_media,
        "op7_mix_sources": mixing.op7_mix_sources,
        "op8_pitman_yor_scores": lm.op8_pitman_yor_scores,
        "op9_exact_top_k": search.op9_exact_top_k,
        "op10_minhash_components": minhash.op10_minhash_components,
    }


def oracle_sql() -> dict:
    return {"op7_mix_sources": mixing.OP7_SQL, "op9_exact_top_k": search.OP9_SQL, "op10_minhash_components": minhash.OP10_SQL}
