"""Queries of this subpackage and their SQL."""

from __future__ import annotations

from lexigram.llm import chosen_path, facts, mixing, mpeg, order_minhash, packing, ppm, pseudonyms, token_files, toxicity, warc


def queries() -> dict:
    return {
        "op1_token_files": token_files.op1_token_files,
        "op2_toxicity": toxicity.op2_toxicity,
        "op3_source_mixing": mixing.op3_source_mixing,
        "op4_order_minhash": order_minhash.op4_order_minhash,
        "op5_warc": warc.op5_warc,
        "op6_mpeg_audio": mpeg.op6_mpeg_audio,
        "op7_pseudonyms": pseudonyms.op7_pseudonyms,
        "op8_chosen_path_join": chosen_path.op8_chosen_path_join,
        "op9_ppm_scores": ppm.op9_ppm_scores,
        "op10_best_fit_packing": packing.op10_best_fit_packing,
        **facts.QUERIES,
    }


def oracle_sql() -> dict[str, str]:
    return dict(facts.SQL)
