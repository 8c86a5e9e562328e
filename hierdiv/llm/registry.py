"""Queries and oracle SQL of the training-data operators."""

from __future__ import annotations

from . import chat, decontam, jaccard, langid, licences, media, mixing, secrets, superkmer, warc


def queries() -> dict:
    return {
        "op1_tool_call_links": chat.op1_tool_call_links,
        "op2_licence_rules": licences.op2_licence_rules,
        "op3_warc_round_trip": warc.op3_warc_round_trip,
        "op4_parity_sketch_join": jaccard.op4_parity_sketch_join,
        "op5_fair_mix": mixing.op5_fair_mix,
        "op6_interleaved_media": media.op6_interleaved_media,
        "op7_structural_secrets": secrets.op7_structural_secrets,
        "op8_qgram_decontamination": decontam.op8_qgram_decontamination,
        "op9_byte_ppm": langid.op9_byte_ppm,
        "op10_super_kmer_dedup": superkmer.op10_super_kmer_dedup,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op1_tool_call_links": chat.ORACLE,
        "op2_licence_rules": licences.oracle(),
        "op3_warc_round_trip": warc.ORACLE,
        "op5_fair_mix": mixing.ORACLE,
    }
