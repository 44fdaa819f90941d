"""Queries of this folder and the SQL that checks them."""

from __future__ import annotations

from . import chat, decontaminate, jaccard, language, linededup, matroska, mixing, pii, substring, warc


def queries() -> dict:
    return {
        "op1_pii": pii.op1_pii,
        "op2_warc": warc.op2_warc,
        "op3_substring_dedup": substring.op3_substring_dedup,
        "op4_language": language.op4_language,
        "op5_decontaminate": decontaminate.op5_decontaminate,
        "op6_jaccard_join": jaccard.op6_jaccard_join,
        "op7_matroska": matroska.op7_matroska,
        "op8_line_dedup": linededup.op8_line_dedup,
        "op9_mixing": mixing.op9_mixing,
        "op10_chat": chat.op10_chat,
    }


def oracle_sql() -> dict[str, str]:
    return {"op2_warc": warc.SQL, "op3_substring_dedup": substring.SQL, "op5_decontaminate": decontaminate.SQL, "op6_jaccard_join": jaccard.SQL, "op8_line_dedup": linededup.SQL, "op10_chat": chat.SQL}
