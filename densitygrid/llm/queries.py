"""Queries and SQL of the text operators, for ``__spark_entry__``."""

from __future__ import annotations

from . import bm25, licences, linededup, mixing, packing, permutation, secretscan, simhash, substring, toxicity


def queries() -> dict:
    return {
        "op1_licences": licences.op1_licences,
        "op2_toxicity": toxicity.op2_toxicity,
        "op3_simhash": simhash.op3_simhash,
        "op4_permutation": permutation.op4_permutation,
        "op5_substring": substring.op5_substring,
        "op6_secrets": secretscan.op6_secrets,
        "op7_bm25": bm25.op7_bm25,
        "op8_mix": mixing.op8_mix,
        "op9_pack": packing.op9_pack,
        "op10_lines": linededup.op10_lines,
    }


def oracle_sql() -> dict[str, str]:
    return {"op5_substring": substring.OP5_SQL, "op7_bm25": bm25.OP7_SQL, "op10_lines": linededup.OP10_SQL}
