"""Registered queries of the training-data operators and their SQL."""

from __future__ import annotations

from chainrelay.llm import decontaminate, licences, lines, mixing, pii, simhash, substrings, topk, toxicity, warc


def queries() -> dict:
    return {
        "op1_toxicity": toxicity.op1_toxicity,
        "op2_substrings": substrings.op2_substrings,
        "op3_lines": lines.op3_lines,
        "op4_topk": topk.op4_topk,
        "op5_simhash": simhash.op5_simhash,
        "op6_decontaminate": decontaminate.op6_decontaminate,
        "op7_warc": warc.op7_warc,
        "op8_licences": licences.op8_licences,
        "op9_mix": mixing.op9_mix,
        "op10_pii": pii.op10_pii,
    }


def oracle_sql() -> dict[str, str]:
    return {"op2_substrings": substrings.OP2_SQL, "op4_topk": topk.OP4_SQL, "op6_decontaminate": decontaminate.OP6_SQL, "op7_warc": warc.OP7_SQL, "op9_mix": mixing.mixing_sql()}
