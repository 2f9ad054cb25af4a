"""Queries and SQL of this subpackage, by name."""

from __future__ import annotations

from readbins.llm import decontaminate, langid, lpf, maxent, minhash, mixing, quality, substring_index, token_rollup, warc

QUERIES = {
    "op1_token_rollup": token_rollup.op1_token_rollup,
    "op2_substring_dedup": substring_index.op2_substring_dedup,
    "op3_template_decontamination": decontaminate.op3_template_decontamination,
    "op4_isolation_forest": quality.op4_isolation_forest,
    "op5_maxent": maxent.op5_maxent,
    "op6_suffix_lpf": lpf.op6_suffix_lpf,
    "op7_bigru": langid.op7_bigru,
    "op8_minhash": minhash.op8_minhash,
    "op9_warc_salvage": warc.op9_warc_salvage,
    "op10_mixing": mixing.op10_mixing,
}

ORACLES: dict[str, str] = {
    "op2_substring_dedup": substring_index.OP2_SQL,
    "op6_suffix_lpf": lpf.OP6_SQL,
    "op8_minhash": minhash.OP8_SQL,
    "op9_warc_salvage": warc.OP9_SQL,
    "op10_mixing": mixing.OP10_SQL,
}
