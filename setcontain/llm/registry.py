"""Queries and DuckDB SQL of the training-data operators, for ``__spark_entry__.py``."""

from __future__ import annotations

from . import ctw, decontamination, line_dedup, mixing, pii, quality, simhash, suffix_dedup, toxicity, warc

QUERIES = {
    "op1_quality": quality.op1_quality,
    "op2_pii": pii.op2_pii,
    "op3_warc": warc.op3_warc,
    "op4_suffix_dedup": suffix_dedup.op4_suffix_dedup,
    "op5_line_dedup": line_dedup.op5_line_dedup,
    "op6_decontamination": decontamination.op6_decontamination,
    "op7_ctw": ctw.op7_ctw,
    "op8_simhash": simhash.op8_simhash,
    "op9_toxicity": toxicity.op9_toxicity,
    "op10_mixing": mixing.op10_mixing,
}
ORACLE_SQL = {"op3_warc": warc.OP3_SQL, "op5_line_dedup": line_dedup.OP5_SQL, "op6_decontamination": decontamination.OP6_SQL}
