"""Queries of this subpackage and, where SQL can express them, their DuckDB oracles."""

from __future__ import annotations

from . import op1_lines, op2_mixing, op3_substring, op7_lattice, op8_search, op9_warc, op10_suffix
from .op4_minhash import op4_order_minhash
from .op5_packing import op5_packing
from .op6_toxicity import op6_toxicity


def queries() -> dict:
    import corpus_pipeline

    return {
        "pipeline": corpus_pipeline.run,
        "op1_line_dedup": op1_lines.op1_line_dedup,
        "op2_source_mix": op2_mixing.op2_source_mix,
        "op3_substring_dedup": op3_substring.op3_substring_dedup,
        "op4_order_minhash": op4_order_minhash,
        "op5_packing": op5_packing,
        "op6_toxicity": op6_toxicity,
        "op7_embedding_dedup": op7_lattice.op7_embedding_dedup,
        "op8_topk_search": op8_search.op8_topk_search,
        "op9_warc": op9_warc.op9_warc,
        "op10_suffix_dedup": op10_suffix.op10_suffix_dedup,
    }


def oracle_sql() -> dict:
    return {
        "op1_line_dedup": op1_lines.SQL,
        "op2_source_mix": op2_mixing.SQL,
        "op3_substring_dedup": op3_substring.SQL,
        "op7_embedding_dedup": op7_lattice.SQL,
        "op8_topk_search": op8_search.SQL,
        "op9_warc": op9_warc.SQL,
        "op10_suffix_dedup": op10_suffix.SQL,
    }
