"""The queries of this subpackage and their SQL."""

from __future__ import annotations

import importlib

_OPERATORS = {
    "op1_cover_anchors": ("substrings", "op1"),
    "op2_toxicity_mil": ("toxicity", "op2"),
    "op3_line_windows": ("line_dedup", "op3"),
    "op4_crf_blocks": ("extract", "op4"),
    "op5_brown_classes": ("brown", "op5"),
    "op6_hash_mix": ("mixing", "op6"),
    "op7_merge_replay": ("bpe", "op7"),
    "op8_adaptive_rules": ("quality", "op8"),
    "op9_imatch": ("imatch", "op9"),
    "op10_simhash_pigeonhole": ("simhash", "op10"),
}


def queries() -> dict:
    return {name: getattr(importlib.import_module(f"misscurve.llm.{module}"), function) for name, (module, function) in _OPERATORS.items()}


def oracle_sql() -> dict[str, str]:
    out = {}
    for name, (module, _) in _OPERATORS.items():
        if sql := getattr(importlib.import_module(f"misscurve.llm.{module}"), "ORACLE_SQL", None):
            out[name] = sql
    return out
