"""What ``__spark_entry__`` registers of this folder."""

from __future__ import annotations

from importlib import import_module

MODULES = (
    "op7_language_model",
    "op1_nn_descent",
    "op8_jaccard_join",
    "op10_suffix_dedup",
    "op2_packing",
    "op3_sharding",
    "op4_decontamination",
    "op5_token_counts",
    "op6_quality",
    "op9_warc",
)

QUERIES: dict = {}
ORACLES: dict = {}
for _name in MODULES:
    _module = import_module(f"{__package__}.{_name}")
    QUERIES |= _module.QUERIES
    ORACLES |= _module.ORACLES
