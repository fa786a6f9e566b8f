"""The operators' queries, and SQL for those that SQL can express."""

from __future__ import annotations

from importlib import import_module

#: Query name: module.
MODULES = {
    "op1_language_id": "language_id",
    "op2_arc_to_warc": "arc_converter",
    "op3_quality": "quality_mil",
    "op4_additive_ann": "additive_ann",
    "op5_fingerprint": "fingerprint",
    "op6_jaccard_join": "partition_join",
    "op7_packing": "sos_packing",
    "op8_url_filter": "url_filter",
    "op9_mixing": "mixing",
    "op10_html_extraction": "wrapper_extract",
}


def queries() -> dict:
    return {name: import_module(f"{__package__}.{module}").query for name, module in MODULES.items()}


def oracle_sql() -> dict[str, str]:
    found = {name: getattr(import_module(f"{__package__}.{module}"), "ORACLE", None) for name, module in MODULES.items()}
    return {name: sql for name, sql in found.items() if sql}
