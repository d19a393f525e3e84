"""The registered queries of this subpackage and their SQL."""

from __future__ import annotations

from importlib import import_module

#: Query name -> module of this subpackage with query() and, where SQL can express it, ORACLE.
MODULES = {
    "op1_format_preserving_pii": "pii",
    "op2_ordinal_toxicity": "toxicity",
    "op3_quality_rules": "quality",
    "op4_substring_index": "substrings",
    "op5_inverted_file_pq": "vectors",
    "op6_license_scan": "licenses",
    "op7_source_mixing": "mixing",
    "op8_minmax_neardup": "neardup",
    "op9_configuration_packing": "packing",
    "op10_url_filter": "urlfilter",
}


def queries() -> dict:
    return {name: import_module(f"linkrules.llm.{module}").query for name, module in MODULES.items()}


def oracle_sql() -> dict[str, str]:
    found = {name: getattr(import_module(f"linkrules.llm.{module}"), "ORACLE", None) for name, module in MODULES.items()}
    return {name: sql for name, sql in found.items() if sql}
