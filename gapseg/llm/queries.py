"""The registered queries of this subpackage, by operator number."""

from __future__ import annotations

import importlib

# Module and function of each query; read on first use so that one query's imports do not load the others.
HOMES = {
    "op1_mcd_outliers": "robust_outliers",
    "op2_katz_bigram": "katz",
    "op3_hilbert_shards": "hilbert",
    "op4_simhash_mih": "simhash_dedup",
    "op5_kk_packing": "packing",
    "op6_trie_tokens": "trie_tokens",
    "op7_secret_markov": "secret_scan",
    "op8_fuzzy_lines": "fuzzy_lines",
    "op9_lsa_leaks": "lsa_decontam",
    "op10_bilstm_html": "html_blocks",
}


def _lazy(module: str, name: str):
    def run(spark, sf_dir):
        return getattr(importlib.import_module(f"gapseg.llm.{module}"), name)(spark, sf_dir)

    run.__name__ = name
    return run


def queries() -> dict:
    return {name: _lazy(module, name) for name, module in HOMES.items()}


def oracle_sql() -> dict[str, str]:
    return {}
