"""Queries of the training-data operators and their SQL."""

from __future__ import annotations

from importlib import import_module

from .shared import ship_package

#: query name -> module; a module has query(spark, sf_dir) and, where SQL can express it, sql().
MODULES = {
    "op1_cross_parsing_language": "language_id",
    "op2_line_quality": "quality_rules",
    "op3_passage_attention": "passage_attention",
    "op4_hyperminhash_groups": "near_copies",
    "op5_suffix_sort_passages": "repeated_passages",
    "op6_minimax_shards": "contiguous_shards",
    "op7_flow_mixture": "source_mixture",
    "op8_hidden_markov_scores": "hidden_markov",
    "op9_segment_bound_search": "vector_search",
    "op10_forced_boundary_bpe": "byte_pairs",
}


def _shipped(query):
    def run(spark, sf_dir):
        ship_package(spark)
        return query(spark, sf_dir)

    return run


def queries() -> dict:
    return {name: _shipped(import_module(f"{__package__}.{module}").query) for name, module in MODULES.items()}


def oracle_sql() -> dict:
    found = {name: import_module(f"{__package__}.{module}") for name, module in MODULES.items()}
    return {name: m.sql() for name, m in found.items() if hasattr(m, "sql")}
