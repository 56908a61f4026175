"""The queries of this package, by name. None has an SQL twin: models, merges, graphs and components are compared with plain versions in the tests."""

from __future__ import annotations

from traceflow.llm import bpe, decontaminate, language, licenses, neighbours, ngram_join, sharding, substrings, token_files, toxicity

QUERIES = {
    "op1_token_files": token_files.op1_token_files,
    "op2_neighbours": neighbours.op2_neighbours,
    "op3_language": language.op3_language,
    "op4_ngram_join": ngram_join.op4_ngram_join,
    "op5_toxicity": toxicity.op5_toxicity,
    "op6_substring_dedup": substrings.op6_substring_dedup,
    "op7_bpe_round_trip": bpe.op7_bpe_round_trip,
    "op8_sharding": sharding.op8_sharding,
    "op9_decontamination": decontaminate.op9_decontamination,
    "op10_license_scan": licenses.op10_license_scan,
}

ORACLE_SQL: dict[str, str] = {}
