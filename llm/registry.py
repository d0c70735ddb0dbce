"""Queries of this folder and the DuckDB SQL of those that SQL can express."""

from __future__ import annotations

from . import chat, lattice_lm, lattice_lsh, mixing, ngramjoin, phrases, quality, subword, suffix, warc

QUERIES = {
    "op1_sentencepiece": subword.query,
    "op2_quality_rules": quality.query,
    "quality_ablation": quality.ablation_query,
    "op3_lattice_dedup": lattice_lsh.query,
    "op4_lattice_lm": lattice_lm.query,
    "op5_ngram_join": ngramjoin.query,
    "op6_mix_sources": mixing.query,
    "op7_chat_format": chat.query,
    "op8_suffix_dedup": suffix.query,
    "suffix_doubling": suffix.doubling_query,
    "op9_warc_zip": warc.query,
    "op10_phrase_automata": phrases.query,
}
ORACLES = {
    "op2_quality_rules": quality.SQL,
    "quality_ablation": quality.ABLATION_SQL,
    "op3_lattice_dedup": lattice_lsh.SQL,
    "op5_ngram_join": ngramjoin.SQL,
    "op6_mix_sources": mixing.SQL,
    "op7_chat_format": chat.SQL,
    "op8_suffix_dedup": suffix.SQL,
    "suffix_doubling": suffix.SQL,
    "op9_warc_zip": warc.SQL,
    "op10_phrase_automata": phrases.SQL,
}
